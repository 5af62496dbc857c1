"""Shared helpers: scratch tables on storage that all executors see, rows told apart, and skew-safe joins."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bytescan import trim

#: A key is hot when it holds more than one row in so many; there are at most so many hot keys.
HOT_KEYS = 1000
#: Words of 64 bits of a filter that is sent to all executors: a word for so many keys, and bounds (32 MB of words at most).
KEYS_A_WORD, FILTER_WORDS = 4, (1 << 10, 1 << 22)

#: Rows of one file that are told apart, as a power of two.
FILE_ROWS = 40


def scratch(spark: SparkSession) -> str:
    """A new folder for a table that cuts lineage, under spark.checkpoint.dir. Only a local session may go without that setting."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = getattr(scratch, "own", None)
        if base is None:
            base = scratch.own = tempfile.mkdtemp(prefix="llm_scratch_")
    return f"{base.rstrip('/')}/llm/{uuid.uuid4().hex}"


def settle(df: DataFrame, after: bool = False) -> DataFrame:
    """Write df to the shared scratch folder and read it back, so lost executors recompute nothing before it.

    after: first let the driver drop what it no longer refers to."""
    spark = df.sparkSession
    if after:
        release(spark)
    path = scratch(spark)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(*settled: DataFrame) -> None:
    """Free the storage of tables from settle() that nothing reads any more; an empty table takes their place."""
    for df in settled:
        df.sparkSession.range(0).write.mode("overwrite").parquet(df.scratch_path)


def release(spark: SparkSession) -> None:
    """Have Spark delete the shuffle files of steps that nothing refers to any more, and all JVMs give free memory back to the system."""
    spark.range(1).collect()  # the scheduler holds on to its last job
    gc.collect()
    trim()
    spark.sparkContext._jvm.System.gc()
    if not spark.sparkContext._jsc.sc().isLocal():
        shrink(spark)


def shrink(spark: SparkSession) -> None:
    """Ask the JVM of each executor for a full collection, by a task for each core.

    Else a heap stays as large as its busiest step made it, beside the Python workers of later steps."""
    cores = spark.sparkContext.defaultParallelism
    spark.range(0, cores, 1, cores).select(F.reflect(F.lit("java.lang.System"), F.lit("gc"))).collect()


@contextmanager
def small_batches(spark: SparkSession, rows: int = 2000) -> Iterator[None]:
    """Within it, Python workers get Arrow batches of so many rows at most, which bounds their memory where rows are large."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def fresh(df: DataFrame, base: str = "_row") -> str:
    """A name that no column of df has."""
    taken, name = {c.lower() for c in df.columns}, base
    while name in taken:
        name += "_"
    return name


def numbered(docs: DataFrame) -> tuple[DataFrame, str]:
    """docs with one more column, a long that tells every row apart, repeated ones too, and its name.

    It is the place in the Parquet files that the row comes from (the file's number, then the row's index), so it is the same
    in each job, whatever executors are lost. What is no plain scan of Parquet is written to the scratch folder first.
    The table of file numbers has a row per file and is broadcast."""

    def place(df: DataFrame) -> DataFrame:
        meta, file, number = df.metadataColumn("_metadata"), fresh(df, "_file"), fresh(df, "_number")
        marked = df.withColumns({file: F.xxhash64(meta["file_path"]), name: meta["row_index"]})
        files = marked.select(file).distinct().select(file, (F.row_number().over(Window.orderBy(file)) - 1).cast("long").alias(number))
        met = marked.join(F.broadcast(settle(files)), file)
        return met.withColumn(name, F.shiftleft(F.col(number), FILE_ROWS) + F.col(name)).drop(file, number)

    name = fresh(docs)
    try:
        return place(docs), name
    except AnalysisException:
        return place(settle(docs)), name


def _filter(keys: DataFrame, key: str) -> tuple[DataFrame, dict[str, Column]]:
    """(word, bits held) of a filter over keys, and the columns that place a key in it."""
    words = min(max(keys.count() // KEYS_A_WORD, FILTER_WORDS[0]), FILTER_WORDS[1])
    h = F.xxhash64(key)
    bit = lambda k: F.expr(f"shiftleft(1L, cast(pmod(shiftright(xxhash64(`{key}`), {k}), 64) as int))")
    places = {"_filter_word": F.pmod(h, F.lit(words)), "_filter_bits": bit(24).bitwiseOR(bit(31)).bitwiseOR(bit(38))}
    return settle(keys.select(key).withColumns(places).groupBy("_filter_word").agg(F.bit_or("_filter_bits").alias("_filter_held"))), places


def parted(left: DataFrame, keys: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
    """left in two: rows whose key may be in keys (a settled table), and rows whose key is not, by a broadcast filter.

    However many keys there are, no row is in the wrong part: past the filter's bound the first only holds more rows."""
    held, places = _filter(keys, key)
    kept = F.coalesce(F.col("_filter_held").bitwiseAND(F.col("_filter_bits")) == F.col("_filter_bits"), F.lit(False))
    met = left.withColumns(places).join(F.broadcast(held), "_filter_word", "left")
    back = [f"`{c}`" for c in left.columns]
    return met.where(kept).select(*back), met.where(~kept).select(*back)


def likely(left: DataFrame, right: DataFrame, key: str) -> DataFrame:
    """The rows of left whose key may be in right (a settled table), by a broadcast filter, before an exact join."""
    return parted(left, right, key)[0]


def without(docs: DataFrame, gone: DataFrame, key: str) -> DataFrame:
    """The rows of docs whose key is not in gone (a settled table with that column, without repeats); the key's column goes.

    Only rows that the filter cannot clear are shuffled, so texts that stay mostly do not move."""
    maybe, never = parted(docs, gone, key)
    return never.unionByName(maybe.join(gone.select(key), key, "left_anti").select(*[f"`{c}`" for c in docs.columns])).drop(key)


def join_grouped(left: DataFrame, groups: DataFrame, keys: list[str], weight: str, total: int) -> DataFrame:
    """left join of rows with one row per key, where a key may hold any share of the rows of left.

    weight: column of groups with the key's number of rows in left. Keys with more than total / HOT_KEYS rows,
    which are fewer than HOT_KEYS, are broadcast; the others shuffle and no key of theirs is large."""
    bar = max(total // HOT_KEYS, 1)
    hot = F.broadcast(groups.where(F.col(weight) > bar))
    cold = groups.where(F.col(weight) <= bar)
    return left.join(hot, keys).unionByName(left.join(hot.select(*keys), keys, "left_anti").join(cold, keys, "left"))
