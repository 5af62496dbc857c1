"""Exact deduplication through a log-structured merge index of digests (DataFrame functions only).

Documents are dealt to memtables; each flushes a run of (digest, survivor, count) sorted by digest, with a blocked
Bloom filter per run. Compaction merges only entries that another run's filter may hold. Groups of two or more then
have their bytes compared before a document counts as a copy.

One row of a group stays, whatever ids repeat: of rows with the surviving id, the first of the table.

Defined cases: a null text is the empty text, and a very long one is digested whole; a row without an id stays only where
no row of its group has one; a repeated row is a copy of itself, and one of them stays; an empty table gives an empty
result; other columns of the input, whatever their names, are not looked at.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .work import FILTER_WORDS, documents, join_grouped, numbered, settle, without

#: Bits of filter for each entry of a run.
FILTER_BITS = 16


def _places(words: int) -> dict:
    """Columns word and bits: where a filter of so many words of 64 bits holds an entry."""
    bit = lambda k: f"shiftleft(1L, cast(pmod(shiftright(fp, {k}), 64) as int))"
    return {"word": F.pmod(F.xxhash64("digest"), F.lit(words)), "bits": F.expr(f"{bit(0)} | {bit(17)}")}


class DigestIndex:
    """The index over one table: entries (a row per document), runs (sorted, by memtable) and filters."""

    def __init__(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest", memtables: int = 4, digest=None):
        if keep not in ("smallest", "largest"):
            raise ValueError(f"keep: {keep!r}")
        self.memtables = memtables
        self.docs, self.row = numbered(docs)
        text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
        digest = digest or (lambda c: F.unhex(F.sha2(c, 256)))
        self.source = self.docs.select(F.col(f"`{id_col}`").alias("id"), F.col(self.row).alias("row"), text.alias("text"), digest(text).alias("digest"), F.xxhash64(text).alias("fp"))
        self.entries = settle(self.source.select("id", "row", "digest", "fp"))
        # The survivor comes first or last in this order; null ids come last, and of one id's rows the first wins.
        some, place = (F.col("id").isNull(), F.col("row")) if keep == "smallest" else (F.col("id").isNotNull(), -F.col("row"))
        self.order = F.struct(some.alias("some"), F.col("id").alias("id"), place.alias("place"), F.col("row").alias("row"))
        self.pick = F.min if keep == "smallest" else F.max
        self.total = self.entries.count()

    def flush(self) -> None:
        """Memtables to sorted runs, with a filter each: words of 64 bits, two bits for an entry."""
        table = F.pmod(F.xxhash64("row"), F.lit(self.memtables)).cast("int").alias("run")
        self.runs = settle(
            self.entries.groupBy(table, "digest", "fp").agg(self.pick(self.order).alias("keep"), F.count("*").alias("n")).sortWithinPartitions("run", "digest")
        )
        self.keyed = self.runs.withColumns(_places(max(self.total * FILTER_BITS // 64, 64)))
        self.filters = self.keyed.groupBy("run", "word").agg(F.bit_or("bits").alias("held"))

    def compact(self) -> DataFrame:
        """Groups of two or more: digest, fp, keep, n. Entries that no other run may hold take no part in the merge."""
        others = self.filters.groupBy("word").agg(F.collect_list(F.struct("run", "held")).alias("filters"))
        elsewhere = F.exists("filters", lambda f: (f["run"] != F.col("run")) & (f["held"].bitwiseAND(F.col("bits")) == F.col("bits")))
        merging = self.keyed.join(others, "word").where((F.col("n") > 1) | elsewhere)
        merged = merging.groupBy("digest", "fp").agg(self.pick("keep").alias("keep"), F.sum("n").alias("n"))
        return settle(merged.where("n > 1"))

    def verify(self, hits: DataFrame) -> DataFrame:
        """Compare the bytes of each group of hits; two texts under one digest and fingerprint stop the job."""
        # A filter of the hits, of bounded size, keeps nearly all other texts out of the shuffle; of a group, each task sends one row.
        places = _places(min(max(self.total * FILTER_BITS // 64, 64), FILTER_WORDS[1]))
        held = hits.withColumns(places).groupBy("word").agg(F.bit_or("bits").alias("held"))
        rows = self.source.select("digest", "fp", "text").withColumns(places).join(F.broadcast(held), "word").where(F.col("held").bitwiseAND(F.col("bits")) == F.col("bits")).drop("word", "bits", "held")
        texts_of = rows.groupBy("digest", "fp", "text").agg(F.count("*").alias("n")).groupBy("digest", "fp").agg(F.count("*").alias("texts"), F.sum("n").alias("seen"))
        checked = hits.join(texts_of, ["digest", "fp"]).withColumn(
            "n", F.when((F.col("texts") == 1) & (F.col("seen") == F.col("n")), F.col("n")).otherwise(F.raise_error(F.lit("texts differ under one digest")))
        )
        return settle(checked.select("digest", "fp", "keep", "n"))

    def classes(self) -> DataFrame:
        """A row per document: id, row, digest, keep, n, kept."""
        self.flush()
        groups = self.verify(self.compact())
        rows = join_grouped(self.entries, groups, ["digest", "fp"], "n", self.total)
        alone = F.col("keep").isNull()
        return rows.select("id", "row", "digest", F.when(alone, F.col("id")).otherwise(F.col("keep.id")).alias("keep"), F.coalesce("n", F.lit(1)).cast("long").alias("n"), (alone | (F.col("row") == F.col("keep.row"))).alias("kept"))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest", memtables: int = 4) -> DataFrame:
    """A row per document: id_col, keep_id, group_size, kept, text_sha256."""
    rows = DigestIndex(docs, id_col, text_col, keep, memtables).classes()
    return rows.select(F.col("id").alias(id_col), F.col("keep").alias("keep_id"), F.col("n").alias("group_size"), "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest") -> DataFrame:
    """One row of each text, the one with the smallest (or largest) id, with all its columns."""
    index = DigestIndex(docs, id_col, text_col, keep)
    gone = settle(index.classes().where("not kept").select(F.col("row").alias(index.row)))
    return without(index.docs, gone, index.row)


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(documents(spark, sf_dir), keep="largest")


OP2_SQL = """
WITH g AS (SELECT coalesce(text, '') AS t, max(doc_id) AS keep_id, count(*) AS group_size FROM documents GROUP BY 1)
SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, sha256(g.t) AS text_sha256
FROM documents d JOIN g ON coalesce(d.text, '') = g.t
"""
