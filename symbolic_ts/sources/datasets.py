"""Labelled series from the given tables and from generators: series_id, cls, split, values.

Each builder is one group-by of the source at most; the arrays are ordered by sorting what is gathered. Ids divide into
train and test by pmod(series_id, 10) < 7.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Weeks over which planted bumps are spread.
WEEKS = 357
#: Series that a task fills at once.
TOGETHER = 128
P31 = 2**31 - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def split_of(id_: Column) -> Column:
    return F.when(F.pmod(id_, F.lit(10)) < 7, "train").otherwise("test")


def _series(df: DataFrame, id_: Column, cls: Column, values: Column) -> DataFrame:
    return df.select(id_.cast("long").alias("series_id"), cls.cast("string").alias("cls"), split_of(id_).alias("split"), values.alias("values"))


def ordered(value: Column, *by: Column) -> Column:
    """Aggregate: values in the order of by."""
    gathered = F.array_sort(F.collect_list(F.struct(*[b.alias(f"o{i}") for i, b in enumerate(by)], value.alias("v"))))
    return F.transform(gathered, lambda x: x["v"])


def emb(spark: SparkSession, sf_dir: str, binary: bool = False) -> DataFrame:
    df = table(spark, sf_dir, "embeddings")
    df = df.where("label in (0, 1)") if binary else df
    return _series(df, F.col("vec_id"), F.col("label"), F.transform("embedding", lambda x: x.cast("double")))


def user(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "events").groupBy("user_id").agg(ordered(F.col("value"), F.col("ts"), F.col("event_id")).alias("v"))
    return _series(df, F.col("user_id"), F.pmod(F.floor(F.col("user_id") / 2), F.lit(2)), F.col("v"))


def weekly(spark: SparkSession, sf_dir: str, shape=lambda ids, rows: list(rows)) -> DataFrame:
    """Weekly revenue of suppliers from 1995 on, or the table's first week if that is earlier, to its last; weeks without lines at 0: suppkey, values.

    Cents are summed, so the order does not matter. shape(ids, rows) turns rows into others in the same task."""
    week = F.floor(F.datediff(F.col("l_shipdate"), F.lit("1995-01-01").cast("date")) / 7).cast("int")
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", week.alias("week"), cents.alias("cents"))
    first, last = lines.agg(F.least(F.min("week"), F.lit(0)), F.greatest(F.max("week"), F.lit(0))).first()
    sums = lines.where("week is not null").groupBy("l_suppkey", "week").agg(F.sum("cents").alias("cents"))
    # The number is given, as adaptive execution would join tasks of few bytes and long work.
    dealt = sums.repartition(2 * spark.sparkContext.defaultParallelism, "l_suppkey")
    by_week = dealt.groupBy("l_suppkey").agg(F.collect_list("week").alias("weeks"), F.collect_list(F.coalesce("cents", F.lit(0))).alias("cents"))

    def fill(batches):
        for whole in batches:
            for at in range(0, len(whole), TOGETHER):
                pdf = whole.iloc[at : at + TOGETHER]
                rows = np.zeros((len(pdf), last - first + 1), np.int64)
                for row, weeks, cents in zip(rows, pdf["weeks"], pdf["cents"], strict=True):
                    row[np.asarray(weeks, int) - first] = cents
                yield pd.DataFrame({"l_suppkey": pdf["l_suppkey"].to_numpy(), "values": shape(pdf["l_suppkey"].to_numpy(), rows / 100.0)})

    return by_week.mapInPandas(fill, "l_suppkey long, values array<double>")


def supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    named = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    df = weekly(spark, sf_dir).join(named, F.col("l_suppkey") == F.col("s_suppkey"))
    return _series(df, F.col("l_suppkey"), F.col("r_name"), F.col("values"))


def plant(spark: SparkSession, sf_dir: str, mode: str = "XY") -> DataFrame:
    """Weekly series with a bump in class 1: mode X moves its start, mode Y its height."""
    width = WEEKS // 10

    def bumped(i: np.ndarray, values: np.ndarray) -> list[np.ndarray]:
        start = i * 7919 % (WEEKS - width) if "X" in mode else np.full(len(i), WEEKS // 3)
        height = 3.0 + 0.1 * (i * 31 % 11) if "Y" in mode else np.full(len(i), 3.0)
        rows = []
        for one, v, s, h in zip(i, values, start, height, strict=True):
            # Sums from the left, as the column expression has them.
            m = np.cumsum(v)[-1] / len(v)
            sd = np.sqrt(np.cumsum((v - m) * (v - m))[-1] / len(v))
            z = (v - m) / sd if sd else v * 0.0
            if one // 2 % 2 == 1:
                z[s : s + width] += h
            rows.append(z)
        return rows

    df = weekly(spark, sf_dir, bumped).select(F.col("l_suppkey").alias("i"), F.col("values").alias("z"))
    return _series(df, F.col("i"), F.pmod(F.floor(F.col("i") / 2), F.lit(2)), F.col("z"))


def plant_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where the bump of plant(mode XY or X) is: series_id, t_start, t_end."""
    width = WEEKS // 10
    ids = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("i")).where(F.pmod(F.floor(F.col("i") / 2), F.lit(2)) == 1)
    start = F.pmod(F.col("i") * 7919, F.lit(WEEKS - width)).cast("int")
    return ids.select(F.col("i").alias("series_id"), start.alias("t_start"), (start + width - 1).alias("t_end"))


def cust(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(ordered(F.col("o_totalprice"), F.col("o_orderdate"), F.col("o_orderkey")).alias("v"))
    df = orders.join(table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    return _series(df, F.col("o_custkey"), F.col("c_mktsegment"), F.col("v"))


def docwl(spark: SparkSession, sf_dir: str, least: int = 128) -> DataFrame:
    """Lengths of all words of documents that have so many at least."""
    df = table(spark, sf_dir, "documents").select("doc_id", "lang", F.filter(F.split("text", r"[ \t\n\r]+"), lambda w: w != "").alias("w")).where(F.size("w") >= least)
    return _series(df, F.col("doc_id"), F.col("lang"), F.transform("w", lambda w: F.length(w).cast("double")))


def doctxt(spark: SparkSession, sf_dir: str, target: str = "lang") -> DataFrame:
    """Letters of whole documents as symbols: series_id, cls, split, seq. target: lang, quality or toxic."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", F.lower("text").alias("seq"))
    if target != "lang":
        docs = docs.join(table(spark, sf_dir, "labels").select("doc_id", target), "doc_id")
    return docs.select(F.col("doc_id").alias("series_id"), F.col(target).cast("string").alias("cls"), split_of(F.col("doc_id")).alias("split"), "seq")


def evtseq(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "events").groupBy("user_id").agg(F.array_join(ordered(F.substring("event_type", 1, 1), F.col("ts"), F.col("event_id")), "").alias("seq"))
    return df.select(F.col("user_id").alias("series_id"), F.pmod(F.floor(F.col("user_id") / 2), F.lit(2)).cast("string").alias("cls"), split_of(F.col("user_id")).alias("split"), "seq")


def convseq(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(ordered(F.substring("role", 1, 1), F.col("turn"), F.col("role")).alias("r"))
    return df.select(F.col("conv_id").alias("series_id"), F.get("r", F.lit(0)).alias("cls"), split_of(F.col("conv_id")).alias("split"), F.array_join("r", "").alias("seq"))


def page_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    tags = F.regexp_extract_all(F.col("html"), F.lit(r"<([a-z][a-z0-9]*)"), F.lit(1))
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("series_id"), F.pmod(F.floor(F.col("page_id") / 2), F.lit(2)).cast("string").alias("cls"), split_of(F.col("page_id")).alias("split"), tags.alias("tokens"))


def uniform(i: Column, t: Column, salt: Column | int) -> Column:
    """A whole number below P31 from series, place and salt, by squaring modulo a prime: engines agree bit for bit."""
    x = F.pmod(i * 1000003 + t * 8191 + salt * F.lit(131071) + 12345, F.lit(P31))
    for c in (1, 7, 13):
        x = F.pmod(x * x + c, F.lit(P31))
    return x


def noise(i: Column, t: Column, salt: int) -> Column:
    """Nearly standard normal: twelve uniforms, less their mean."""
    total = uniform(i, t, F.lit(12 * salt))
    for k in range(1, 12):
        total = total + uniform(i, t, F.lit(12 * salt + k))
    return (total - 6 * P31) / float(P31)


def cbf(spark: SparkSession, n: int, length: int = 128, first: int = 0) -> DataFrame:
    """Cylinder, bell and funnel series in turn; generated on the executors."""
    i, zero, eighth = F.col("id"), F.lit(0), length // 8
    a = eighth + F.pmod(uniform(i, zero, 900), F.lit(eighth + 1))
    base = spark.range(first, first + n).select("id", F.pmod(i, F.lit(3)).alias("kind"), a.alias("a"), (a + length // 4 + F.pmod(uniform(i, zero, 901), F.lit(length // 2 + 1))).alias("b"), (6.0 + noise(i, zero, 77)).alias("h"))

    def point(t: Column) -> Column:
        rise = (t - F.col("a")) / (F.col("b") - F.col("a"))
        shape = F.when(F.col("kind") == 0, 1.0).when(F.col("kind") == 1, rise).otherwise((F.col("b") - t) / (F.col("b") - F.col("a")))
        return F.when(t.between(F.col("a"), F.col("b")), F.col("h") * shape).otherwise(0.0) + noise(i, t, 1)

    values = F.transform(F.sequence(F.lit(1).cast("long"), F.lit(length).cast("long")), point)
    return _series(base, i, F.element_at(F.array(F.lit("cylinder"), F.lit("bell"), F.lit("funnel")), (F.col("kind") + 1).cast("int")), values)
