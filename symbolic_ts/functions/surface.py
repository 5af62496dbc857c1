"""User-defined functions for SQL text: representations, least distance, windows of a series and places of runs.

register() makes them temporary functions of a session. All take Arrow batches but for the table functions, which give many rows
for one. A series that is null or empty gives an empty text or no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import fast
from .discretize import Spec, znorm


@F.pandas_udf(T.StringType())
def series_letters(values: pd.Series, w: pd.Series, a: pd.Series) -> pd.Series:
    """A whole series as w letters of a symbols."""

    def one(v, w, a):
        v = np.asarray(v if v is not None else [], dtype=float)
        return fast.letters(fast.segment_means(fast.znorm(v), w, np.zeros(1, int), len(v)), a)[0] if len(v) else ""

    return pd.Series([one(*x) for x in zip(values, w, a, strict=True)], dtype="object")


@F.pandas_udf(T.ArrayType(T.StringType()))
def series_words(values: pd.Series, length: pd.Series, w: pd.Series, a: pd.Series) -> pd.Series:
    """The words of all windows of length points, repeated neighbours once."""
    every = (fast.words(np.asarray(v if v is not None else [], dtype=float), Spec(length=int(n), w=int(w_), a=int(a_))) for v, n, w_, a_ in zip(values, length, w, a, strict=True))
    return pd.Series([[x[2] for x in words] for words in every], dtype="object")


@F.pandas_udf(T.IntegerType())
def least_distance(text: pd.Series, run: pd.Series) -> pd.Series:
    """Least sum of symbol steps between the run and any stretch of the text; null where the run is longer or either is null."""

    def one(t, r):
        if t is None or r is None or len(r) > len(t):
            return None
        if not r:
            return 0
        x, y = (np.frombuffer(s.encode("utf-32-le"), dtype=np.int32) for s in (t, r))
        return int(np.abs(np.lib.stride_tricks.sliding_window_view(x, len(y)) - y).sum(axis=1).min())

    return pd.Series([one(*x) for x in zip(text, run, strict=True)], dtype="Int32")


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def sum_by_place(values: pd.Series) -> list:
    """Sums of arrays place by place; a shorter array adds nothing beyond its end. An aggregate function."""
    out = np.zeros(max((len(v) for v in values if v is not None), default=0))
    for v in values:
        if v is not None:
            out[: len(v)] += v
    return out.tolist()


@F.udtf(returnType=T.StructType().add("pos_first", "integer").add("pos_last", "integer").add("level", "double"))
class WindowsOf:
    """A row for each window of length points: its first and last place and its mean."""

    def eval(self, values: list, length: int):
        n = len(values) if values is not None else 0
        if not n:
            return
        size = min(max(length, 1), n)
        sums = np.r_[0.0, np.cumsum(np.asarray(values, dtype=float))]
        for p in range(n - size + 1):
            yield p, p + size - 1, float((sums[p + size] - sums[p]) / size)


@F.udtf(returnType=T.StructType().add("run", "string").add("pos", "integer"))
class LocateRuns:
    """A row for each place of the text at which one of the runs starts; places may overlap."""

    def eval(self, text: str, runs: list):
        for run in dict.fromkeys(runs or []) if text else ():
            at = text.find(run) if run else -1
            while at >= 0:
                yield run, at
                at = text.find(run, at + 1)


def register(spark: SparkSession) -> None:
    """Temporary functions series_letters, series_words, least_distance, windows_of and locate_runs."""
    for f in (series_letters, series_words, least_distance):
        spark.udf.register(f.__name__, f)
    spark.udtf.register("windows_of", WindowsOf)
    spark.udtf.register("locate_runs", LocateRuns)


def centroids_by_function(series: DataFrame) -> DataFrame:
    """cls, center: mean of z-normalised series of one length. Each partition sums its own series first, so no class lies in one task."""
    z = series.where(F.size("values") > 0).select("cls", F.spark_partition_id().alias("part"), znorm(F.col("values")).alias("z"))
    parts = z.groupBy("cls", "part").agg(sum_by_place("z").alias("sums"))
    counted = z.groupBy("cls").agg(F.count("*").alias("n"))
    each = parts.select("cls", F.posexplode("sums").alias("t", "x")).groupBy("cls", "t").agg(F.sum("x").alias("x"))
    means = each.join(counted, "cls").select("cls", F.struct("t", (F.col("x") / F.col("n")).alias("m")).alias("p"))
    return means.groupBy("cls").agg(F.transform(F.array_sort(F.collect_list("p")), lambda p: p["m"]).alias("center"))
