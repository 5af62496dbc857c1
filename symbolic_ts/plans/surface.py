"""Queries of user-defined functions from SQL text, and of files written and read back."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import surface
from ..functions.discretize import rounded
from ..sources import datasets as S
from ..sources import series_files

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(name: str):
    def add(f):
        QUERIES[name] = f
        return f

    return add


def scratch(spark: SparkSession) -> str:
    """A fresh folder under spark.checkpoint.dir, which all executors see; a temporary one only where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        base = scratch.own = getattr(scratch, "own", None) or tempfile.mkdtemp(prefix="series_scratch_")
    return f"{base.rstrip('/')}/series/{uuid.uuid4().hex}"


def _view(spark: SparkSession, df: DataFrame) -> str:
    name = f"series_{uuid.uuid4().hex}"
    df.createOrReplaceTempView(name)
    surface.register(spark)
    return name


@query("q_udf_min_distance")
def _(spark, d):
    seq = surface.series_letters("values", F.lit(8), F.lit(4))
    return S.emb(spark, d).select("series_id", surface.least_distance(seq, F.lit("bc")).alias("d"))


@query("q_udaf_centroid")
def _(spark, d):
    centers = surface.centroids_by_function(S.emb(spark, d))
    return centers.select("cls", F.transform("center", lambda x: F.round(x, 6)).alias("center"))


@query("q_udtf_windows")
def _(spark, d):
    view = _view(spark, S.emb(spark, d))
    return spark.sql(f"SELECT s.series_id, w.pos_first, w.pos_last, round(w.level, 6) AS level FROM {view} s, LATERAL windows_of(s.values, 12) w")


@query("q_udtf_runs")
def _(spark, d):
    view = _view(spark, S.emb(spark, d))
    return spark.sql(f"SELECT s.series_id, r.run, r.pos FROM (SELECT series_id, series_letters(values, 8, 4) AS seq FROM {view}) s, LATERAL locate_runs(s.seq, array('bc', 'aa', 'd')) r")


@query("q_sql_surface")
def _(spark, d):
    view = _view(spark, S.emb(spark, d))
    return spark.sql(f"SELECT series_letters(values, 8, 4) AS seq, count(*) AS n, min(least_distance(series_letters(values, 8, 4), 'bc')) AS d FROM {view} GROUP BY 1")


@query("q_roundtrip_tsv")
def _(spark, d):
    path = scratch(spark)
    series_files.write_tsv(S.emb(spark, d), path)
    back = series_files.read_tsv(spark, path)
    return back.select("cls", F.transform("values", lambda x: rounded(x, 6)).alias("v"))


def _roundtrip(kind: str):
    @query(f"q_roundtrip_{kind}")
    def run(spark, d):
        path = scratch(spark)
        series_files.write_files(S.emb(spark, d), path, kind)
        back = series_files.read_files(spark, path, kind)
        return back.select("series_id", "cls", F.transform("values", lambda x: rounded(x, 6)).alias("v"))


_roundtrip("json")
_roundtrip("orc")


@query("q_roundtrip_parquet")
def _(spark, d):
    path = scratch(spark)
    series_files.write_series(S.emb(spark, d), path)
    back = spark.read.schema("series_id long, values array<double>, split string, cls string").parquet(path)
    return back.where("split = 'train'").select("series_id", "cls", F.transform("values", lambda x: rounded(x, 6)).alias("v"))
