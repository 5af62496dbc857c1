"""What a model looked at: ranked features, where they match, what each adds to a score, and weights by point.

matches: series_id, feature, beta, word_pos, offset, t_start, t_end. words: series_id, n (points of the series), words.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.discretize import Spec
from ..functions.distance import run_distance, runs_of


def top_features(model: DataFrame, k: int = 2) -> DataFrame:
    """cls, sign, rank, feature, beta: the k largest weights of each class on either side of 0; of equals the shorter, then the first."""
    w = Window.partitionBy("cls", "sign").orderBy(F.abs("beta").desc(), F.length("feature"), "feature")
    signed = model.where("beta <> 0").withColumn("sign", F.when(F.col("beta") > 0, "+").otherwise("-"))
    return signed.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("cls", "sign", "rank", "feature", "beta")


def locate(words: DataFrame, model: DataFrame, spec: Spec, theta: int = 0) -> DataFrame:
    """Every place at which a feature matches. A model has few features; it is broadcast. Symbol r of a window at p stands for the points
    p + floor(r l / w) to p + ceil((r + 1) l / w) - 1, and a word that stood from window to window for all of theirs."""
    each = words.select("series_id", spec.window(F.col("n")).alias("l"), F.explode("words").alias("x")).select("series_id", "l", "x.*")
    pairs = each.join(F.broadcast(model.select("feature", "beta")))
    near = lambda i: run_distance(F.element_at(runs_of(F.col("word"), F.length("feature")), (i + 1).cast("int")), F.col("feature")) <= theta
    places = F.filter(F.sequence(F.lit(0), F.greatest(F.length("word") - F.length("feature"), F.lit(0))), near)
    hits = pairs.where(F.length("feature") <= F.length("word")).withColumn("offset", F.explode(places))
    start = F.col("pos_first") + F.floor(F.col("offset") * F.col("l") / spec.w)
    end = F.col("pos_last") + F.ceil((F.col("offset") + F.length("feature")) * F.col("l") / spec.w) - 1
    return hits.select("series_id", "feature", "beta", F.col("pos_first").alias("word_pos"), "offset", start.cast("int").alias("t_start"), end.cast("int").alias("t_end"))


def contributions(matches: DataFrame) -> DataFrame:
    """series_id, feature, beta: a feature adds its weight once, wherever and however often it matches. Their sum is the score."""
    return matches.groupBy("series_id", "feature").agg(F.max("beta").alias("beta"))


def saliency(matches: DataFrame) -> DataFrame:
    """series_id, t, weight: the sum of weights of features with a match over the point, each feature once."""
    points = matches.select("series_id", "feature", "beta", F.explode(F.sequence("t_start", "t_end")).alias("t")).distinct()
    return points.groupBy("series_id", "t").agg(F.sum(F.col("beta").cast("decimal(28,12)")).cast("double").alias("weight"))


def compare_rankings(model: DataFrame, proto: DataFrame, k: int = 2) -> DataFrame:
    """cls, rank, feature (of the model), word (of the prototypes): the top k of both, side by side."""
    w = Window.partitionBy("cls").orderBy(F.desc("weight"), "word")
    words = proto.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("cls", "rank", "word")
    return top_features(model.where("beta > 0"), k).select("cls", "rank", "feature").join(words, ["cls", "rank"], "full_outer")


def shared_top_words(proto: DataFrame, k: int = 5) -> DataFrame:
    """Words among the top k of more than one class."""
    w = Window.partitionBy("cls").orderBy(F.desc("weight"), "word")
    return proto.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).groupBy("word").agg(F.count("*").alias("n")).where("n > 1")


def region_overlap(a: DataFrame, b: DataFrame, width: int = 32) -> DataFrame:
    """series_id, points: points of series under spans of both sides. Spans meet by series and range of width points."""
    cells = lambda df: df.select("series_id", "t_start", "t_end", F.explode(F.sequence(F.floor(F.col("t_start") / width), F.floor(F.col("t_end") / width))).alias("cell"))
    x, y = cells(a).alias("a"), cells(b).alias("b")
    met = x.join(y, (F.col("a.series_id") == F.col("b.series_id")) & (F.col("a.cell") == F.col("b.cell")) & (F.col("a.t_start") <= F.col("b.t_end")) & (F.col("a.t_end") >= F.col("b.t_start")))
    common = met.select(F.col("a.series_id").alias("series_id"), F.explode(F.sequence(F.greatest("a.t_start", "b.t_start"), F.least("a.t_end", "b.t_end"))).alias("t")).distinct()
    return common.groupBy("series_id").agg(F.count("*").alias("points"))
