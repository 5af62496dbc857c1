"""Measures of accuracy and cost. pred: series_id, cls, predicted. results: dataset, method, n_train, n_test, n_wrong, error, seconds."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

RESULTS = "dataset string, method string, params map<string,string>, n_train long, n_test long, n_wrong long, error double, seconds double, counters map<string,long>"


def error_rate(pred: DataFrame, *by: str) -> DataFrame:
    wrong = F.sum((~F.col("cls").eqNullSafe(F.col("predicted"))).cast("long"))
    return pred.groupBy(*by).agg(F.count("*").alias("n_test"), wrong.alias("n_wrong"), (wrong / F.count("*")).alias("error"))


def accuracy(pred: DataFrame, *by: str) -> DataFrame:
    return error_rate(pred, *by).select(*by, (1 - F.col("error")).alias("accuracy"))


def confusion(pred: DataFrame) -> DataFrame:
    return pred.groupBy("cls", "predicted").agg(F.count("*").alias("n"))


def confusion_cube(pred: DataFrame) -> DataFrame:
    return pred.cube("cls", "predicted").agg(F.count("*").alias("n"))


def recalls(pred: DataFrame) -> DataFrame:
    """cls, n, recall; their mean is the balanced accuracy."""
    return pred.groupBy("cls").agg(F.count("*").alias("n"), F.avg((F.col("cls") == F.col("predicted")).cast("int")).alias("recall"))


def balanced_error(pred: DataFrame) -> DataFrame:
    return recalls(pred).agg((1 - F.avg("recall")).alias("balanced_error"))


def paired(results: DataFrame, a: str, b: str) -> DataFrame:
    """Datasets on which a has a smaller, an equal and a larger error than b."""
    x = results.where(F.col("method") == a).select("dataset", F.col("error").alias("ea"))
    y = results.where(F.col("method") == b).select("dataset", F.col("error").alias("eb"))
    n = lambda c: F.count(F.when(c, 1))
    return x.join(y, "dataset").agg(n(F.col("ea") < F.col("eb")).alias("wins"), n(F.col("ea") == F.col("eb")).alias("ties"), n(F.col("ea") > F.col("eb")).alias("losses"))


def mean_rank(results: DataFrame) -> DataFrame:
    """method, mean_error, mean_rank; methods of one error share the mean of their ranks."""
    w = Window.partitionBy("dataset")
    ranked = results.withColumn("r", F.rank().over(w.orderBy("error")) + (F.count("*").over(Window.partitionBy("dataset", "error")) - 1) / 2.0)
    return ranked.groupBy("method").agg(F.avg("error").alias("mean_error"), F.avg("r").alias("mean_rank"))


def class_balance(series: DataFrame) -> DataFrame:
    """split, n, largest: rows and those of the commonest class; 1 - largest / n is the error of a constant answer."""
    return series.groupBy("split", "cls").count().groupBy("split").agg(F.sum("count").alias("n"), F.max("count").alias("largest"), F.count("*").alias("classes"))


def dataset_summary(series: DataFrame) -> DataFrame:
    """cls, n_train, n_test, min_length, max_length."""
    n = lambda s: F.count(F.when(F.col("split") == s, 1))
    return series.groupBy("cls").agg(n("train").alias("n_train"), n("test").alias("n_test"), F.min(F.size("values")).alias("min_length"), F.max(F.size("values")).alias("max_length"))


def compression(worded: DataFrame) -> DataFrame:
    """worded: values, all_words, words (after reduction). Points, windows, words and the share that reduction takes away."""
    return worded.agg(F.sum(F.size("values")).cast("long").alias("points"), F.sum(F.size("all_words")).cast("long").alias("windows"), F.sum(F.size("words")).cast("long").alias("words")).withColumn("saved", 1 - F.col("words") / F.col("windows"))


def loglog_slope(points: DataFrame, n: str = "n", seconds: str = "seconds") -> DataFrame:
    """The power of n with which seconds grow."""
    return points.agg(F.regr_slope(F.log(seconds), F.log(n)).alias("slope"))


def timed(spark: SparkSession, dataset: str, method: str, train: DataFrame, test: DataFrame, run: Callable[[DataFrame, DataFrame], DataFrame], params: dict[str, str] | None = None, counters: dict[str, int] | None = None) -> DataFrame:
    """A row of results from one run of a method."""
    began = time.time()
    row = error_rate(run(train, test)).first()
    seconds = time.time() - began
    return spark.createDataFrame([(dataset, method, params or {}, train.count(), row["n_test"], row["n_wrong"] or 0, row["error"], seconds, counters or {})], RESULTS)
