"""Files of labelled series: a line each, "label<TAB>v1<TAB>..."; models as JSON; results by dataset."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .datasets import split_of


def read_tsv(spark: SparkSession, path: str, separator: str = "\t") -> DataFrame:
    """series_id (a hash of the line), cls, split, values. Fields that are no numbers become NaN."""
    parts = F.split("value", separator)
    lines = spark.read.text(path).where("value <> ''").withColumn("series_id", F.abs(F.xxhash64("value")))
    cast = F.transform(F.slice(parts, 2, F.size(parts)), lambda x: F.coalesce(x.try_cast("double"), F.lit(float("nan"))))
    return lines.select("series_id", F.get(parts, F.lit(0)).alias("cls"), split_of(F.col("series_id")).alias("split"), cast.alias("values"))


def write_tsv(series: DataFrame, path: str, separator: str = "\t") -> None:
    line = F.concat_ws(separator, F.array(F.col("cls")), F.transform("values", lambda x: x.cast("string")))
    series.select(line.alias("value")).write.mode("overwrite").text(path)


def write_series(series: DataFrame, path: str) -> None:
    """Parquet, a folder per class and split, so that filters on either read no other files."""
    series.write.mode("overwrite").partitionBy("split", "cls").parquet(path)


SERIES = "series_id long, cls string, split string, values array<double>"


def read_files(spark: SparkSession, path: str, kind: str = "json") -> DataFrame:
    """Series as JSON lines, ORC or Parquet rows; the schema is given, so nothing is read to infer it. Columns that a file lacks are null."""
    return spark.read.schema(SERIES).format(kind).load(path)


def write_files(series: DataFrame, path: str, kind: str = "json") -> None:
    series.select("series_id", "cls", "split", "values").write.mode("overwrite").format(kind).save(path)


def write_bucketed(series: DataFrame, table: str, buckets: int = 64) -> None:
    """A table in buckets of series_id: joins and groups by it then need no shuffle."""
    series.write.mode("overwrite").bucketBy(buckets, "series_id").sortBy("series_id").saveAsTable(table)


def write_results(results: DataFrame, path: str) -> None:
    results.write.mode("append").partitionBy("dataset").parquet(path)
