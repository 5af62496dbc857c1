"""Streams: time windows with watermarks, and window words and scores online.

online_words keeps, for each key, the last `length` values and the last word; a new value makes at most one word, and a word
equal to the last is not told again. A key's state does not grow. State and output follow the order of arrival within a key.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import fast
from ..functions.discretize import Spec

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A stream of event files, with t as a timestamp for watermarks."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path).withColumn("t", F.col("ts").cast("timestamp"))


def tumbling_counts(events: DataFrame, width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("t", late).groupBy(F.window("t", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "event_type", "n")


def session_counts(events: DataFrame, gap: str = "6 hours", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("t", late).groupBy(F.session_window("t", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", "w.start", "n")


def distinct_events(events: DataFrame, late: str = "2 hours") -> DataFrame:
    return events.withWatermark("t", late).dropDuplicatesWithinWatermark(["event_id"])


def purchases_after_clicks(events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Purchases up to an hour after a click of the same user."""
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("t").alias("ct"), F.col("event_id").alias("click_id")).withWatermark("ct", late)
    bought = events.where("event_type = 'purchase'").select("user_id", "t", "event_id").withWatermark("t", late)
    return bought.join(clicks, F.expr(f"user_id = cu and t > ct and t <= ct + interval {within}")).select("event_id", "click_id")


def online_words(points: DataFrame, spec: Spec, key: str = "user_id", order: str = "event_id", value: str = "value") -> DataFrame:
    """key, at (number of the window), word, of windows normalised each for itself. Points of one key in a batch are put in order."""
    size = spec.length or 16

    def step(key_, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held, seen, last = state.get if state.exists else ([], 0, "")
        held = list(held)
        pdf = pd.concat(list(batches)).sort_values(order)
        out = []
        for v in pdf[value]:
            held = (held + [float(v)])[-size:]
            seen += 1
            if len(held) == size:
                z = fast.znorm(np.array(held)) if spec.normalize in ("window", "both") else np.array(held)
                word = fast.letters(fast.segment_means(z, spec.w, np.zeros(1, int), size), spec.a)[0]
                if not spec.numerosity or word != last:
                    out.append((key_[0], seen - size, word))
                last = word
        state.update((held, seen, last))
        yield pd.DataFrame(out, columns=[key, "at", "word"])

    return points.select(key, order, value).groupBy(key).applyInPandasWithState(step, f"{key} long, at long, word string", "held array<double>, seen long, last string", "append", "NoTimeout")


def online_scores(words: DataFrame, model: list[tuple[str, float]]) -> DataFrame:
    """words with hits and score: the model, a few runs, is part of the plan, so no batch waits for a join."""
    hits = F.array(*[F.struct(F.lit(r).alias("run"), F.lit(float(b)).alias("beta")) for r, b in model])
    found = F.filter(hits, lambda f: F.contains(F.col("word"), f["run"]))
    return words.withColumn("hits", F.transform(found, lambda f: f["run"])).withColumn("score", F.aggregate(found, F.lit(0.0), lambda a, f: a + f["beta"]))
