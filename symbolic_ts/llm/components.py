"""Connected components of a table of links, by alternating large and small stars.

Every round is two aggregations and joins; tables between rounds are written to the shared folder. A node that holds
many links meets them through a broadcast of at most HOT_KEYS rows. Rounds go on until no link changes, which takes
about the logarithm of the longest chain.

Defined cases: loops and repeated links do not matter; links with a null end are left out; an empty table gives an empty
result; other columns are not looked at."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .work import join_grouped, settle


def _star(links: DataFrame, total: int, large: bool) -> DataFrame:
    """links: (a, b), a < b. large: each node's larger neighbours move to the smallest of all; else its smaller ones."""
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else links.select(F.col("b").alias("a"), F.col("a").alias("b"))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("n"))
    met = join_grouped(both, least, ["a"], "n", 2 * total)
    if large:
        moved = met.where("b > a").select(F.col("m").alias("a"), "b")
    else:
        moved = met.select(F.col("m").alias("a"), "b").unionByName(least.select(F.col("m").alias("a"), F.col("a").alias("b")))
    return settle(moved.where("a < b").distinct())


def components(links: DataFrame) -> DataFrame:
    """(id, component): the smallest id that each linked id reaches. links: (a, b) in any order; loops do not matter."""
    now = settle(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    state = None
    while True:
        total, fresh = now.count(), now.agg(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()[0]
        if total == 0 or state == (total, fresh):
            break
        state = (total, fresh)
        now = _star(_star(now, total, True), total, False)
    return now.groupBy(F.col("b").alias("id")).agg(F.min("a").alias("component"))
