"""Weighted fair queueing of sources to target weights (DataFrame functions only).

Documents of a source are shuffled by a hash of their id. A copy's virtual finish time is the source's words up to and
including it, over the source's target; all copies sorted by that time and cut at the budget are the mix. Running sums
and the cut are made over hash ranges, so no source and no time range lies in one task.

There is a row per source in one task (targets are filled like vessels, in the order of their caps), so sources are meant
to be far fewer than documents.

Defined cases: a null text has no words, and a very long one is one document; a null source is a source, the last;
documents without words are in the result and add nothing; rows are told apart by their place, so repeated rows, and rows
that share an id or have none, are documents of their own; ties in the shuffled order go by id, size, place; an empty
table gives an empty mix; other columns are not looked at, and fair_order() keeps them, whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .work import documents, fresh, numbered, settle

WORD = r"[^\x20\x09-\x0D]+"
#: Ranges that a pass of the search for the cut counts; so many sums come to the driver.
RANGES = 4096


def word_count(text) -> F.Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: Sequence[int], share_num: int, share_den: int, epochs: int) -> DataFrame:
    """Water filling: source, source_size, rank, target. One row per source, so its windows are small."""
    w = Window.orderBy(F.col("source").isNull(), "source")
    ranked = sizes.withColumn("rank", F.row_number().over(w) - 1)
    ranked = ranked.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.pmod("rank", F.lit(len(weights))) + 1).cast("int")).cast("long"))
    ranked = ranked.withColumn("most", F.col("source_size") * epochs)
    fill = Window.orderBy(F.col("most") / F.col("weight"), "rank")
    before, every = fill.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    total, full, rest = F.sum("source_size").over(every), F.coalesce(F.sum("most").over(before), F.lit(0)), F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    level = (total * share_num - full * share_den).cast("double") / (rest * share_den).cast("double")
    filled = ranked.withColumns({"level": level, "at": F.row_number().over(fill)})
    first = F.min(F.when(F.col("weight") * F.col("level") < F.col("most"), F.struct("at", "level"))).over(every)
    filled = filled.withColumn("first", first)
    target = F.when(F.col("first").isNull() | (F.col("at") < F.col("first.at")), F.col("most").cast("double")).otherwise(F.col("weight") * F.col("first.level"))
    return filled.select("source", "source_size", "rank", target.alias("target"))


class FairMix:
    """rows: a document each, with size, target and its words of the source so far; cut: (finish, rank) of the last copy taken."""

    def __init__(self, docs: DataFrame, weights: Sequence[int] = (1,), share: tuple[int, int] = (1, 1), epochs: int = 1, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix"):
        self.epochs, (self.num, self.den) = epochs, share
        self.docs, self.row = numbered(docs)
        key = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(f"`{id_col}`").cast("string"), F.lit(""))))
        sized = settle(self.docs.select(F.col(self.row).alias("row"), F.col(f"`{id_col}`").alias("id"), F.col(f"`{source_col}`").cast("string").alias("source"), word_count(F.col(f"`{text_col}`")).alias("size"), key.alias("key")))
        sizes = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
        self.sources = settle(targets(sizes, weights, self.num, self.den, epochs))
        # Ranges of the shuffled order: two levels of 4096, as hexadecimal digits of the hash.
        ranged = sized.withColumns({"coarse": F.substring("key", 1, 3), "fine": F.substring("key", 4, 3)})
        fine = ranged.groupBy("source", "coarse", "fine").agg(F.sum("size").alias("held"))
        coarse = fine.groupBy("source", "coarse").agg(F.sum("held").alias("held"))
        upto = lambda *by: Window.partitionBy(*by[:-1]).orderBy(by[-1]).rowsBetween(Window.unboundedPreceding, -1)
        coarse = coarse.select("source", "coarse", F.coalesce(F.sum("held").over(upto("source", "coarse")), F.lit(0)).alias("before_coarse"))
        fine = fine.select("source", "coarse", "fine", F.coalesce(F.sum("held").over(upto("source", "coarse", "fine")), F.lit(0)).alias("before_fine"))
        offsets = self._join(fine, coarse, ["source", "coarse"]).select("source", "coarse", "fine", (F.col("before_coarse") + F.col("before_fine")).alias("before"))
        inside = Window.partitionBy("source", "coarse", "fine").orderBy("key", "id", "size", "row").rowsBetween(Window.unboundedPreceding, 0)
        summed = self._join(ranged.withColumn("within", F.sum("size").over(inside)), offsets, ["source", "coarse", "fine"])
        summed = self._join(summed, F.broadcast(self.sources), ["source"])
        self.rows = settle(summed.select("row", "id", "source", "size", "source_size", "rank", "target", (F.col("before") + F.col("within")).alias("upto")))
        self.total = self.sources.agg(F.sum("source_size")).first()[0] or 0

    @staticmethod
    def _join(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
        """left join on keys in which null equals null."""
        right = right.select(*[F.col(k).alias(f"_{k}") if k in keys else F.col(k) for k in right.columns])
        on = [left[k].eqNullSafe(right[f"_{k}"]) if k == "source" else left[k] == right[f"_{k}"] for k in keys]
        return left.join(right, on, "left").drop(*[f"_{k}" for k in keys])

    def copies(self) -> DataFrame:
        """A row per document and epoch, with its virtual finish time; documents without words stand outside the queue."""
        epoch = F.explode(F.sequence(F.lit(0), F.lit(self.epochs - 1))).alias("epoch")
        out = self.rows.where((F.col("size") > 0) & (F.col("target") > 0)).select("*", epoch)
        return out.withColumn("finish", (F.col("source_size") * F.col("epoch") + F.col("upto")).cast("double") / F.col("target"))

    def cut(self) -> tuple[float, int] | None:
        """(finish, rank) of the last copy within the budget; sums over ever narrower ranges of time lead to it."""
        copies, low, width, before = self.copies().select("finish", "rank", "size"), 0.0, float(self.epochs * 2), 0
        while True:
            step = width / RANGES
            place = F.least(F.floor((F.col("finish") - F.lit(low)) / F.lit(step)), F.lit(RANGES)).cast("int")
            inside = copies.where((F.col("finish") >= low)) if width >= self.epochs * 2 else copies.where((F.col("finish") >= low) & (F.col("finish") < low + width))
            held = sorted(tuple(r) for r in inside.groupBy(place.alias("place")).agg(F.sum("size"), F.count("*")).collect())
            for at, size, n in held:
                if (before + size) * self.den > self.num * self.total:
                    break
                before += size
            else:
                return None  # all copies fit
            if n <= 10_000 or step < 1e-12:
                break
            if at >= RANGES:
                low, width = low + width, width * RANGES
                continue
            low, width = low + at * step, step
        lo = low + at * step
        last = inside.where(place == at).select("finish", "rank", "size", F.sum("size").over(Window.orderBy("finish", "rank")).alias("upto"))
        fits = last.where((F.col("upto") + before) * self.den <= self.num * self.total).agg(F.max(F.struct("finish", "rank"))).first()[0]
        return (fits["finish"], fits["rank"]) if fits else (lo, -1)

    def mix(self) -> DataFrame:
        """The copies that the mix takes: row, id, source, epoch, finish, rank. Sort by finish and rank for its order."""
        cut, copies = self.cut(), self.copies()
        return copies if cut is None else copies.where(self._inside(F.col("finish"), cut))

    @staticmethod
    def _inside(finish: F.Column, cut: tuple[float, int] | None) -> F.Column:
        return F.lit(True) if cut is None else (finish < cut[0]) | ((finish == cut[0]) & (F.col("rank") <= cut[1]))

    def summary(self) -> DataFrame:
        """A row per document: id, size, source_size, target, taken."""
        cut = self.cut()
        taken = F.lit(0)
        for epoch in range(self.epochs):
            finish = (F.col("source_size") * epoch + F.col("upto")).cast("double") / F.when(F.col("target") > 0, F.col("target"))
            taken = taken + F.when((F.col("size") > 0) & self._inside(finish, cut), 1).otherwise(0)
        return self.rows.select("id", "size", "source_size", "target", (F.col("size") * taken).cast("long").alias("taken"))


def fair_order(mixed: FairMix) -> DataFrame:
    """The mixed documents in queue order, range-sorted by virtual finish time, with mix_epoch and mix_finish.

    A document meets its finish times once, by its place, and is copied only on the way to their ranges. The times grow
    with the documents, so they are never broadcast."""
    docs, cut, rank = mixed.docs, mixed.cut(), fresh(mixed.docs, "_rank")
    at = fresh(docs, "_at")
    finish = lambda e: (F.col("source_size") * e + F.col("upto")).cast("double") / F.col("target")
    copies = [F.when(mixed._inside(finish(e), cut), F.struct(F.lit(e).alias("epoch"), finish(e).alias("finish"))) for e in range(mixed.epochs)]
    taken = mixed.rows.where((F.col("size") > 0) & (F.col("target") > 0)).select(F.col("row").alias(mixed.row), F.col("rank").alias(rank), F.filter(F.array(*copies), lambda x: x.isNotNull()).alias(at))
    met = docs.join(taken.where(F.size(at) > 0).hint("merge"), mixed.row).withColumn(at, F.explode(at))
    time = fresh(docs, "mix_finish")
    out = met.select(*[f"`{c}`" for c in docs.columns if c != mixed.row], F.col(f"{at}.epoch").alias(fresh(docs, "mix_epoch")), F.col(f"{at}.finish").alias(time), rank)
    return out.orderBy(time, rank).drop(rank)


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return FairMix(documents(spark, sf_dir), weights=(3, 1, 2), share=(3, 2), epochs=2).summary().withColumnRenamed("id", "doc_id")


OP7_SQL = r"""
WITH d AS (SELECT doc_id, source, md5('mix:' || doc_id) AS key, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source IS NULL, source) - 1 AS rank FROM d GROUP BY source),
w AS (SELECT *, CASE rank % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS weight, 2 * source_size AS most FROM s),
f AS (SELECT *, row_number() OVER (ORDER BY most / weight, rank) AS pos,
    (3 * sum(source_size) OVER () - 2 * coalesce(sum(most) OVER (ORDER BY most / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
    / (2 * (sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY most / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)))::DOUBLE AS level FROM w),
u AS (SELECT min(pos) AS at0, arg_min(level, pos) AS level0 FROM f WHERE weight * level < most),
t AS (SELECT source, source_size, rank, CASE WHEN at0 IS NULL OR pos < at0 THEN most::DOUBLE ELSE weight * level0 END AS target FROM f, u),
r AS (SELECT d.doc_id, d.size, t.*, CAST(sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
c AS (SELECT r.doc_id, r.size, r.rank, (source_size * e.epoch + upto)::DOUBLE / target AS finish FROM r, (VALUES (0), (1)) e(epoch) WHERE size > 0 AND target > 0),
q AS (SELECT doc_id, size, sum(size) OVER (ORDER BY finish, rank ROWS UNBOUNDED PRECEDING) AS so_far FROM c),
k AS (SELECT doc_id, sum(size) AS taken FROM q WHERE 2 * so_far <= 3 * (SELECT sum(source_size) FROM s) GROUP BY doc_id)
SELECT r.doc_id, r.size, r.source_size, r.target, CAST(coalesce(k.taken, 0) AS BIGINT) AS taken FROM r LEFT JOIN k USING (doc_id)
"""
