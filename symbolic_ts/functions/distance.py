"""Distances between symbols and runs, tolerance, and neighbourhoods that turn a tolerant join into an equality."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def symbol_distance(a: Column, b: Column) -> Column:
    """Steps between two letters of the ordered alphabet."""
    return F.abs(F.ascii(a) - F.ascii(b))


def run_distance(a: Column, b: Column) -> Column:
    """Sum of symbol distances of runs of one length; null where lengths differ."""
    steps = F.zip_with(F.split(a, ""), F.split(b, ""), symbol_distance)
    return F.when(F.length(a) == F.length(b), F.aggregate(steps, F.lit(0), lambda acc, x: acc + x))


def runs_of(text: Column, k: Column | int) -> Column:
    """All runs of k letters, in order; none if the text is shorter."""
    k = F.lit(k) if isinstance(k, int) else k
    last = F.length(text) - k
    return F.when(last >= 0, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(0)) + 1), lambda i: F.substring(text, i, k))).otherwise(F.array().cast("array<string>"))


def min_distance(text: Column, run: Column) -> Column:
    """Least distance of the run to any stretch of its length; null where the run is longer than the text."""
    return F.array_min(F.transform(runs_of(text, F.length(run)), lambda s: run_distance(s, run)))


def matches(distance: Column, theta: int = 1, strict: bool = False) -> Column:
    """Within tolerance; theta itself counts unless strict."""
    return F.coalesce(distance < theta if strict else distance <= theta, F.lit(False))


def similarity(distance: Column, theta: int, a: int, normaliser: Column | int) -> Column:
    """1 - distance / ((a - 1) * normaliser) within tolerance, else 0. With the run's own length as normaliser it may rise with length."""
    n = F.lit(normaliser) if isinstance(normaliser, int) else normaliser
    return F.when(matches(distance, theta), 1.0 - distance / ((a - 1) * n)).otherwise(0.0)


def neighbours(run: Column, a: int, theta: int = 1) -> Column:
    """All runs of the alphabet within theta steps, the run itself among them: at most 2k + 1 for theta 1."""
    top = 96 + a
    out = F.array(run)
    for _ in range(theta):

        def around(r: Column) -> Column:
            moved = lambda d: F.transform(F.sequence(F.lit(1), F.length(r)), lambda i: F.when(F.ascii(F.substring(r, i, F.lit(1))).between(97 - d, top - d), F.concat(F.substring(r, F.lit(1), i - 1), F.chr(F.ascii(F.substring(r, i, F.lit(1))) + d), F.substring(r, i + 1, F.length(r)))))
            return F.concat(F.array(r), F.filter(F.concat(moved(1), moved(-1)), lambda x: x.isNotNull()))

        out = F.array_distinct(F.flatten(F.transform(out, around)))
    return out
