"""Regular-expression matches with their places, from DataFrame functions alone.

A match is struct(kind, s, e, hit): code points, end exclusive. Matches are marked in the text, the marked text is split at
the marks, and running sums of the pieces' lengths give the places, in n log n steps for n matches.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Mark around matches; in the text it gives way to another character that no pattern takes.
MARK, OTHER = "\x01", "\x02"
SPAN = "array<struct<kind:string,s:int,e:int,hit:string>>"


def unmarked(text: Column) -> Column:
    """The text (null: empty) without the mark, every place unchanged."""
    text = F.coalesce(text, F.lit(""))
    return F.when(F.contains(text, F.lit(MARK)), F.translate(text, MARK, OTHER)).otherwise(text)


def _upto(lengths: Column) -> Column:
    """Running sums of an array of int, by doubling: n log n steps for n elements."""
    steps = F.filter(F.array(*[F.lit(1 << k) for k in range(31)]), lambda step: step < F.size(lengths))
    return F.aggregate(steps, lengths, lambda acc, step: F.transform(acc, lambda x, i: x + F.coalesce(F.get(acc, i - step), F.lit(0))))


def find(text: Column, pattern: str, kind: str, only_if: Column | None = None, passes=None, context: int = 0) -> Column:
    """All leftmost non-overlapping matches in unmarked text, as an array of struct(kind, s, e, hit).

    only_if: a cheap condition without which the text has no match. passes: which matches stay. context: with that many
    characters that stand before a match, after the one before it, as a fifth field."""
    pieces = F.split(F.regexp_replace(text, pattern, f"{MARK}$0{MARK}"), MARK)
    none = F.from_json(F.lit("[]"), SPAN.replace("hit:string", "hit:string,before:string") if context else SPAN)

    def hits(p: Column) -> Column:
        # Every second piece is a match; it ends where the lengths up to it reach.
        ends = _upto(F.transform(p, lambda x: F.length(x)))
        every = F.filter(F.arrays_zip(p.alias("hit"), ends.alias("e"), F.concat(F.array(F.lit("")), p).alias("gap")), lambda x, i: i % 2 == 1)
        before = lambda x: [F.substring(x["gap"], -context, context).alias("before")] if context else []
        found = F.filter(every, lambda x: x["hit"].isNotNull())
        return F.transform(found, lambda x: F.struct(F.lit(kind).alias("kind"), (x["e"] - F.length(x["hit"])).alias("s"), x["e"].alias("e"), x["hit"].alias("hit"), *before(x)))

    # An array of one element, so that the pieces are made once.
    found = F.when(F.size(pieces) > 1, F.get(F.transform(F.array(pieces), hits), F.lit(0))).otherwise(none)
    if passes is not None:
        found = F.filter(found, lambda x: passes(x["hit"]))
    return F.when(only_if, found).otherwise(none) if only_if is not None else found


def overlapping(spans: DataFrame, others: DataFrame, scope: int, reach: int = 0, also=None) -> DataFrame:
    """(row, at) of the spans that one of others overlaps, or comes within reach of: an interval join.

    spans: row, at, s, e; others: row, s, e. Both are dealt to ranges of scope characters, each to all it lies in (others:
    to those within reach too), and meet by row and range; also(a, b): a further condition on the pair's columns."""
    a = spans.withColumn("range", F.explode(F.sequence(F.floor(F.col("s") / scope), F.floor(F.col("e") / scope)))).alias("a")
    b = others.withColumn("range", F.explode(F.sequence(F.floor((F.col("s") - reach) / scope), F.floor((F.col("e") + reach) / scope)))).distinct().alias("b")
    near = (F.col("a.row") == F.col("b.row")) & (F.col("a.range") == F.col("b.range"))
    within = (F.col("b.s") <= F.col("a.e") + reach) & (F.col("b.e") >= F.col("a.s") - reach) if reach else (F.col("b.s") < F.col("a.e")) & (F.col("b.e") > F.col("a.s"))
    near = near & within & (also if also is not None else F.lit(True))
    return a.join(b, near, "left_semi").select("row", "at").distinct()


def replaced(text: Column, spans: Column, by, chunk: int = 4096) -> Column:
    """text with each of spans (sorted structs with s and e) replaced by by(span); of overlapping ones the first speaks for all.

    A text is read in chunks, so that a place in it is found without a walk from its beginning."""
    ends = F.transform(spans, lambda x: x["e"])
    # How far the spans reach up to each, by doubling as in running sums.
    steps = F.filter(F.array(*[F.lit(1 << k) for k in range(31)]), lambda step: step < F.size(spans))
    reach = F.aggregate(steps, ends, lambda acc, step: F.transform(acc, lambda x, i: F.greatest(x, F.get(acc, i - step))))
    met = F.filter(F.arrays_zip(spans.alias("x"), F.concat(F.array(F.lit(0)), reach).alias("at")), lambda z: z["x"].isNotNull())

    def out(chunks: Column) -> Column:
        def between(a: Column, b: Column) -> Column:
            first, last = F.floor(a / chunk).cast("int"), F.floor(b / chunk).cast("int")
            return F.substring(F.array_join(F.slice(chunks, first + 1, last - first + 1), ""), a - first * chunk + 1, b - a)

        parts = F.transform(met, lambda z: F.when(z["x"]["s"] >= z["at"], F.concat(between(z["at"], z["x"]["s"]), by(z["x"]))).otherwise(""))
        return F.concat(F.array_join(parts, ""), between(F.array_max(ends), F.length(text)))

    return F.get(F.transform(F.array(F.regexp_extract_all(text, F.lit(f"(?s).{{1,{chunk}}}"), F.lit(0))), out), F.lit(0))


def digits(hit: Column) -> Column:
    return F.regexp_replace(hit, r"[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the Luhn check; from the right, every second digit counts double."""
    places = F.transform(F.split(F.reverse(number), ""), lambda d, i: _luhn_digit(d.cast("int"), i))
    return F.pmod(F.aggregate(places, F.lit(0), lambda a, b: a + b), F.lit(10)) == 0


def _luhn_digit(d: Column, i: Column) -> Column:
    return F.when(i % 2 == 1, F.when(d > 4, d * 2 - 9).otherwise(d * 2)).otherwise(d)


def listed(spans: Column, kinds: list[str]) -> Column:
    """kind:start:end of spans by start, then kind in the order given, comma-joined."""
    order = lambda x: F.struct(x["s"].alias("s"), F.array_position(F.array(*map(F.lit, kinds)), x["kind"]).alias("k"), x["e"].alias("e"), x["kind"].alias("kind"))
    return F.array_join(F.transform(F.array_sort(F.transform(spans, order)), lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")
