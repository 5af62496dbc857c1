"""Discretisation as column expressions: normalising, slicing along time (X) and value (Y), window words, reduction.

All of it is narrow: a series is an array in one row, and every function here maps arrays to arrays, so no plan made of
them has an exchange. Places count from 0. Segment means are rounded to DIGITS places before they meet a cut, so that every
engine gives the same letters whatever the order of its sums.
"""

from __future__ import annotations

from dataclasses import dataclass
from statistics import NormalDist

from pyspark.sql import Column
from pyspark.sql import functions as F

DIGITS = 9
LETTERS = "abcdefghijklmnopqrstuvwxyz"
WORDS_TYPE = "array<struct<pos_first:int,pos_last:int,word:string>>"


@dataclass(frozen=True)
class Spec:
    """How a series becomes words: window of `length` points or `frac` of the series, `w` letters of `a` symbols."""

    frac: float = 0.2
    w: int = 16
    a: int = 4
    length: int | None = None
    normalize: str = "series"
    numerosity: bool = True
    step: int = 1

    def window(self, n: Column) -> Column:
        size = F.lit(self.length) if self.length else F.floor(n * F.lit(self.frac)).cast("int")
        return F.least(F.greatest(size, F.lit(1)), n).cast("int")

    def window_of(self, n: int) -> int:
        return min(max(self.length or int(n * self.frac), 1), n)


#: The parameters that every experiment with fixed settings uses.
FIXED = Spec(frac=0.2, w=16, a=4)


def let(value: Column, body) -> Column:
    """body(value), with value worked out once however often body names it; inside lambdas an expression is evaluated anew each time."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def fold(values: Column) -> Column:
    """Sum from the left."""
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + x)


def rounded(x: Column, digits: int) -> Column:
    """x to so many places as DuckDB does it: the scaled number goes to the nearest whole one, halves away from 0, and a negative one keeps its sign at 0.

    Spark's round goes by the shortest decimal text of x, and has no negative zero."""
    p = x * 10.0**digits
    a = F.abs(p)
    whole = F.floor(a).cast("double")
    near = F.signum(p) * (whole + F.when(a - whole >= 0.5, 1.0).otherwise(0.0)) / 10.0**digits
    # From 2**52 on every number is whole.
    return F.when(a < 2.0**52, near).when(a == float("inf"), x).otherwise(p / 10.0**digits)


def mean(values: Column) -> Column:
    return fold(values) / F.size(values)


def deviation(values: Column, ddof: int = 0) -> Column:
    n = F.size(values) - ddof
    squares = let(mean(values), lambda m: fold(F.transform(values, lambda x: (x - m) * (x - m))))
    return F.sqrt(squares / F.when(n > 0, n))


def znorm(values: Column, ddof: int = 0, on_constant: str = "zeros") -> Column:
    """(x - mean) / deviation; a constant series becomes zeros, null or an error."""
    sd = F.coalesce(deviation(values, ddof), F.lit(0.0))
    scaled = lambda sd: let(mean(values), lambda m: F.transform(values, lambda x: (x - m) / sd))
    flat = {"zeros": F.transform(values, lambda x: x * 0.0), "null": F.lit(None), "error": F.raise_error(F.lit("constant series"))}[on_constant]
    return F.when(F.size(values) == 0, values).otherwise(let(sd, lambda sd: F.when(sd == 0, flat).otherwise(scaled(sd))))


def breakpoints(a: int) -> list[float]:
    """Cuts of the standard normal distribution into a parts of equal probability."""
    return [NormalDist().inv_cdf(i / a) for i in range(1, a)]


def width_cuts(a: int, lo: float, hi: float) -> list[float]:
    return [lo + (hi - lo) * i / a for i in range(1, a)]


def segment_means(values: Column, w: int, start: Column | int = 0, length: Column | None = None) -> Column:
    """w means of values[start : start + length]; where w does not divide the length, points count by their overlap.

    Every point stands for w equal copies and a segment for `length` of them, so overlaps are whole numbers; the copies
    are never made. It also stretches series shorter than w."""
    n = F.size(values) if length is None else length
    w_ = F.lit(w)

    def one(i: Column) -> Column:
        lo, hi = F.floor(i * n / w_).cast("int"), F.ceil((i + 1) * n / w_).cast("int")
        share = lambda j: (F.least((j + 1) * w_, (i + 1) * n) - F.greatest(j * w_, i * n)).cast("double")
        return F.aggregate(F.sequence(lo, hi - 1), F.lit(0.0), lambda acc, j: acc + share(j) * F.get(values, j + start)) / n

    return F.when(n > 0, F.transform(F.sequence(F.lit(0), w_ - 1), one))


def letter(x: Column, cuts: list[float] | Column) -> Column:
    """The symbol of a value: as many letters up as cuts are not above it."""
    r = F.round(x, DIGITS)
    if isinstance(cuts, list):
        out = F.lit(LETTERS[len(cuts)])
        for k in reversed(range(len(cuts))):
            out = F.when(r < cuts[k], LETTERS[k]).otherwise(out)
        return out
    return F.substring(F.lit(LETTERS), F.size(F.filter(cuts, lambda c: c <= r)) + 1, F.lit(1))


def encode(values: Column, cuts: list[float] | Column) -> Column:
    """The letters of all values as one string."""
    return F.array_join(F.transform(values, lambda x: letter(x, cuts)), "")


def yslice(values: Column, a: int, method: str = "gaussian", lo: float = -3.0, hi: float = 3.0, cuts=None) -> Column:
    """Letters of values: equal probability under a normal distribution, equal width between lo and hi, or given cuts."""
    if method == "gaussian":
        return encode(values, breakpoints(a))
    return encode(values, width_cuts(a, lo, hi) if method == "width" else cuts)


def sax_chars(values: Column, w: int, a: int) -> Column:
    """The whole series as w letters."""
    return encode(let(znorm(values), lambda z: segment_means(z, w)), breakpoints(a))


def tokens(values: Column, digits: int | None = None) -> Column:
    """Every distinct number is a symbol: its text, rounded first if digits is given."""
    return F.transform(values, lambda x: (F.round(x, digits) if digits is not None else x).cast("string"))


def xslice_tokens(values: Column, w: int, digits: int | None = None) -> Column:
    return tokens(let(znorm(values), lambda z: segment_means(z, w)), digits)


def repeat_points(values: Column, w: int) -> Column:
    """Every point w times: what segment_means does without making it. For teaching and tests."""
    return F.flatten(F.transform(values, lambda x: F.array_repeat(x, w)))


def sax_words(values: Column, spec: Spec = FIXED) -> Column:
    """The words of all windows, as array of struct(pos_first, pos_last, word); runs of one word are one entry if numerosity is on."""
    cuts = breakpoints(spec.a)

    def windows(z: Column, size: Column) -> Column:
        def word(p: Column) -> Column:
            if spec.normalize in ("window", "both"):
                return encode(let(znorm(F.slice(z, p + 1, size)), lambda x: segment_means(x, spec.w)), cuts)
            return encode(segment_means(z, spec.w, p, size), cuts)

        return F.transform(F.sequence(F.lit(0), F.size(z) - size, F.lit(spec.step)), lambda p: F.struct(p.alias("pos_first"), p.alias("pos_last"), word(p).alias("word")))

    z = znorm(values) if spec.normalize in ("series", "both") else values
    every = let(z, lambda z: windows(z, spec.window(F.size(z))))
    every = F.when(F.size(values) > 0, every).otherwise(F.from_json(F.lit("[]"), WORDS_TYPE))
    return let(every, collapse) if spec.numerosity else every


def collapse(words: Column) -> Column:
    """Runs of equal consecutive words as one entry from the first to the last place."""

    def step(acc: Column, x: Column) -> Column:
        last = F.element_at(acc, -1)
        longer = F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(last["pos_first"], x["pos_last"], last["word"])))
        return F.when((F.size(acc) > 0) & (F.get(acc, F.size(acc) - 1)["word"] == x["word"]), longer).otherwise(F.array_append(acc, x))

    return F.aggregate(words, F.from_json(F.lit("[]"), WORDS_TYPE), step)


def drop_repeats(words: Column) -> Column:
    """Entries whose word is not that of the entry before, by filter alone."""
    return F.filter(words, lambda x, i: (i == 0) | (x["word"] != F.get(words, i - 1)["word"]))


def texts(words: Column) -> Column:
    return F.transform(words, lambda x: x["word"])


def as_tokens(column: Column, unit: str) -> Column:
    """Learner input: segments of symbols. char: one segment of letters; word: one segment of words; within: a segment per word."""
    if unit == "char":
        return F.array(F.split(column, ""))
    if unit == "word":
        return F.array(texts(column))
    if unit == "within":
        return F.transform(texts(column), lambda w: F.split(w, ""))
    raise ValueError(unit)
