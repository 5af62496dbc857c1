"""Discretisation by numpy on Arrow batches: the same letters as the column expressions, by prefix sums and one pass."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .discretize import DIGITS, LETTERS, Spec, breakpoints

#: Series that are worded at once.
TOGETHER = 128
CODES = np.frombuffer(LETTERS.encode(), dtype="S1")
WORDS = T.ArrayType(T.StructType([T.StructField("pos_first", T.IntegerType()), T.StructField("pos_last", T.IntegerType()), T.StructField("word", T.StringType())]))


def znorm(v: np.ndarray) -> np.ndarray:
    sd = v.std() if len(v) else 0.0
    return (v - v.mean()) / sd if sd else v * 0.0


def segment_means(z: np.ndarray, w: int, starts: np.ndarray, length: int) -> np.ndarray:
    """Means of w segments of each window; the edges of a segment may lie inside a point, which then counts in part."""
    sums = np.r_[0.0, np.cumsum(z), 0.0]
    edges = np.arange(w + 1) * length
    whole, part = edges // w, (edges % w) / w
    at = starts[:, None] + whole[None, :]
    value = np.r_[z, 0.0]
    upto = sums[at] + part[None, :] * value[at]
    return np.diff(upto, axis=1) * w / length


def letters(means: np.ndarray, a: int) -> np.ndarray:
    """A string for each row of means."""
    codes = CODES[np.searchsorted(np.array(breakpoints(a)), np.round(means, DIGITS), side="right")]
    return np.ascontiguousarray(codes).view(f"S{means.shape[1]}").ravel().astype(str)


def words(values: np.ndarray, spec: Spec) -> list[tuple[int, int, str]]:
    n = len(values)
    if not n:
        return []
    z = znorm(values) if spec.normalize in ("series", "both") else values
    size = spec.window_of(n)
    starts = np.arange(0, n - size + 1, spec.step)
    if spec.normalize in ("window", "both"):
        found = np.concatenate([letters(segment_means(znorm(z[p : p + size]), spec.w, np.zeros(1, int), size), spec.a) for p in starts])
    else:
        found = letters(segment_means(z, spec.w, starts, size), spec.a)
    if not spec.numerosity:
        return [(int(p), int(p), w) for p, w in zip(starts, found, strict=True)]
    first = np.flatnonzero(np.r_[True, found[1:] != found[:-1]])
    last = np.r_[first[1:] - 1, len(found) - 1]
    return [(int(starts[i]), int(starts[j]), found[i]) for i, j in zip(first, last, strict=True)]


def symbols(series: DataFrame, representation: str, spec: Spec) -> DataFrame:
    """series with words (representation words) or seq (chars, yslice) in place of values."""
    name, kind = ("words", WORDS) if representation == "words" else ("seq", T.StringType())
    schema = T.StructType([*[f for f in series.schema.fields if f.name != "values"], T.StructField(name, kind)])

    def one(v):
        v = np.asarray(v if v is not None else [], dtype=float)
        if representation == "words":
            return [dict(zip(("pos_first", "pos_last", "word"), x, strict=True)) for x in words(v, spec)]
        if not len(v):
            return ""
        z = znorm(v)
        return "".join(letters(z[:, None], spec.a)) if representation == "yslice" else letters(segment_means(z, spec.w, np.zeros(1, int), len(z)), spec.a)[0]

    def run(batches):
        for whole in batches:
            # Words are objects of Python, many times the size of a series: a few series at once.
            for at in range(0, len(whole), TOGETHER):
                pdf = whole.iloc[at : at + TOGETHER]
                out = pdf.drop(columns="values")
                out[name] = [one(v) for v in pdf["values"]]
                yield out

    return series.mapInPandas(run, schema)
