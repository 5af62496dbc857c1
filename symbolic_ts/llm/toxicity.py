"""Toxicity by compression distance: two zstandard dictionaries, one of toxic and one of ordinary text.

The dictionaries hold the windows (words, lower case) that set the two kinds of training text apart most. Each window of
a document is compressed with either dictionary; the bytes that the toxic one saves, relative to the
window's length, are its gain. A document's evidence
is the number of distinct windows whose gain reaches a bar. The size of the toxic dictionary, the bar and the share of
toxic documents at each evidence are calibrated on training rows that made no dictionary.

Bounds: FIT_ROWS labelled documents of each kind, each of at most FIT_CHARS characters, are read for training; every
document is scored over its whole text.

Dictionaries trained by zstandard's own trainer (COVER) hold what is frequent in either kind, not what tells them apart; the README has
the figures of that way, and of windows of several words, neither of which separated the kinds.

Defined cases: a null or empty text has no evidence; without labels of both kinds every score is 0; a repeated label
counts each time; labels without a document are passed over; rows are scored each on its own, whatever ids repeat or lack; a very long
text is scored whole; an empty table gives an empty result; other columns, whatever their names, are not looked at, and drop_toxic()
keeps them.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import pandas as pd
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytescan import trim
from .work import documents, numbered, settle, small_batches, without

FIT_ROWS, FIT_CHARS = 1500, 20_000
#: Sizes of the toxic dictionary that calibration chooses from, and that of the ordinary one, in bytes.
SIZES, ORDINARY = (96, 192, 384, 768, 3072, 12288), 4096
#: Both dictionaries begin with this and every window ends with it: zstandard seeks no match in the last bytes.
TAIL = bytes(range(1, 13))
LEVEL = 6
#: Gains are counted in such parts of a window's length.
UNIT = 10
#: The most evidence that is told apart, and the most windows whose gain a worker remembers.
MOST, REMEMBERED = 4, 100_000


def windows(text: str | None) -> set[str]:
    return set(text.lower().split()) if text else set()


def _compressor(content: bytes) -> zstandard.ZstdCompressor:
    how = zstandard.ZstdCompressionParameters.from_level(LEVEL, write_content_size=False, write_checksum=False, write_dict_id=False, format=zstandard.FORMAT_ZSTD1_MAGICLESS)
    held = zstandard.ZstdCompressionDict(TAIL + content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    held.precompute_compress(compression_params=how)
    return zstandard.ZstdCompressor(dict_data=held, compression_params=how)


class Gain:
    """Bytes that the toxic dictionary saves on a window, in parts of UNIT of its length."""

    def __init__(self, toxic: bytes, ordinary: bytes):
        self.toxic, self.ordinary, self.known = _compressor(toxic), _compressor(ordinary), {}

    def learn(self, words: set[str]) -> None:
        fresh = [w for w in words if w not in self.known]
        if not fresh:
            return
        if len(self.known) + len(fresh) > REMEMBERED:
            self.known = {}
            fresh = list(words)
        framed = [b" " + w.encode("utf-8", "replace") + b" " + TAIL for w in fresh]
        a, b = self.ordinary.multi_compress_to_buffer(framed, threads=1), self.toxic.multi_compress_to_buffer(framed, threads=1)
        self.known.update((w, (len(a[i]) - len(b[i])) * UNIT // (len(framed[i]) - len(TAIL) - 2)) for i, w in enumerate(fresh))

    def evidence(self, words: set[str], bar: int) -> int:
        self.learn(words)
        known = self.known
        return sum(known[w] >= bar for w in words)


def _content(ranked: list[str], size: int) -> bytes:
    """Windows joined up to size, the strongest last, where zstandard reaches it at the least cost."""
    parts, used = [], 1
    for w in ranked:
        part = b" " + w.encode("utf-8", "replace")
        if used + len(part) <= size:
            parts.append(part)
            used += len(part)
    return b"".join(reversed(parts)) + b" "


def _ranked(one: Counter, n: int, other: Counter, m: int) -> list[str]:
    """Windows of one kind by the significance of their surplus of documents, the most telling first."""

    def z(w):
        p = (one[w] + other[w]) / (n + m)
        return (one[w] / n - other[w] / m) / math.sqrt(max(p * (1 - p), 1e-12) * (1 / n + 1 / m))

    scored = sorted(((-z(w), w) for w in one))
    return [w for s, w in scored if s < 0]


def fit(texts: list[tuple[str, int]], toxic_share: float = 0.5) -> dict | None:
    """The model from (text, label) pairs: dictionaries, bar and the score at each evidence; None without both kinds.

    toxic_share: that of all labelled documents; the sample has its own."""
    if not texts:
        return None
    sides = [[windows(t) for t, y in texts if y == k] for k in (0, 1)]
    if not all(sides):
        return None
    cut = [max(1, len(s) * 2 // 3) for s in sides]
    made, kept = [s[:c] for s, c in zip(sides, cut, strict=True)], [s[c:] or s for s, c in zip(sides, cut, strict=True)]
    df = [Counter(w for ws in s for w in ws) for s in made]
    ranked = [_ranked(df[k], len(made[k]), df[1 - k], len(made[1 - k])) for k in (0, 1)]
    ordinary, best = _content(ranked[0], ORDINARY), None
    n = sum(map(len, kept))
    weight = [n * (1 - toxic_share) / len(kept[0]), n * toxic_share / len(kept[1])]
    for size in SIZES:
        toxic = _content(ranked[1], size)
        gain = Gain(toxic, ordinary)
        for s in kept:
            for ws in s:
                gain.learn(ws)
        for bar in range(2, UNIT + 2):
            found = [Counter(min(gain.evidence(ws, bar), MOST) for ws in s) for s in kept]
            counts = [{m: found[k][m] * weight[k] for m in range(MOST + 1)} for k in (0, 1)]
            share = [(counts[1][m] + 0.1) / (counts[0][m] + counts[1][m] + 0.5) for m in range(MOST + 1)]
            for m in range(1, MOST + 1):
                share[m] = max(share[m], share[m - 1])
            loss = -sum(counts[1][m] * math.log(max(share[m], 1e-3)) + counts[0][m] * math.log(max(1 - share[m], 1e-3)) for m in range(MOST + 1))
            if best is None or loss < best[0] - 1e-9:
                best = (loss, {"toxic": toxic, "ordinary": ordinary, "bar": bar, "share": share})
    return best[1]


def training_texts(docs: DataFrame, labels: DataFrame, text_col: str = "text", rows: int = FIT_ROWS) -> tuple[list[tuple[str, int]], float]:
    """(text, label) pairs and the toxic share of all labels. Labelled texts whose crc32(doc_id) mod 5 is not 0, at most rows of each kind, by a hash of their id."""
    usable = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out("doc_id")).select("doc_id", "toxic")
    order = [F.xxhash64(F.col("doc_id").cast("string")), F.col("doc_id")]
    chosen = usable.where("toxic = 0").orderBy(*order).limit(rows).unionByName(usable.where("toxic = 1").orderBy(*order).limit(rows))
    found = docs.select("doc_id", F.col(f"`{text_col}`").cast("string").alias("text")).where(F.length("text") <= FIT_CHARS).join(F.broadcast(chosen), "doc_id")
    share = usable.agg(F.avg("toxic")).first()[0]
    return [(t, y) for t, y, _ in sorted(((r["text"], r["toxic"], r["doc_id"]) for r in found.collect()), key=lambda x: (str(x[2])[::-1], x[1], x[0]))], share


def held_out(id_col: str):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def scorer(model: dict | None):
    """A pandas function of a text column that gives the score, 0 to 1."""

    @F.pandas_udf("double")
    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        gain = Gain(model["toxic"], model["ordinary"]) if model else None
        for texts in batches:
            yield pd.Series([model["share"][min(gain.evidence(windows(t), model["bar"]), MOST)] if gain else 0.0 for t in texts], dtype="float64")
        del gain
        trim()

    return score


def toxicity(docs: DataFrame, labels: DataFrame, text_col: str = "text"):
    """A column with the score of text_col, by a model trained on the labelled documents."""
    model = fit(*training_texts(docs, labels, text_col))
    trim()
    return scorer(model)(F.col(f"`{text_col}`").cast("string"))


def scored(docs: DataFrame, labels: DataFrame, text_col: str, *cols) -> DataFrame:
    """cols and score of every row, written to the scratch folder in batches of bounded size."""
    with small_batches(docs.sparkSession):
        return settle(docs.select(*cols, toxicity(docs, labels, text_col).alias("score")))


def drop_toxic(docs: DataFrame, labels: DataFrame, bar: float = 0.5, text_col: str = "text") -> DataFrame:
    """The documents whose score is below bar, with all their columns."""
    told, row = numbered(docs)
    gone = scored(told, labels, text_col, row).where(F.col("score") >= bar).select(row)
    return without(told, settle(gone), row)


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet")
    return scored(docs, labels, "text", "doc_id", held_out("doc_id").alias("held_out")).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
