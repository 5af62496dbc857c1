"""Benchmark decontamination: a broadcast hash set of normalised benchmark n-grams, met by the windows of every document.

A window is n consecutive words of an item, or all words of a shorter item. Short grams at spaced places of a document
are looked up first: with a gram of g words every (m - g + 1) words, each window of m words holds one of them whole, so a document in
which none is known has no hit. In the others each window's hash is looked up, and hits are verified word by word.
Sets of up to SENT hashes are broadcast; of a larger one, only the join's strategy differs.

Defined cases: null texts and items have no words and no windows; an item without an id counts for words, not for
items; rows are told apart by their place, so repeated rows and rows that share an id or have none are handled each on its own; a very
long text is looked up whole; empty tables give no hits; other columns, whatever their names, are not looked at and stay.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .work import documents, fresh, likely, numbered, settle, without

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Words of the grams that are looked up first.
GRAM = 4
#: The most rows of a set that is broadcast.
SENT = 2_000_000


def normalised_words(text: Column) -> Column:
    text = F.coalesce(text, F.lit(""))
    plain = F.length(text) == F.octet_length(text)
    return F.regexp_extract_all(F.when(plain, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER)), F.lit(WORD), F.lit(0))


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(F.translate(text, UPPER, LOWER), F.lit(WORD)), F.lit(0)).cast("long")


def _hash(words: Column, start: Column, n: int, m: int) -> Column:
    """Hash of n words from the 0-based start, as part of a window of m."""
    return F.xxhash64(F.lit(m), *[F.get(words, start + i) for i in range(n)])


def _sent(rows: DataFrame) -> DataFrame:
    """rows, settled; marked for broadcast where they are few enough."""
    rows = settle(rows)
    return F.broadcast(rows) if rows.count() <= SENT else rows


def benchmark_windows(items: DataFrame, n: int, id_col: str, text_col: str) -> DataFrame:
    """Distinct windows: m, words (joined by a space), hash, items (ids as strings)."""
    words = items.select(F.col(id_col).cast("string").alias("item"), normalised_words(F.col(text_col)).alias("words")).where(F.size("words") > 0)
    m = F.least(F.size("words"), F.lit(n))
    each = words.select("item", m.alias("m"), F.explode(F.transform(F.sequence(F.lit(1), F.size("words") - m + 1), lambda i: F.slice("words", i, m))).alias("window"))
    return each.groupBy("m", "window").agg(F.collect_set("item").alias("items")).select("m", "window", F.array_join("window", " ").alias("words"), "items")


class Decontamination:
    """hits: verified windows of documents; report(): a row per document."""

    def __init__(self, docs: DataFrame, items: DataFrame, n: int = 10, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text"):
        self.docs, self.row = numbered(docs)
        self.id, self.text = F.col(f"`{id_col}`"), F.col(f"`{text_col}`").cast("string")
        windows = settle(benchmark_windows(items, n, item_id, item_text))
        lengths = sorted(r[0] for r in windows.select("m").distinct().collect())
        words, size = F.col("words"), F.size("words")
        rows = self.docs.select(F.col(self.row).alias("row"), normalised_words(self.text).alias("words"))
        at = lambda last, step: F.sequence(F.lit(0), F.greatest(last, F.lit(0)), F.lit(step))
        known, grams, whole, hashes = None, F.array().cast("array<bigint>"), None, F.array().cast("array<struct<m:int,at:int,hash:bigint>>")
        for m in lengths:
            g, own = min(GRAM, m), windows.where(F.col("m") == m)
            some = own.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(m - g)), lambda i: _hash(F.col("window"), i, g, m))).alias("hash"))
            known = some if known is None else known.unionByName(some)
            some = own.select(_hash(F.col("window"), F.lit(0), m, m).alias("hash"))
            whole = some if whole is None else whole.unionByName(some)
            spaced = F.transform(at(size - g, m - g + 1), lambda i: _hash(words, i, g, m))
            every = F.transform(at(size - m, 1), lambda i: F.struct(F.lit(m).alias("m"), i.alias("at"), _hash(words, i, m, m).alias("hash")))
            grams = F.concat(grams, F.when(size >= m, spaced).otherwise(F.array().cast("array<bigint>")))
            hashes = F.concat(hashes, F.when(size >= m, every).otherwise(F.array().cast("array<struct<m:int,at:int,hash:bigint>>")))
        if known is None:
            known = whole = windows.select(F.lit(0).cast("long").alias("hash"))
        seen = settle(rows.select("row", F.explode(grams).alias("hash")).join(_sent(known.distinct()), "hash", "left_semi").select("row").distinct())
        met = settle(likely(rows, seen, "row").join(seen, "row", "left_semi"))
        found = met.select("row", F.explode(hashes).alias("x")).select("row", "x.*").join(_sent(whole.distinct()), "hash", "left_semi")
        found = met.join(found.groupBy("row").agg(F.collect_list(F.struct("m", "at")).alias("found")), "row")
        texts = F.transform("found", lambda x: F.struct(x["m"].alias("m"), x["at"].alias("at"), F.array_join(F.slice(words, x["at"] + 1, x["m"]), " ").alias("words")))
        found = found.select("row", F.explode(texts).alias("x")).select("row", "x.*")
        self.hits = settle(found.join(_sent(windows.drop("window")), ["m", "words"]).select("row", "m", "at", "items"))

    def _by_row(self) -> DataFrame:
        reach = F.array_sort(F.collect_set(F.struct("at", "m")))
        covered = F.aggregate(
            "reach",
            F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("n")),
            lambda acc, x: F.struct(F.greatest(acc["end"], x["at"] + x["m"]).alias("end"), (acc["n"] + F.greatest(x["at"] + x["m"] - F.greatest(acc["end"], x["at"]), F.lit(0))).alias("n")),
            lambda acc: acc["n"],
        )
        grouped = self.hits.groupBy("row").agg(reach.alias("reach"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"))
        return grouped.select("row", covered.alias("n_hit"), "items", "reach")

    def report(self) -> DataFrame:
        """id, n_words, n_hit, items (sorted strings), reach (sorted word ranges at, m)."""
        none = F.from_json(F.lit("[]"), "array<string>")
        rows = self.docs.select(F.col(self.row).alias("row"), self.id.alias("id"), word_count(self.text).alias("n_words")).join(self._by_row(), "row", "left")
        return rows.select("id", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", none).alias("items"), "reach")


def remove_documents(docs: DataFrame, items: DataFrame, n: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents in which no window of the benchmark occurs, with all their columns."""
    found = Decontamination(docs, items, n, id_col, text_col)
    return without(found.docs, settle(found.hits.select(F.col("row").alias(found.row)).distinct()), found.row)


def remove_spans(docs: DataFrame, items: DataFrame, n: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All documents, with the words of hits taken out of their texts, each with the characters up to the next word."""
    found = Decontamination(docs, items, n, id_col, text_col)
    reach, text = fresh(found.docs, "_reach"), F.col(f"`{text_col}`")
    ranges = found._by_row().select(F.col("row").alias(found.row), F.col("reach").alias(reach))
    parts = F.regexp_extract_all(text, F.lit(r"(?s)([^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+)[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*"), F.lit(0))
    lead = F.regexp_extract(text, r"^[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*", 0)
    kept = F.filter(parts, lambda w, i: ~F.exists(reach, lambda r: (i >= r["at"]) & (i < r["at"] + r["m"])))
    left = found.docs.join(ranges, found.row, "left")
    return left.withColumn(text_col, F.when(F.col(reach).isNull(), text).otherwise(F.concat(lead, F.array_join(kept, "")))).select(*[f"`{c}`" for c in docs.columns])


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = Decontamination(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet")).report()
    return found.select(
        F.col("id").alias("doc_id"), "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


OP10_SQL = r"""
WITH b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark WHERE text IS NOT NULL),
bw AS (SELECT item, least(len(w), 10) AS m, unnest(list_transform(range(1, greatest(len(w) - 10, 0) + 2), lambda i: array_to_string(w[i:i + least(len(w), 10) - 1], ' '))) AS gram FROM b WHERE len(w) > 0),
d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
ms AS (SELECT DISTINCT m FROM bw),
dw AS (SELECT doc_id, m, unnest(range(1, len(w) - m + 2)) AS i, w FROM d, ms WHERE len(w) >= m),
h AS (SELECT doc_id, i, dw.m, item FROM dw JOIN bw ON bw.m = dw.m AND bw.gram = array_to_string(w[i:i + dw.m - 1], ' ')),
c AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + m)) AS p FROM h) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN t USING (doc_id)
"""
