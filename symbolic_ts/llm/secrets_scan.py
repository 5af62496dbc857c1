"""Secrets: strict patterns, and weak parts of credentials that count only beside a complementary part (DataFrame functions only).

Parts have a role: identifier, secret or endpoint. A weak part is reported when a part of another role lies in the same
document within SCOPE characters. Parts are dealt to ranges of SCOPE characters, each to those it may reach into, and a
weak part asks in every range that it lies in, so it meets its complements by document, range and distance: an interval
join without all pairs of a document. Parts go through it without their text, as a long one is in many ranges.

Defined cases: a null text is empty and has no spans; repeated rows, and rows that share an id or have none, are handled each on
its own; a very long text is scanned whole; an empty table gives an empty result; other columns, whatever their names, are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .spans import SPAN, find, listed, overlapping, unmarked
from .work import documents, settle

BASE, WEAK = ["assign", "access", "hex"], ["key_id", "opaque", "endpoint"]
#: The strict patterns. A run of 16 hexadecimal digits or more is a whole run, and so is a key of 18 characters.
ASSIGN = r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
#: The weak patterns.
KEY_ID = r"(?i:access_?key(?:_?id)?|client_?id|user(?:_?name)?|account)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9._@-]{4,64}"
OPAQUE = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}={0,2}"
ENDPOINT = r"(?:https?|ftp|ssh|jdbc:[a-z]+|postgres|mysql|redis|amqp)://[A-Za-z0-9.:@_-]+"
#: Roles of the kinds, and the distance in code points within which parts belong together.
ROLE = {"assign": "secret", "access": "identifier", "hex": "secret", "key_id": "identifier", "opaque": "secret", "endpoint": "endpoint"}
SCOPE = 256


def parts(text: Column) -> tuple[Column, Column]:
    """(strict, weak) spans of unmarked text."""
    strict = [
        find(text, ASSIGN, "assign", text.rlike("(?i)passw|secret|token|key"), lambda hit: F.length(F.regexp_extract(hit, ASSIGN, 1)) >= 12),
        find(text, ACCESS, "access", F.contains(text, F.lit("AKIA"))),
        find(text, HEX, "hex", text.rlike("[0-9a-f]{16}")),
    ]
    mixed = lambda hit: hit.rlike("[0-9]") & hit.rlike("[A-Za-z]")
    weak = [
        find(text, KEY_ID, "key_id", text.rlike("(?i)access_?key|client_?id|user|account")),
        find(text, OPAQUE, "opaque", text.rlike("[A-Za-z0-9+/_-]{20}"), mixed),
        find(text, ENDPOINT, "endpoint", F.contains(text, F.lit("://"))),
    ]
    return F.concat(*strict), F.concat(*weak)


def linked(scanned: DataFrame, scope: int = SCOPE) -> DataFrame:
    """Weak parts that overlap no strict one and have a complement in scope: row, at (place in the row's weak parts)."""
    role = F.create_map(*[F.lit(v) for kv in ROLE.items() for v in kv])
    part = [role[F.col("x.kind")].alias("role"), F.col("x.s").alias("s"), F.col("x.e").alias("e")]
    rows = scanned.where(F.size("weak") > 0)
    strict = rows.select("row", F.explode("base").alias("x")).select("row", *part)
    weak = rows.select("row", F.posexplode("weak").alias("at", "x")).select("row", "at", *part)
    weak = settle(weak.join(overlapping(weak.drop("role"), strict.drop("role"), scope), ["row", "at"], "left_anti"))
    return overlapping(weak, strict.unionByName(weak.drop("at")), scope, scope, F.col("a.role") != F.col("b.role"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", scope: int = SCOPE) -> DataFrame:
    """A row per document: id, base and added (arrays of struct(kind, s, e, hit))."""
    strict, weak = parts(F.col("text"))
    whole = docs.select(F.monotonically_increasing_id().alias("row"), F.col(f"`{id_col}`").alias("id"), unmarked(F.col(f"`{text_col}`").cast("string")).alias("text"))
    scanned = settle(whole.select("row", "id", strict.alias("base"), weak.alias("weak")))
    none = F.from_json(F.lit("[]"), SPAN)
    weak_parts = scanned.select("row", F.posexplode("weak").alias("at", "x"))
    added = weak_parts.join(linked(scanned, scope), ["row", "at"]).groupBy("row").agg(F.collect_list("x").alias("added"))
    return scanned.join(added, "row", "left").select("id", "base", F.coalesce("added", none).alias("added"))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(documents(spark, sf_dir))
    n = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select(F.col("id").alias("doc_id"), *map(n, BASE), F.sha2(listed(F.col("base"), BASE), 256).alias("base_sha256"), listed(F.concat("base", "added"), BASE + WEAK).alias("spans"))
