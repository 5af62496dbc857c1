"""URL filters by a temporal list join (DataFrame functions only).

A list is a table of dated changes: (kind, pattern, action, day), where kind is host, domain or prefix and action is add
or remove. The changes of a pattern become validity intervals [from, to). An as-of join finds, for a key and a fetch day, the last
interval of the pattern that began by then; it holds if it has not ended. Captures' keys are first reduced to distinct
(key, day) pairs, so a host that holds any share of the captures meets the list once a day; the answers go back to
the captures with keys of many captures broadcast. A capture's path prefixes are made at the depths that the list's prefixes have.

Defined cases: a null url or day matches nothing; a change repeated counts once; of changes of one pattern on one day, a
removal is the last; a removal without an entry has no effect; entries without a removal hold for good; a domain entry of
one label names only the host of that name, as in the SQL; captures that share an id share their matches; empty tables give no
matches; other columns, whatever their names, are not looked at, and drop_blocked() keeps them; a very long url is no special case.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .work import fresh, join_grouped, settle


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1))


def keys_of(url: Column, depths: list[int]) -> Column:
    """Every (kind, pattern) that would name the url: its host, the host's parent domains, the host with path prefixes of so many segments."""
    host = host_of(url)
    labels = F.split(host, r"\.")
    domains = F.transform(F.sequence(F.lit(1), F.greatest(F.size(labels) - 1, F.lit(1))), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    path = F.filter(F.split(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+(/[^?#]*)?", 1), "/"), lambda p: p != "")
    prefixes = F.transform(F.filter(F.array(*[F.lit(n) for n in sorted(depths)]).cast("array<int>"), lambda n: n <= F.size(path)), lambda n: F.concat(host, F.lit("/"), F.array_join(F.slice(path, F.lit(1), n), "/")))
    named = lambda kind, xs: F.transform(xs, lambda x: F.struct(F.lit(kind).alias("kind"), x.alias("pattern")))
    found = F.concat(F.array(F.struct(F.lit("host").alias("kind"), host.alias("pattern"))), named("domain", domains), named("prefix", prefixes))
    return F.when(F.length(host) > 0, F.array_distinct(found))


def intervals(changes: DataFrame) -> DataFrame:
    """kind, pattern, since, until (null: for good), from dated changes."""
    last = changes.groupBy("kind", "pattern", "day").agg(F.max("action").alias("action"))
    order = Window.partitionBy("kind", "pattern").orderBy("day")
    turns = last.withColumn("before", F.lag("action").over(order)).where((F.col("action") != F.col("before")) | F.col("before").isNull())
    return turns.withColumn("until", F.lead("day").over(order)).where("action = 'add'").select("kind", "pattern", F.col("day").alias("since"), "until")


def matches(captures: DataFrame, changes: DataFrame, id_col: str, url_col: str, day_col: str) -> DataFrame:
    """(id, kind, pattern) of every entry active at a capture's fetch day."""
    segments = F.size(F.split("pattern", "/")) - 1
    depths = changes.where("kind = 'prefix'").agg(F.collect_set(F.when(segments > 0, segments))).first()[0]
    fetched = captures.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{day_col}`").alias("day"), F.col(f"`{url_col}`").alias("url"))
    keyed = settle(fetched.where("day is not null").select("id", "day", F.explode(keys_of(F.col("url"), depths)).alias("k")).select("id", "day", "k.*"))
    asked = keyed.groupBy("kind", "pattern", "day").agg(F.count("*").alias("captures"))
    active = settle(as_of(asked, intervals(changes)))
    total = keyed.count()
    return join_grouped(keyed, active, ["kind", "pattern", "day"], "captures", total).where("captures is not null").select("id", "kind", "pattern")


def as_of(asked: DataFrame, held: DataFrame) -> DataFrame:
    """asked (kind, pattern, day, captures) where the last interval of the pattern that began by the day has not ended.

    A pattern has a row per day at most, so its window stays small."""
    began = held.select("kind", "pattern", F.col("since").alias("day"), F.struct("since", "until").alias("interval"), F.lit(None).cast("long").alias("captures"))
    every = began.unionByName(asked.select("kind", "pattern", "day", F.lit(None).cast(dict(began.dtypes)["interval"]).alias("interval"), "captures"))
    upto = Window.partitionBy("kind", "pattern").orderBy("day", F.col("captures").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    met = every.withColumn("last", F.last("interval", ignorenulls=True).over(upto)).where("captures is not null and last is not null")
    return met.where(F.col("last.until").isNull() | (F.col("day") < F.col("last.until"))).select("kind", "pattern", "day", "captures")


def evaluate(captures: DataFrame, changes: DataFrame, id_col: str = "page_id", url_col: str = "url", day_col: str = "day") -> DataFrame:
    """A row per capture id: blocked, n_entries, entries (kind:pattern, sorted)."""
    found = matches(captures, changes, id_col, url_col, day_col).groupBy("id").agg(F.array_sort(F.collect_set(F.concat_ws(":", "kind", "pattern"))).alias("entries"))
    none = F.from_json(F.lit("[]"), "array<string>")
    rows = captures.select(F.col(id_col).alias("id")).join(found, "id", "left").withColumn("entries", F.coalesce("entries", none))
    return rows.select(F.col("id").alias(id_col), (F.size("entries") > 0).alias("blocked"), F.size("entries").cast("long").alias("n_entries"), "entries")


def drop_blocked(captures: DataFrame, changes: DataFrame, id_col: str = "page_id", url_col: str = "url", day_col: str = "day") -> DataFrame:
    """The captures that no entry active at their fetch day names, with all their columns."""
    hit = fresh(captures, "_hit")
    found = matches(captures, changes, id_col, url_col, day_col).select(F.col("id").alias(hit)).distinct()
    return captures.join(found, captures[id_col] == found[hit], "left_anti")


#: The tables hold no list and no fetch days. Both are made from the pages: a page's day is its id in a year of days, and a
#: host whose md5 begins with 0 to 3 is added on a day of its own, removed later, and in half of the cases added again: as a host, a
#: domain, or the path of its first url to a depth of 1 to 5.
YEAR = 366


def _hex(text: Column, at: int, n: int) -> Column:
    return F.conv(F.substring(F.md5(text), at, n), 16, 10).cast("int")


def dated_pages(pages: DataFrame) -> DataFrame:
    return pages.withColumn("day", F.pmod(F.col("page_id") * 7919, F.lit(YEAR)).cast("int"))


def made_list(pages: DataFrame) -> DataFrame:
    hosts = pages.select(host_of(F.col("url")).alias("h"), "url").where("h <> ''").groupBy("h").agg(F.min("url").alias("url")).where(_hex(F.col("h"), 1, 1) < 4)
    start, kept, gap = F.pmod(_hex(F.col("h"), 2, 4), F.lit(200)), F.pmod(_hex(F.col("h"), 6, 3), F.lit(100)) + 1, F.pmod(_hex(F.col("h"), 9, 3), F.lit(60)) + 1
    path = F.filter(F.split(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+(/[^?#]*)?", 1), "/"), lambda p: p != "")
    depth = F.least(F.pmod(_hex(F.col("h"), 14, 1), F.lit(5)) + 1, F.size(path))
    kind = F.when((_hex(F.col("h"), 12, 1) >= 10) & (F.size(path) > 0), "prefix").when(_hex(F.col("h"), 12, 1) < 6, "host").otherwise("domain")
    pattern = F.when(kind == "prefix", F.concat("h", F.lit("/"), F.array_join(F.slice(path, F.lit(1), depth), "/"))).otherwise(F.col("h"))
    at = lambda action, day, when: F.when(when, F.struct(F.lit(action).alias("action"), day.cast("int").alias("day")))
    turns = F.array(at("add", start, F.lit(True)), at("remove", start + kept, F.lit(True)), at("add", start + kept + gap, _hex(F.col("h"), 13, 1) < 8))
    return hosts.select(kind.alias("kind"), pattern.alias("pattern"), F.explode(F.filter(turns, lambda x: x.isNotNull())).alias("t")).select("kind", "pattern", "t.*")


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    found = evaluate(dated_pages(pages), made_list(pages))
    return found.select("page_id", "blocked", "n_entries", F.array_join("entries", ",").alias("entries"))


OP8_SQL = r"""
WITH p AS (SELECT page_id, url, CAST((page_id * 7919) % 366 AS INTEGER) AS day, lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)', 1)) AS h,
    list_filter(string_split(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+(/[^?#]*)?', 1), '/'), lambda x: x <> '') AS path FROM pages),
m AS (SELECT h, md5(h) AS x, min(struct_pack(url := url, path := path)).path AS path FROM p WHERE h <> '' GROUP BY h),
v AS (SELECT h, CASE WHEN ('0x' || x[12])::INT >= 10 AND len(path) > 0 THEN 'prefix' WHEN ('0x' || x[12])::INT < 6 THEN 'host' ELSE 'domain' END AS kind,
    h || '/' || array_to_string(path[1:('0x' || x[14])::INT % 5 + 1], '/') AS deep, ('0x' || x[2:5])::INT % 200 AS a, ('0x' || x[6:8])::INT % 100 + 1 AS k, ('0x' || x[9:11])::INT % 60 + 1 AS g, ('0x' || x[13])::INT < 8 AS again FROM m WHERE ('0x' || x[1])::INT < 4),
i AS (SELECT h, kind, CASE WHEN kind = 'prefix' THEN deep ELSE h END AS pattern, a AS since, a + k AS until FROM v UNION ALL SELECT h, kind, CASE WHEN kind = 'prefix' THEN deep ELSE h END, a + k + g, NULL FROM v WHERE again),
e AS (SELECT DISTINCT p.page_id, kind || ':' || i.pattern AS entry FROM p JOIN i ON CASE i.kind WHEN 'prefix' THEN p.h = i.h AND starts_with(p.h || '/' || array_to_string(p.path, '/') || '/', i.pattern || '/')
    WHEN 'host' THEN p.h = i.h ELSE p.h = i.h OR (p.h LIKE '%.' || i.h AND contains(i.h, '.')) END AND p.day >= i.since AND (i.until IS NULL OR p.day < i.until)),
c AS (SELECT page_id, count(*) AS n, string_agg(entry, ',' ORDER BY entry) AS entries FROM e GROUP BY page_id)
SELECT p.page_id, c.n IS NOT NULL AS blocked, coalesce(c.n, 0) AS n_entries, coalesce(c.entries, '') AS entries FROM p LEFT JOIN c USING (page_id)
"""
