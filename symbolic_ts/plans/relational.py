"""Relational operators around the methods, each as a query with its DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.datasets import convseq, evtseq, page_tags, table, weekly

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def day(c):
    return F.col(c).cast("date")


# --- scans, filters, series building --------------------------------------------------------------------------------


@query("q_scan_projection", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::DOUBLE AS quantity FROM lineitem WHERE l_shipdate < DATE '1998-09-02' GROUP BY ALL")
def _(s, d):
    return table(s, d, "lineitem").where(F.col("l_shipdate") < F.lit("1998-09-02").cast("timestamp_ntz")).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


@query("q_filter_series", "SELECT event_id, value FROM events WHERE value BETWEEN 10 AND 60 AND event_type IN ('click', 'purchase') AND props LIKE '%1%' AND value IS NOT NULL")
def _(s, d):
    return table(s, d, "events").where("value between 10 and 60 and event_type in ('click', 'purchase') and props like '%1%' and not isnan(value)").select("event_id", "value")


@query("q_build_user_series", "SELECT user_id, count(*) AS n, list(value ORDER BY ts, event_id) AS v FROM events GROUP BY user_id")
def _(s, d):
    g = F.array_sort(F.collect_list(F.struct("ts", "event_id", "value")))
    return table(s, d, "events").groupBy("user_id").agg(F.count("*").alias("n"), F.transform(g, lambda x: x["value"]).alias("v"))


@query("q_weekly_revenue", "WITH w AS (SELECT l_suppkey, datediff('day', DATE '1995-01-01', l_shipdate::DATE) // 7 AS week, sum(round(l_extendedprice * 100)::BIGINT) AS c FROM lineitem GROUP BY ALL), g AS (SELECT l_suppkey, week FROM (SELECT DISTINCT l_suppkey FROM w), range(least(0, (SELECT min(week) FROM w)), greatest(0, (SELECT max(week) FROM w)) + 1) t(week)) SELECT l_suppkey, list(coalesce(c, 0)::DOUBLE / 100 ORDER BY week) AS \"values\" FROM g LEFT JOIN w USING (l_suppkey, week) GROUP BY l_suppkey")
def _(s, d):
    return weekly(s, d)


DAILY = "day0 AS (SELECT user_id, ts::DATE AS day, round(avg(value), 6) AS v FROM events GROUP BY ALL), cal AS (SELECT user_id, DATE '2024-01-01' + i::INT AS day, i FROM (SELECT DISTINCT user_id FROM events), range(30) t(i)), g AS (SELECT cal.user_id, cal.i, v FROM cal LEFT JOIN day0 USING (user_id, day))"


def _daily(s, d):
    daily = table(s, d, "events").groupBy("user_id", day("ts").alias("day")).agg(F.round(F.avg("value"), 6).alias("v"))
    i = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(29).cast("long"))).alias("i")
    cal = table(s, d, "events").select("user_id").distinct().select("user_id", i).withColumn("day", F.date_add(F.lit("2024-01-01").cast("date"), F.col("i").cast("int")))
    return cal.join(daily, ["user_id", "day"], "left").select("user_id", "i", "v")


@query("q_gapfill_zero", f"WITH {DAILY} SELECT user_id, i, coalesce(v, 0) AS v FROM g")
def _(s, d):
    return _daily(s, d).withColumn("v", F.coalesce("v", F.lit(0.0)))


@query("q_gapfill_locf", f"WITH {DAILY} SELECT user_id, i, last_value(v IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY i) AS v FROM g")
def _(s, d):
    return _daily(s, d).withColumn("v", F.last("v", True).over(Window.partitionBy("user_id").orderBy("i")))


@query("q_gapfill_linear", f"WITH {DAILY}, b AS (SELECT *, last_value(CASE WHEN v IS NOT NULL THEN i END IGNORE NULLS) OVER w AS i0, last_value(v IGNORE NULLS) OVER w AS v0, first_value(CASE WHEN v IS NOT NULL THEN i END IGNORE NULLS) OVER u AS i1, first_value(v IGNORE NULLS) OVER u AS v1 FROM g WINDOW w AS (PARTITION BY user_id ORDER BY i), u AS (PARTITION BY user_id ORDER BY i ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)) SELECT user_id, i, round(CASE WHEN v IS NOT NULL THEN v ELSE v0 + (v1 - v0) * (i - i0) / (i1 - i0) END + 1e-9, 4) AS v FROM b")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("i")
    u = w.rowsBetween(0, Window.unboundedFollowing)
    at = F.when(F.col("v").isNotNull(), F.col("i"))
    g = _daily(s, d).withColumns({"i0": F.last(at, True).over(w), "v0": F.last("v", True).over(w), "i1": F.first(at, True).over(u), "v1": F.first("v", True).over(u)})
    line = F.expr("v0 + try_divide((v1 - v0) * (i - i0), i1 - i0)")
    return g.select("user_id", "i", F.round(F.when(F.col("v").isNotNull(), F.col("v")).otherwise(line) + 1e-9, 4).alias("v"))


@query("q_resample_week", "SELECT user_id, date_trunc('week', ts)::DATE AS week, count(*) AS n, max(value) AS top FROM events GROUP BY ALL")
def _(s, d):
    return table(s, d, "events").groupBy("user_id", F.date_trunc("week", "ts").cast("date").alias("week")).agg(F.count("*").alias("n"), F.max("value").alias("top"))


def ev():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


OVER = "OVER (PARTITION BY user_id ORDER BY ts, event_id{})"


@query("q_diff", f"SELECT event_id, round(value - lag(value) {OVER.format('')}, 6) AS x, lead(event_type, 2) {OVER.format('')} AS y FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.round(F.col("value") - F.lag("value").over(ev()), 6).alias("x"), F.lead("event_type", 2).over(ev()).alias("y"))


@query("q_moving_avg", f"SELECT event_id, round(avg(value) {OVER.format(' ROWS BETWEEN 3 PRECEDING AND CURRENT ROW')}, 4) AS x, first_value(event_id) {OVER.format('')} AS f, nth_value(event_id, 2) {OVER.format(' ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING')} AS g FROM events")
def _(s, d):
    whole = ev().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(s, d, "events").select("event_id", F.round(F.avg("value").over(ev().rowsBetween(-3, 0)), 4).alias("x"), F.first("event_id").over(ev()).alias("f"), F.nth_value("event_id", 2).over(whole).alias("g"))


@query("q_cumsum", f"SELECT event_id, sum(round(value * 100)::BIGINT) {OVER.format(' ROWS UNBOUNDED PRECEDING')}::BIGINT AS x FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.sum(F.round(F.col("value") * 100).cast("long")).over(ev().rowsBetween(Window.unboundedPreceding, 0)).alias("x"))


@query("q_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(s, d):
    # DuckDB rounds the cast of seconds to whole numbers, halves to the even one.
    e = table(s, d, "events").withColumn("sec", F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("long"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("sec").rangeBetween(-86400, 0)).alias("n"))


@query("q_detrend", "WITH e AS (SELECT user_id, event_id, value, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS t FROM events), r AS (SELECT user_id, regr_slope(value, t) AS b, regr_intercept(value, t) AS a FROM e GROUP BY user_id) SELECT event_id, round(value - a - b * t, 4) AS x FROM e JOIN r USING (user_id)")
def _(s, d):
    e = table(s, d, "events").withColumn("t", F.row_number().over(ev()))
    r = e.groupBy("user_id").agg(F.regr_slope("value", "t").alias("b"), F.regr_intercept("value", "t").alias("a"))
    return e.join(r, "user_id").select("event_id", F.round(F.col("value") - F.col("a") - F.col("b") * F.col("t"), 4).alias("x"))


@query("q_doc_wordlen", "SELECT doc_id, list_transform(list_filter(regexp_split_to_array(text, '[ \\t\\n\\r]+'), lambda w: w <> ''), lambda w: length(w)) AS v FROM documents")
def _(s, d):
    w = F.filter(F.split("text", r"[ \t\n\r]+"), lambda x: x != "")
    return table(s, d, "documents").select("doc_id", F.transform(w, lambda x: F.length(x).cast("long")).alias("v"))


@query("q_page_tags", "SELECT page_id AS series_id, regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1) AS tokens FROM pages")
def _(s, d):
    return page_tags(s, d).select("series_id", "tokens")


@query("q_event_sequences", "SELECT user_id AS series_id, string_agg(event_type[1], '' ORDER BY ts, event_id) AS seq FROM events GROUP BY user_id")
def _(s, d):
    return evtseq(s, d).select("series_id", "seq")


@query("q_role_sequences", "SELECT conv_id AS series_id, string_agg(role[1], '' ORDER BY turn, role) AS seq FROM conversations GROUP BY conv_id")
def _(s, d):
    return convseq(s, d).select("series_id", "seq")


# --- joins ----------------------------------------------------------------------------------------------------------


@query("q_label_join", "SELECT doc_id, lang, quality, toxic FROM documents JOIN labels USING (doc_id)")
def _(s, d):
    return table(s, d, "documents").select("doc_id", "lang").join(table(s, d, "labels"), "doc_id")


@query("q_orders_lineitem", "SELECT o_orderpriority, count(*) AS n, sum(round(l_extendedprice * 100)::BIGINT)::BIGINT AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderstatus <> 'P' GROUP BY ALL")
def _(s, d):
    o = table(s, d, "orders").where("o_orderstatus <> 'P'").select("o_orderkey", "o_orderpriority").hint("merge")
    j = o.join(table(s, d, "lineitem").select("l_orderkey", "l_extendedprice"), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"))


@query("q_shuffle_hash_join", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
def _(s, d):
    c = table(s, d, "customer").select("c_custkey", "c_mktsegment").hint("shuffle_hash")
    return table(s, d, "orders").select("o_custkey").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("q_asof_events", "SELECT p.event_id, max(e.event_id) AS error_id FROM events p LEFT JOIN events e ON e.user_id = p.user_id AND e.event_type = 'error' AND e.ts < p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def _(s, d):
    last = F.last(F.when(F.col("event_type") == "error", F.col("event_id")), True).over(ev().rowsBetween(Window.unboundedPreceding, -1))
    return table(s, d, "events").withColumn("error_id", last).where("event_type = 'purchase'").select("event_id", "error_id")


@query("q_semi_prefix", "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")
def _(s, d):
    return table(s, d, "part").select("p_partkey").join(table(s, d, "lineitem").where("l_quantity > 45").select("l_partkey"), F.col("l_partkey") == F.col("p_partkey"), "left_semi")


@query("q_anti_unmatched", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    return table(s, d, "customer").select("c_custkey").join(table(s, d, "orders").where("o_totalprice > 300000").select("o_custkey"), F.col("o_custkey") == F.col("c_custkey"), "left_anti")


@query("q_full_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS n_orders, b.n AS n_customers FROM (SELECT o_custkey % 50 AS k, count(*) AS n FROM orders WHERE o_custkey % 50 < 30 GROUP BY k) a FULL JOIN (SELECT c_custkey % 50 AS k, count(*) AS n FROM customer WHERE c_custkey % 50 > 20 GROUP BY k) b ON a.k = b.k")
def _(s, d):
    a = table(s, d, "orders").groupBy(F.pmod("o_custkey", F.lit(50)).alias("k")).agg(F.count("*").alias("n_orders")).where("k < 30")
    b = table(s, d, "customer").groupBy(F.pmod("c_custkey", F.lit(50)).alias("k")).agg(F.count("*").alias("n_customers")).where("k > 20")
    return a.join(b, "k", "full_outer")


# --- aggregates, windows, sets --------------------------------------------------------------------------------------

ERR = "e AS (SELECT o_orderpriority AS a, o_orderstatus AS b, (o_orderkey % 3 = 0)::INT AS bad FROM orders)"


def _err(s, d):
    return table(s, d, "orders").select(F.col("o_orderpriority").alias("a"), F.col("o_orderstatus").alias("b"), (F.pmod("o_orderkey", F.lit(3)) == 0).cast("int").alias("bad"))



def _counts(g):
    return g.agg(F.count("*").alias("n"), F.sum("bad").alias("bad"))


@query("q_errors_rollup", f"WITH {ERR} SELECT a, b, count(*) AS n, sum(bad)::BIGINT AS bad FROM e GROUP BY ROLLUP (a, b)")
def _(s, d):
    return _counts(_err(s, d).rollup("a", "b"))


@query("q_errors_cube", f"WITH {ERR} SELECT a, b, count(*) AS n, sum(bad)::BIGINT AS bad FROM e GROUP BY CUBE (a, b)")
def _(s, d):
    return _counts(_err(s, d).cube("a", "b"))


@query("q_errors_gsets", f"WITH {ERR} SELECT a, b, count(*) AS n, sum(bad)::BIGINT AS bad FROM e GROUP BY GROUPING SETS ((a), (b), ())")
def _(s, d):
    e = _err(s, d)
    return _counts(e.groupingSets([[F.col("a")], [F.col("b")], []], "a", "b"))


@query("q_pivot_errors", f"WITH {ERR} SELECT a, sum(bad) FILTER (b = 'F')::BIGINT AS \"F\", sum(bad) FILTER (b = 'O')::BIGINT AS \"O\", sum(bad) FILTER (b = 'P')::BIGINT AS \"P\" FROM e GROUP BY a")
def _(s, d):
    return _err(s, d).groupBy("a").pivot("b", ["F", "O", "P"]).agg(F.sum("bad"))


@query("q_unpivot_errors", f"WITH {ERR}, p AS (SELECT a, sum(bad) FILTER (b = 'F')::BIGINT AS f, sum(bad) FILTER (b = 'O')::BIGINT AS o FROM e GROUP BY a) SELECT a, 'f' AS k, f AS v FROM p UNION ALL SELECT a, 'o', o FROM p")
def _(s, d):
    p = _err(s, d).groupBy("a").agg(F.sum(F.when(F.col("b") == "F", F.col("bad"))).alias("f"), F.sum(F.when(F.col("b") == "O", F.col("bad"))).alias("o"))
    return p.unpivot("a", ["f", "o"], "k", "v")


@query("q_agg_stats", "SELECT event_type, count(*) FILTER (value > 50) AS high, round(stddev_pop(value), 4) AS sd, round(corr(value, event_id), 4) AS c, round(quantile_cont(value, 0.9), 4) AS p90, count(DISTINCT user_id) AS users FROM events GROUP BY ALL")
def _(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.count(F.when(F.col("value") > 50, 1)).alias("high"), F.round(F.stddev_pop("value"), 4).alias("sd"), F.round(F.corr("value", "event_id"), 4).alias("c"), F.round(F.percentile("value", 0.9), 4).alias("p90"), F.countDistinct("user_id").alias("users"))


@query("q_alphabet_size", "SELECT count(DISTINCT event_type) AS types, count(DISTINCT user_id) AS users, count(DISTINCT (user_id, event_type)) AS pairs FROM events")
def _(s, d):
    return table(s, d, "events").agg(F.countDistinct("event_type").alias("types"), F.countDistinct("user_id").alias("users"), F.countDistinct("user_id", "event_type").alias("pairs"))


@query("q_alphabet_size_approx")
def _(s, d):
    return table(s, d, "events").agg(F.approx_count_distinct("user_id").alias("users"))


@query("q_word_runs", f"WITH c AS (SELECT *, (event_type IS DISTINCT FROM lag(event_type) {OVER.format('')})::INT AS new FROM events), g AS (SELECT *, sum(new) {OVER.format('')} AS g FROM c) SELECT user_id, any_value(event_type) AS symbol, min(event_id) AS first, count(*) AS n FROM g GROUP BY user_id, g")
def _(s, d):
    c = table(s, d, "events").withColumn("new", (~F.col("event_type").eqNullSafe(F.lag("event_type").over(ev()))).cast("int")).withColumn("g", F.sum("new").over(ev()))
    return c.groupBy("user_id", "g").agg(F.first("event_type").alias("symbol"), F.min("event_id").alias("first"), F.count("*").alias("n")).drop("g")


@query("q_topk_words", "WITH w AS (SELECT lang, lower(unnest(string_split(text, ' '))) AS word FROM documents), c AS (SELECT lang, word, count(*) AS n FROM w WHERE word <> '' GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS rank FROM c) SELECT * FROM r WHERE rank <= 5")
def _(s, d):
    c = table(s, d, "documents").select("lang", F.explode(F.split(F.lower("text"), " ")).alias("word")).where("word <> ''").groupBy("lang", "word").agg(F.count("*").alias("n"))
    return c.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).where("rank <= 5")


@query("q_sort_limit_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
def _(s, d):
    return table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20)


@query("q_ntile", "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey) AS q FROM orders")
def _(s, d):
    return table(s, d, "orders").select("o_orderkey", F.ntile(4).over(Window.partitionBy("o_orderstatus").orderBy("o_totalprice", "o_orderkey")).alias("q"))


@query("q_folds", "SELECT doc_id, lang, (row_number() OVER (PARTITION BY lang ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id) - 1) % 5 AS fold FROM documents")
def _(s, d):
    w = Window.partitionBy("lang").orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id")
    return table(s, d, "documents").select("doc_id", "lang", F.pmod(F.row_number().over(w) - 1, F.lit(5)).alias("fold"))


@query("q_words_intersect", "SELECT p_brand AS x FROM part WHERE p_size < 10 INTERSECT SELECT p_brand FROM part WHERE p_size > 40")
def _(s, d):
    p = table(s, d, "part")
    return p.where("p_size < 10").select(F.col("p_brand").alias("x")).intersect(p.where("p_size > 40").select("p_brand"))


@query("q_words_except", "SELECT l_partkey AS x FROM lineitem WHERE l_quantity < 25 EXCEPT ALL SELECT l_partkey FROM lineitem WHERE l_quantity >= 25")
def _(s, d):
    x = table(s, d, "lineitem")
    return x.where("l_quantity < 25").select(F.col("l_partkey").alias("x")).exceptAll(x.where("l_quantity >= 25").select("l_partkey"))


@query("q_union_datasets", "SELECT 'order' AS kind, o_orderkey AS id, o_totalprice AS v FROM orders UNION ALL SELECT 'event', event_id, value FROM events")
def _(s, d):
    return table(s, d, "orders").select(F.lit("order").alias("kind"), F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("v")).unionByName(table(s, d, "events").select(F.lit("event").alias("kind"), F.col("event_id").alias("id"), F.col("value").alias("v")))


# --- functions ------------------------------------------------------------------------------------------------------


@query("q_fn_string", "SELECT p_partkey, substring(p_name, 2, 4) AS a, instr(p_name, 'a') AS b, ascii(p_name) AS c, translate(p_name, 'aeiou', '12345') AS e, concat_ws('-', p_brand, p_type) AS f, regexp_replace(p_type, '[aeiou]', '', 'g') AS g, levenshtein(p_brand, p_type) AS h, reverse(p_name) AS i, repeat(p_brand[1], 3) AS j, lower(p_brand) AS k FROM part")
def _(s, d):
    c = F.col
    return table(s, d, "part").select("p_partkey", F.substring("p_name", 2, 4).alias("a"), F.instr("p_name", "a").alias("b"), F.ascii("p_name").alias("c"), F.translate("p_name", "aeiou", "12345").alias("e"), F.concat_ws("-", "p_brand", "p_type").alias("f"), F.regexp_replace("p_type", "[aeiou]", "").alias("g"), F.levenshtein("p_brand", "p_type").alias("h"), F.reverse("p_name").alias("i"), F.repeat(F.substring("p_brand", 1, 1), 3).alias("j"), F.lower(c("p_brand")).alias("k"))


@query("q_fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS a, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS b, year(o_orderdate) AS c, (o_orderdate + INTERVAL 2 MONTH)::DATE AS e, dayofweek(o_orderdate) + 1 AS f, epoch(o_orderdate)::BIGINT AS g FROM orders")
def _(s, d):
    t = F.col("o_orderdate")
    return table(s, d, "orders").select("o_orderkey", F.date_trunc("month", t).cast("date").alias("a"), F.datediff(t, F.lit("1995-01-01").cast("date")).alias("b"), F.year(t).alias("c"), F.add_months(t, 2).alias("e"), F.dayofweek(t).alias("f"), F.unix_seconds(t.cast("timestamp")).alias("g"))


@query("q_fn_math", "SELECT event_id, round(exp(-value / 100), 6) AS a, round(ln(value + 1), 6) AS b, round(sqrt(value), 6) AS c, floor(value)::BIGINT AS e, ceil(value)::BIGINT AS f, greatest(value, 10) AS g, event_id % 7 AS h, least(greatest(floor(value / 10)::BIGINT + 1, 0), 11) AS i FROM events")
def _(s, d):
    v = F.col("value")
    return table(s, d, "events").select("event_id", F.round(F.exp(-v / 100), 6).alias("a"), F.round(F.log1p(v), 6).alias("b"), F.round(F.sqrt(v), 6).alias("c"), F.floor(v).alias("e"), F.ceil(v).alias("f"), F.greatest(v, F.lit(10.0)).alias("g"), F.pmod("event_id", F.lit(7)).alias("h"), F.expr("width_bucket(value, 0, 100, 10)").alias("i"))


@query("q_fn_array", "SELECT vec_id, list_min(embedding[1:8])::DOUBLE AS a, len(list_filter(embedding, lambda x: x > 0)) AS b, list_reverse(embedding[1:3])::DOUBLE[] AS c, list_position(list_transform(embedding, lambda x: x > 0), true) AS e, len(list_distinct(list_transform(embedding, lambda x: floor(x * 10)::INT))) AS f FROM embeddings")
def _(s, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    return table(s, d, "embeddings").select("vec_id", F.array_min(F.slice(e, 1, 8)).alias("a"), F.size(F.filter(e, lambda x: x > 0)).alias("b"), F.reverse(F.slice(e, 1, 3)).alias("c"), F.array_position(F.transform(e, lambda x: x > 0), True).alias("e"), F.size(F.array_distinct(F.transform("embedding", lambda x: F.floor(x * F.lit(10).cast("float"))))).alias("f"))


@query("q_bag_map", "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, max(n) FILTER (event_type = 'click') AS clicks, sum(n * 2)::BIGINT AS doubled, count(*) FILTER (n > 10) AS many FROM c GROUP BY user_id")
def _(s, d):
    bag = table(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    twice = F.map_values(F.transform_values("m", lambda k, v: v * 2))
    return bag.select("user_id", F.col("m")["click"].alias("clicks"), F.aggregate(twice, F.lit(0).cast("long"), lambda a, x: a + x).alias("doubled"), F.size(F.map_filter("m", lambda k, v: v > 10)).cast("long").alias("many"))


@query("q_fn_json", "SELECT event_id, (props->>'k')::BIGINT AS k, '{\"k\":' || (props->>'k') || '}' AS j FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.to_json(F.from_json("props", "k long")).alias("j"))


# --- windows of time: batch twins of the streaming ones -------------------------------------------------------------


@query("q_win_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(s, d):
    e = table(s, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("t", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("q_win_sliding", "SELECT h + k * INTERVAL 30 MINUTE - INTERVAL 30 MINUTE AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS h FROM events), range(2) t(k) GROUP BY ALL")
def _(s, d):
    e = table(s, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("t", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("q_win_session", f"WITH c AS (SELECT *, (ts - lag(ts) {OVER.format('')} > INTERVAL 6 HOUR)::INT AS new FROM events), g AS (SELECT *, sum(coalesce(new, 0)) {OVER.format('')} AS g FROM c) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, g")
def _(s, d):
    e = table(s, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy(F.session_window("t", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")
