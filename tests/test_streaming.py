import pandas as pd
from pyspark.sql import functions as F

from symbolic_ts.functions.discretize import Spec
from symbolic_ts.functions import fast
from symbolic_ts.streaming import online


def test_online_words_equal_batch_words(spark, tmp_path):
    rows = [(i, (pd.Timestamp("2024-01-01") + pd.Timedelta(minutes=i)).to_pydatetime(), i % 2, "click", float((i * 37) % 11), "{}") for i in range(60)]
    df = spark.createDataFrame(rows, online.EVENTS)
    for k in range(3):
        df.where((F.col("event_id") >= 20 * k) & (F.col("event_id") < 20 * k + 20)).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    spec = Spec(length=8, w=4, a=4, normalize="window")
    q = online.online_words(online.event_stream(spark, str(tmp_path / "in"), 10), spec).writeStream.format("memory").queryName("words").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = sorted(tuple(r) for r in spark.table("words").collect())
    want = []
    for user in (0, 1):
        values = [r[4] for r in rows if r[2] == user]
        want += [(user, p, w) for p, _, w in fast.words(__import__("numpy").array(values), spec)]
    assert got == sorted(want)


def _events(n: int = 300) -> list:
    """An event about every 25 minutes of three users."""
    kinds = ["click", "view", "purchase"]
    at = lambda i: (pd.Timestamp("2024-01-01") + pd.Timedelta(minutes=25 * i + (i * 7) % 11)).to_pydatetime()
    return [(i, at(i), (i * i) % 3, kinds[(i * 5 + i // 7) % 3], float(i), "{}") for i in range(n)]


def _streamed(spark, tmp_path, batches: list, plan, name: str) -> list:
    """What the plan of a stream gives for batches of rows, a file and a trigger each, in order."""
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, online.EVENTS).coalesce(1).write.parquet(str(tmp_path / f"in/{k:03d}"))
    stream = online.event_stream(spark, str(tmp_path / "in/*"))
    q = plan(stream).writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(300)
    return sorted(tuple(r) for r in spark.table(name).collect())


def _utc(t) -> pd.Timestamp:
    return pd.Timestamp(t)


def test_tumbling_counts_of_closed_windows_and_late_rows(spark, tmp_path):
    rows = _events()
    late = (9999, rows[0][1], 1, "click", 1.0, "{}")
    got = _streamed(spark, tmp_path, [rows[:150], rows[150:], [late]], lambda s: online.tumbling_counts(s).select(F.col("start").cast("string"), "event_type", "n"), "tumbling")
    closed = max(r[1] for r in rows) - pd.Timedelta(hours=2)
    want = {}
    for r in rows:
        start = _utc(r[1]).floor("h")
        if start + pd.Timedelta(hours=1) <= closed:
            want[str(start), r[3]] = want.get((str(start), r[3]), 0) + 1
    assert got == sorted((a, b, n) for (a, b), n in want.items())


def test_session_counts_of_closed_sessions(spark, tmp_path):
    # A pause of a day closes the sessions before it.
    rows = [r if i < 100 else (r[0], r[1] + pd.Timedelta(days=1), *r[2:]) for i, r in enumerate(_events(200))]
    got = _streamed(spark, tmp_path, [rows[:120], rows[120:]], lambda s: online.session_counts(s, "6 hours").select("user_id", "n"), "sessions")
    users = sorted({r[2] for r in rows[:100]})
    assert got == sorted((u, sum(r[2] == u for r in rows[:100])) for u in users)


def test_distinct_events_within_the_watermark(spark, tmp_path):
    rows = _events(60)
    got = _streamed(spark, tmp_path, [rows[:40] + rows[:5], rows[38:]], lambda s: online.distinct_events(s).select("event_id"), "distinct")
    assert got == [(r[0],) for r in rows]


def test_purchases_after_clicks_equal_a_batch_join(spark, tmp_path):
    rows = _events(200)
    got = _streamed(spark, tmp_path, [rows[:90], rows[90:]], lambda s: online.purchases_after_clicks(s, "1 hour"), "bought")
    hour = pd.Timedelta(hours=1)
    want = [(p[0], c[0]) for p in rows if p[3] == "purchase" for c in rows if c[3] == "click" and c[2] == p[2] and c[1] < p[1] <= c[1] + hour]
    assert want and got == sorted(want)


def test_online_scores(spark):
    words = spark.createDataFrame([(1, 0, "abca"), (1, 1, "dddd")], "user_id long, at long, word string")
    got = {r["word"]: (r["hits"], r["score"]) for r in online.online_scores(words, [("bc", 0.5), ("a", 0.25), ("x", 1.0)]).collect()}
    assert got == {"abca": (["bc", "a"], 0.75), "dddd": ([], 0.0)}
