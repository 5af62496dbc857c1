"""Worked examples, and the search, bound and modes held against brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from symbolic_ts.functions import discretize as D
from symbolic_ts.functions import distance as X
from symbolic_ts.functions import fast
from symbolic_ts.operators import baselines as B
from symbolic_ts.operators import learner as L
from symbolic_ts.operators import local
from symbolic_ts.operators.loss import LOSSES, SCALE, Logistic, Settings, SquaredHinge, bound, slope_at
from symbolic_ts.plans import experiments as W
from symbolic_ts.sources import datasets as S


def one(spark, expr, **cols):
    return spark.range(1).select(*[F.lit(v).alias(k) for k, v in cols.items()]).select(expr.alias("x")).first()[0]


@pytest.mark.parametrize(("values", "w", "want"), [([0.4, 0.5, 0.6], 1, [0.5]), ([float(i) for i in range(20)], 3, [2.85, 9.5, 16.15]), ([1.0, 2.0, 3.0], 4, [1, 5 / 3, 7 / 3, 3])])
def test_segment_means(spark, values, w, want):
    got = one(spark, D.segment_means(F.col("v"), w), v=values)
    assert got == pytest.approx(want)
    assert fast.segment_means(np.array(values), w, np.zeros(1, int), len(values))[0] == pytest.approx(want)


def test_breakpoints():
    assert D.breakpoints(4) == pytest.approx([-0.67449, 0, 0.67449], abs=1e-5)
    assert D.breakpoints(6) == pytest.approx([-0.967422, -0.430727, 0, 0.430727, 0.967422], abs=1e-5)


def test_constant_series_has_no_nan(spark):
    assert one(spark, D.znorm(F.col("v")), v=[2.0, 2.0, 2.0]) == [0, 0, 0]
    assert one(spark, D.sax_chars(F.col("v"), 2, 4), v=[2.0, 2.0, 2.0]) == "cc"


def test_distances(spark):
    assert one(spark, X.run_distance(F.lit("abb"), F.lit("bbb"))) == 1
    assert one(spark, X.min_distance(F.lit("dcabaa"), F.lit("bb"))) == 1
    assert one(spark, X.matches(F.lit(1), 1)) and not one(spark, X.matches(F.lit(1), 1, strict=True))
    short, long_ = one(spark, X.similarity(F.lit(1), 1, 4, 1)), one(spark, X.similarity(F.lit(1), 1, 4, 2))
    assert short < long_  # with its own length as normaliser a longer run is more similar


def test_numerosity(spark):
    words = [{"pos_first": i, "pos_last": i, "word": w} for i, w in enumerate("xxyxxxz")]
    df = spark.createDataFrame([(words,)], f"w {D.WORDS_TYPE}")
    got = df.select(D.collapse(F.col("w")).alias("w")).first()[0]
    assert [(r["word"], r["pos_first"], r["pos_last"]) for r in got] == [("x", 0, 1), ("y", 2, 2), ("x", 3, 5), ("z", 6, 6)]


def test_sql_and_arrow_words_agree(spark):
    series = S.cbf(spark, 6, 50)
    for spec in (D.FIXED, D.Spec(length=13, w=5, a=6, normalize="window")):
        a = {r[0]: r[1] for r in series.select("series_id", D.sax_words(F.col("values"), spec)).collect()}
        b = {r["series_id"]: r["words"] for r in fast.symbols(series, "words", spec).collect()}
        assert a == b


def test_losses():
    assert SquaredHinge.slope(np.zeros(1))[0] == -2 and Logistic.slope(np.zeros(1))[0] == -0.5
    m = np.linspace(-4, 4, 401)
    for loss in LOSSES.values():
        v = loss.value(m)
        assert (np.diff(v) <= 1e-12).all() and (np.diff(v, 2) >= -1e-12).all()
        assert np.allclose(np.gradient(v, m)[5:-5], loss.slope(m)[5:-5], atol=2e-2)


def _random(seed=3, n=14):
    rng = np.random.default_rng(seed)
    segs = [["".join(rng.choice(list("abcd"), 7)) for _ in range(3)] for _ in range(n)]
    return [[list(x) for x in row] for row in segs], np.where(np.arange(n) % 2 == 0, 1.0, -1.0)


@pytest.mark.parametrize("settings", [Settings(), Settings(theta=1), Settings(theta=1, weight="similarity"), Settings(theta=1, weight="similarity_len"), Settings(loss="logistic")])
def test_search_is_brute_force_at_every_step(settings):
    segs, y = _random()
    corpus = local.Corpus(segs, list("abcd"))
    settings = Settings(**{**settings.__dict__, "max_iter": 4, "tol": 0})
    runs = sorted({tuple(x[i : i + k]) for row in segs for x in row for k in range(1, 8) for i in range(8 - k)})
    code = {c: i for i, c in enumerate("abcd")}
    x = {tuple(code[c] for c in r): _presence(segs, r, settings, corpus.word) for r in runs}
    full = local.fit(corpus, y, Settings(**{**settings.__dict__, "prune": False}))
    fit = local.fit(corpus, y, settings)
    assert [t["feature"] for t in fit.trace] == [t["feature"] for t in full.trace]
    assert all(a["objective"] >= b["objective"] - 1e-9 for a, b in zip(fit.trace, fit.trace[1:], strict=False))
    loss, score, beta = LOSSES[settings.loss], np.zeros(len(y)), {}
    for t in fit.trace:
        v = np.rint(-loss.slope(y * score) * SCALE)
        g = {r: slope_at(-(y * np.rint(v * xr)).sum() / SCALE, beta.get(r, 0.0), settings.C, settings.alpha) for r, xr in x.items()}
        best = min(g, key=lambda r: (-round(abs(g[r]), 6), len(r), r))
        assert abs(abs(g[best]) - abs(t["grad"])) < 1e-5
        for r, xr in x.items():  # the bound holds for every run that goes on from this one
            s = (xr > 0) if settings.weight == "similarity_len" else xr
            below = max([abs(settings.alpha * np.sign(b) + (1 - settings.alpha) * b) for q, b in beta.items() if q[: len(r)] == r], default=0.0)
            mu = bound((v * s)[y > 0].sum(), (v * s)[y < 0].sum(), below, settings.C, settings.alpha)
            assert all(abs(g[q]) <= mu + 1e-6 for q in g if q[: len(r)] == r)
        score += t["step"] * x[t["feature"]]
        beta[t["feature"]] = beta.get(t["feature"], 0.0) + t["step"]


def _presence(segs, run, settings, word):
    out = []
    for row in segs:
        d = [sum(abs(ord(a) - ord(b)) for a, b in zip(seg[i : i + len(run)], run, strict=True)) for seg in row for i in range(len(seg) - len(run) + 1)]
        if not settings.theta:
            d = [0 if k == 0 else 99 for k in d]
        out.append(float(settings.x(np.array(min(d, default=99)), len(run), word)))
    return np.array(out)


def test_tie_goes_to_the_first_of_the_shorter():
    corpus = local.Corpus([[list("ab")], [list("ba")]])
    assert local.fit(corpus, np.array([1.0, -1.0]), Settings(C=0.1, max_iter=1)).trace[0]["feature"] == (0, 1)


def test_distributed_mode_is_local_mode(spark):
    segs, y = _random(5, 10)
    df = spark.createDataFrame([(i, "p" if t > 0 else "n", s) for i, (s, t) in enumerate(zip(segs, y, strict=True))], "series_id long, cls string, segs array<array<string>>")
    for theta in (0, 1):
        s = Settings(theta=theta, max_iter=2, max_len=3, tol=0)
        a, b = L.fit(df, s, "local"), L.fit(df, s, "distributed")
        assert list(a.betas[1]) == list(b.betas[1])
        assert list(a.betas[1].values()) == pytest.approx(list(b.betas[1].values()), abs=1e-6)
        assert a.betas[0] == {r: -v for r, v in a.betas[1].items()}


@pytest.mark.parametrize("weight", ["similarity", "similarity_len"])
def test_distributed_mode_is_local_mode_with_similarity_and_more_letters(spark, weight):
    rng = np.random.default_rng(2)
    segs = [["".join(rng.choice(list("abcdef"), 3))] for _ in range(8)]
    df = spark.createDataFrame([(i, "np"[i % 2], [list(x) for x in row]) for i, row in enumerate(segs)], "series_id long, cls string, segs array<array<string>>")
    s = Settings(theta=1, weight=weight, max_iter=1, tol=0)
    a, b = L.fit(df, s, "local"), L.fit(df, s, "distributed")
    assert list(a.betas[1]) == list(b.betas[1]) and a.alphabet == b.alphabet
    assert list(a.betas[1].values()) == pytest.approx(list(b.betas[1].values()), abs=1e-6)


def test_limits_of_the_distributed_mode_come_from_the_data(spark):
    df = spark.createDataFrame([(0, "n", [["a"] * 34]), (1, "p", [["f"] * 40, []])], "series_id long, cls string, segs array<array<string>>")
    made = L.DistributedFit(df, ["p"], Settings(theta=1))
    assert (made.word, made.letters) == (40, 6)


def test_theta_zero_is_exact_and_saved_models_score_the_same(spark, tmp_path):
    train = S.cbf(spark, 24, 40)
    fitted = L.SeriesClassifier(settings=Settings(max_iter=4)).fit(train)
    fitted.save(spark, str(tmp_path / "m"))
    again = L.FittedClassifier.load(spark, str(tmp_path / "m"))
    assert sorted(map(str, fitted.predict(train).collect())) == sorted(map(str, again.predict(train).collect()))


def test_signal_and_order_of_words(spark):
    got = {r["method"]: r["error"] for r in W.shared_words(spark, "/root/testdata/sf0.01").collect()}
    assert got["words"] == 0 and got["prototypes"] > 0.2


def test_dtw():
    rng = np.random.default_rng(1)
    for _ in range(20):
        a, b = rng.normal(size=9), rng.normal(size=9)
        d = np.full((10, 10), np.inf)
        d[0, 0] = 0
        for i in range(1, 10):
            for j in range(1, 10):
                d[i, j] = (a[i - 1] - b[j - 1]) ** 2 + min(d[i - 1, j], d[i, j - 1], d[i - 1, j - 1])
        assert B.dtw(a, b) == pytest.approx(d[9, 9])
        assert B.dtw(a, b, 0) == pytest.approx(((a - b) ** 2).sum())
        assert B.dtw(a, b, 9) <= B.dtw(a, b, 2) <= B.dtw(a, b, 0) + 1e-12


def test_dtw_of_many_is_that_of_each():
    rng = np.random.default_rng(2)
    for n, m in ((9, 9), (7, 11), (1, 4), (5, 1)):
        a, bs = rng.normal(size=n), rng.normal(size=(6, m))
        for band in (None, 0, 2):
            assert list(B.dtw_many(a, bs, band)) == pytest.approx([B.dtw(a, b, band) for b in bs])


def test_empty_and_short_series(spark):
    df = spark.createDataFrame([(1, "a", "train", [1.0]), (2, "b", "train", [1.0, 5.0])], "series_id long, cls string, split string, values array<double>")
    assert L.SeriesClassifier(settings=Settings(max_iter=2)).fit(df).predict(df).count() == 2
    assert L.fit(L.prepare(df.limit(0), "words"), Settings()).classes == []


def test_learned_shapelets_see_every_window(spark):
    """A bump anywhere in series of three lengths, all longer than 64 values."""
    import math
    import random

    from symbolic_ts.operators import baselines

    rng, rows = random.Random(2), []
    for i in range(80):
        v = [rng.gauss(0, 0.4) for _ in range(rng.choice([150, 200, 260]))]
        if i % 2:
            at = rng.randrange(len(v) - 16)
            for k in range(16):
                v[at + k] += 4 * math.sin(k / 15 * math.pi)
        rows.append((i, str(i % 2), v))
    df = spark.createDataFrame(rows, "series_id long, cls string, values array<double>")
    got = baselines.learned_shapelets(df.where("series_id < 50"), df.where("series_id >= 50")).collect()
    assert len(got) == 30 and sum(r["cls"] == r["predicted"] for r in got) >= 29


def test_weekly_series_hold_every_line(spark):
    from pyspark.sql import functions as F
    from symbolic_ts.sources.datasets import weekly

    d = "/root/testdata/sf0.001"
    total = spark.read.parquet(f"{d}/lineitem.parquet").agg(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long"))).first()[0]
    got = weekly(spark, d).select(F.aggregate("values", F.lit(0.0), lambda a, x: a + x).alias("s")).agg(F.sum("s")).first()[0]
    assert abs(got * 100 - total) < 1


def _labelled(spark, n=24, length=20, seed=4):
    rng = np.random.default_rng(seed)
    rows = [(i, "ab"[i % 2], [float(x) for x in rng.normal(size=length) + (i % 2) * np.sin(np.arange(length))]) for i in range(n)]
    df = spark.createDataFrame(rows, "series_id long, cls string, values array<double>")
    return rows, df.where("series_id % 3 > 0"), df.where("series_id % 3 = 0")


def _plain_dtw(a, b, band):
    d = np.full((len(a) + 1, len(b) + 1), np.inf)
    d[0, 0] = 0
    for i in range(1, len(a) + 1):
        for j in range(max(1, i - band), min(len(b), i + band) + 1):
            d[i, j] = (a[i - 1] - b[j - 1]) ** 2 + min(d[i - 1, j], d[i, j - 1], d[i - 1, j - 1])
    return d[-1, -1]


@pytest.mark.parametrize(("band", "prefilter"), [(None, True), (3, True), (3, False)])
def test_nearest_neighbours_over_tiles_and_blocks(spark, monkeypatch, band, prefilter):
    """Several tiles of training series and blocks of test series give what one comparison of all gives."""
    monkeypatch.setattr(B, "TILE", 5)
    monkeypatch.setattr(B, "WARPED_BLOCK", 3)
    rows, train, test = _labelled(spark)
    z = {i: fast.znorm(np.array(v)) for i, _, v in rows}
    want = {}
    for i, _, _ in rows:
        if i % 3 == 0:
            d, near = min((round(_plain_dtw(z[i], z[j], band if band is not None else 20), 6), j) for j, _, _ in rows if j % 3)
            want[i] = ("ab"[near % 2], d)
    got = {r["series_id"]: (r["predicted"], r["distance"]) for r in B.nn_dtw(train, test, band, prefilter).collect()}
    assert got.keys() == want.keys()
    assert all(got[i][0] == want[i][0] and got[i][1] == pytest.approx(want[i][1], abs=2e-6) for i in want)
    euclid = {r["series_id"]: r["distance"] for r in B.nn_euclidean(train, test).collect()}
    assert all(euclid[i] == pytest.approx(min(((z[i] - z[j]) ** 2).sum() for j, _, _ in rows if j % 3), abs=2e-6) for i in want)


def test_a_search_shuffles_every_series_once(spark, monkeypatch):
    """However many tasks a series meets, no copies of it are made for them; found by products of matrices, distances are those of SQL."""
    monkeypatch.setattr(B, "BLOCK", 4)
    monkeypatch.setattr(B, "ROWS", 3)
    monkeypatch.setattr(B, "PAIRS", 2)
    rows, train, test = _labelled(spark)
    twins = train.unionByName(train.selectExpr("series_id + 100 as series_id", "'b' as cls", "values"))
    found = B.nn_euclidean(twins, test)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "CartesianProduct" in plan
    both = test.select("series_id", D.znorm(F.col("values")).alias("z")).crossJoin(twins.select(F.col("series_id").alias("near"), F.col("cls").alias("c"), D.znorm(F.col("values")).alias("y")))
    want = both.groupBy("series_id").agg(F.min(F.struct(D.rounded(B.euclidean(F.col("z"), F.col("y")), 6).alias("d"), "near", "c")).alias("m"))
    assert {r["series_id"]: (r["predicted"], r["distance"]) for r in found.collect()} == {r["series_id"]: (r["m"]["c"], r["m"]["d"]) for r in want.collect()}


def test_many_warped_at_once(spark):
    rng = np.random.default_rng(8)
    for n, m, band in ((9, 9, None), (9, 9, 0), (9, 9, 2), (6, 9, 1), (9, 5, None), (1, 4, None), (4, 1, 0)):
        a, bs = rng.normal(size=n), rng.normal(size=(5, m))
        wide = max(band if band is not None else 9, abs(n - m))
        assert list(B.dtw_many(a, bs, band)) == pytest.approx([_plain_dtw(a, b, wide) for b in bs])


def test_warped_centers_do_not_cost_more_than_means(spark):
    rows, train, _ = _labelled(spark, 30, 16)
    cost = lambda centers: sum(B.dtw(fast.znorm(np.array(v)), np.array(centers[c])) for i, c, v in rows if i % 3)
    means = {r["cls"]: r["center"] for r in B.mean_centroids(train).collect()}
    warped = {r["cls"]: r["center"] for r in B.dtw_barycenters(train, 2).collect()}
    assert cost(warped) < cost(means)
    # One round by hand: every value of a series goes to the places of the center that its path meets.
    total, n = np.zeros(16), np.zeros(16)
    for i, c, v in rows:
        if i % 3 and c == "a":
            for p, q in B._path(np.array(means["a"]), z := fast.znorm(np.array(v))):
                total[p], n[p] = total[p] + z[q], n[p] + 1
    once = {r["cls"]: r["center"] for r in B.dtw_barycenters(train, 1).collect()}
    assert once["a"] == pytest.approx(list(total / n), abs=1e-9)


def test_spectral_words_and_nearest_histogram(spark):
    rows, train, test = _labelled(spark, 18, 24)
    spec, k = D.Spec(length=8, w=4, a=4), 4
    parts = {}
    for i, _, v in rows:
        z = fast.znorm(np.array(v))
        f = np.array([np.fft.rfft(z[p : p + 8])[1 : 1 + k // 2] for p in range(len(z) - 7)])
        parts[i] = np.stack([f.real, f.imag], axis=2).reshape(len(f), -1)
    cuts = [r["cuts"] for r in B.fourier_bins(train, spec, k).orderBy("dim").collect()]
    pool = np.concatenate([parts[i] for i, _, _ in rows if i % 3])
    for d in range(k):
        below = [(pool[:, d] <= c + 1e-12).mean() for c in cuts[d]]
        assert below == pytest.approx([0.25, 0.5, 0.75], abs=0.02)
    bag = {}
    for i in parts:
        words = ["".join("abcd"[int(np.searchsorted(cuts[d], x[d], side="right"))] for d in range(k)) for x in parts[i]]
        kept = [w for j, w in enumerate(words) if not j or words[j - 1] != w]
        bag[i] = {w: kept.count(w) for w in kept}
    bins = B.fourier_bins(train, spec, k)
    got = {}
    for r in B.fourier_bags(train.unionByName(test), bins, spec, k).collect():
        got.setdefault(r["series_id"], {})[r["word"]] = r["n"]
    assert got == bag
    near = lambda i: min((sum((n - bag[j].get(w, 0)) ** 2 for w, n in bag[i].items()), j) for j in bag if j % 3 and bag[i].keys() & bag[j].keys())[1]
    found = {r["series_id"]: r["predicted"] for r in B.nn_fourier_histogram(train, test, spec, 4).collect()}
    assert found == {i: "ab"[near(i) % 2] for i in bag if i % 3 == 0}


def test_symbolic_shapelets_come_close_to_the_best_of_all(spark):
    rng = np.random.default_rng(9)
    rows = []
    for i in range(16):
        v = rng.normal(0, 0.2, 40)
        if i % 2:
            at = int(rng.integers(0, 28))
            v[at : at + 12] += 4 * np.sin(np.arange(12) / 11 * np.pi)
        rows.append((i, "np"[i % 2], [float(x) for x in v]))
    df = spark.createDataFrame(rows, "series_id long, cls string, values array<double>")
    best = B.best_shapelet_bruteforce(df, 12)[0]
    spec = D.Spec(length=12, w=16, a=4)
    shapes = B.shapelet_candidates(df, spec, [(0, 5, 9, 14), (2, 3, 7, 11), (1, 6, 8, 12), (4, 10, 13, 15)], 10)
    y = np.array([r[1] for r in rows])
    gains = [B._split(np.array([B._profile(fast.znorm(np.array(v)), s) for _, _, v in rows]), y)[0] for s in shapes]
    assert 0 < max(gains) <= best + 1e-9


def _plain_split(d, y):
    order = np.argsort(d, kind="stable")
    best, all_ = (0.0, np.inf), B._entropy(y)
    for k in range(1, len(d)):
        if d[order[k]] > d[order[k - 1]]:
            gain = all_ - (k * B._entropy(y[order[:k]]) + (len(y) - k) * B._entropy(y[order[k:]])) / len(y)
            if gain > best[0] + 1e-12:
                best = (gain, float((d[order[k]] + d[order[k - 1]]) / 2))
    return best


def test_buckets_are_counted_where_series_are_worded(spark):
    _, train, _ = _labelled(spark, 30, 24)
    masks, spec = [(0, 5, 9, 14), (2, 3, 7, 11)], D.Spec(length=8, w=16, a=4)
    words = fast.symbols(train, "words", spec).select("series_id", "cls", F.explode("words").alias("x")).select("series_id", "cls", "x.word", F.col("x.pos_first").alias("at"))
    want, first = {tuple(r) for r in B.mask_buckets(words, masks).collect()}, {}
    for r in words.collect():
        for i, m in enumerate(masks):
            key = (i, "".join("_" if p in m else c for p, c in enumerate(r["word"])), r["cls"])
            first[key] = min(first.get(key, (99, 0)), (r["series_id"], r["at"]))
    got = B._counted(train, spec, masks)
    # One shuffle, of counts.
    assert got._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1
    assert {(*r[:4], *r["w"]) for r in got.collect()} == {(*x, *first[x[:3]]) for x in want}


def test_cuts_of_many_distances_take_no_square_of_their_number():
    import time

    rng = np.random.default_rng(6)
    for n, places, classes in ((1, 5, 2), (2, 1, 2), (30, 6, 2), (80, 500, 3), (60, 9, 1)):
        d, y = rng.integers(0, places, n) / 7, rng.choice(list("abc")[:classes], n)
        assert B._split(d, y) == pytest.approx(_plain_split(d, y))
    began = time.time()
    B._split(rng.normal(size=100_000), rng.choice(["a", "b"], 100_000))
    assert time.time() - began < 20


def test_bound_is_tight_where_a_longer_run_has_the_rows_of_its_beginning():
    """Runs ab and abc are in the same rows, all of one class: the bound of ab is what abc attains, and no less would hold."""
    v, y = np.full(4, 2.0 * SCALE), np.array([1.0, 1.0, -1.0, -1.0])
    x = np.array([1.0, 1.0, 0.0, 0.0])
    s = Settings()
    mu = bound((v * x)[y > 0].sum(), (v * x)[y < 0].sum(), 0.0, s.C, s.alpha)
    assert abs(slope_at(-(y * v * x).sum() / SCALE, 0.0, s.C, s.alpha)) == pytest.approx(mu)


def test_contributions_add_up_to_the_score(spark):
    from symbolic_ts.operators import explain as E

    series = S.cbf(spark, 30, 40)
    fitted = L.SeriesClassifier(settings=Settings(max_iter=4, max_len=8)).fit(series)
    cls = fitted.model.classes[0]
    model = fitted.model.to_df(spark).where(F.col("cls") == cls).select(F.replace("feature", F.lit(L.SEPARATOR), F.lit("")).alias("feature"), "beta")
    worded = fast.symbols(series.withColumn("n", F.size("values")), "words", D.FIXED)
    sums = {r[0]: r[1] for r in E.contributions(E.locate(worded, model, D.FIXED)).groupBy("series_id").agg(F.sum("beta")).collect()}
    for r in fitted.score(series).collect():
        assert sums.get(r["series_id"], 0.0) == pytest.approx(r["scores"][cls], abs=1e-9)


def test_series_files(spark, tmp_path):
    from symbolic_ts.sources import series_files as files

    series = S.cbf(spark, 10, 12)
    want = sorted(map(str, series.select("series_id", "cls", "split", "values").collect()))
    for kind in ("json", "orc", "parquet"):
        files.write_files(series, str(tmp_path / kind), kind)
        assert sorted(map(str, files.read_files(spark, str(tmp_path / kind), kind).collect())) == want
    files.write_files(series.limit(0), str(tmp_path / "none"), "orc")
    assert files.read_files(spark, str(tmp_path / "none"), "orc").count() == 0
