"""The search in chunks held against the search of one task: the same rounds, counts included."""

import threading

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from symbolic_ts.functions import fast
from symbolic_ts.functions.discretize import FIXED
from symbolic_ts.operators import learner as L
from symbolic_ts.operators import local, spread
from symbolic_ts.operators.loss import SCALE, Settings
from symbolic_ts.plans import experiments as W


def _df(spark, seed, n, letters, length, classes="np", segments=2):
    rng = np.random.default_rng(seed)
    rows = []
    for i in range(n):
        segs = [[str(x) for x in rng.choice(letters, rng.integers(0, length + 1))] for _ in range(segments)]
        rows.append((int(1000 - i), classes[i % len(classes)], segs + ([[letters[i % len(letters)]] * 3] if i % 3 == 0 else [])))
    return spark.createDataFrame(rows, "series_id long, cls string, segs array<array<string>>")


@pytest.mark.parametrize("dense", [1 << 14, 64])
@pytest.mark.parametrize(
    ("settings", "letters"),
    [
        (Settings(C=0.1, max_iter=3, tol=0), list("abcd")),
        (Settings(C=0.1, max_iter=3, tol=0, theta=1), list("abc")),
        (Settings(C=0.1, max_iter=2, tol=0, theta=2, weight="similarity", max_len=6), list("abcde")),
        (Settings(C=0.1, max_iter=2, tol=0, theta=1, weight="similarity_len", loss="logistic"), list("abcd")),
        (Settings(C=0.1, max_iter=2, tol=0, max_len=3, prune=False, min_len=2), ["-1.5", "0.25", "10.0", "9.125", "aa"]),
    ],
)
def test_chunks_find_what_one_task_finds(spark, monkeypatch, settings, letters, dense):
    monkeypatch.setattr(spread, "CHUNK", 40)
    monkeypatch.setattr(spread, "DENSE", dense)
    df = _df(spark, 4, 20, letters, 7)
    a, b = L.fit(df, settings, "local"), L.fit(df, settings, "distributed")
    assert a.trace == b.trace and len(a.trace) > 1
    assert a.betas == b.betas and a.order == b.order


def test_more_classes_than_two_and_an_empty_series(spark, monkeypatch):
    monkeypatch.setattr(spread, "CHUNK", 30)
    df = _df(spark, 5, 18, list("abc"), 4, "xyz").union(spark.createDataFrame([(5000, "x", [])], "series_id long, cls string, segs array<array<string>>"))
    s = Settings(C=0.1, max_iter=2, tol=0)
    assert L.fit(df, s, "local").trace == L.fit(df, s, "distributed").trace


def test_alphabet_and_chunks_stay_off_the_driver(spark, monkeypatch):
    monkeypatch.setattr(spread, "CHUNK", 10)
    find = spread.SpreadSearch(spread.compact(_df(spark, 6, 12, list("abcdef"), 6)), Settings())
    assert len(find.start) > 3 and find.A == 6 and not any(isinstance(v, (dict, list)) and len(v) >= 72 for v in vars(find).values())
    assert find.names((0, 5)) == ["a", "f"]
    find.close()


def test_words_are_made_and_scored_a_few_series_at_once(monkeypatch):
    made = []
    monkeypatch.setattr(fast, "TOGETHER", 4)

    class Frame:
        schema = type("S", (), {"fields": []})

        def mapInPandas(self, run, schema):
            made.extend(len(x) for x in run([pd.DataFrame({"series_id": range(10), "values": [np.arange(20.0)] * 10})]))

    fast.symbols(Frame(), "words", FIXED)
    assert made == [4, 4, 2]




def test_texts_of_single_symbols_are_read_as_those_of_any():
    for text in ("", "a\x1fb\x1e\x1ec", "\x1e", "aa\x1fb", "é\x1fz"):
        segs, got = spread.segments(text), spread._letters(text)
        if any(len(s) != 1 for seg in segs for s in seg):
            assert got is None
        else:
            assert got.tolist() == [c for seg in segs for c in [*map(ord, seg), -1]]


@pytest.mark.parametrize("theta", [0, 1])
def test_nodes_of_a_level_are_worked_out_at_once(theta):
    rng = np.random.default_rng(8)
    letters = list("abcd") if theta else [f"w{i:04d}" for i in range(3000)]
    segs = [[[str(x) for x in rng.choice(letters, 8)] for _ in range(8)] for _ in range(40)]
    y = np.where(np.arange(40) % 2, 1.0, -1.0)
    s = Settings(C=0.1, theta=theta, max_len=3)
    corpus = local.Corpus(segs, letters)
    find = local.Searcher(corpus, s)
    weight = np.full(40, SCALE)
    for _ in range(2):
        g, node, visited, _ = find.best(weight, y, {})
    # One expansion a level, however many nodes it has, and none in the next round.
    assert len(find.blocks) <= 1 + s.max_len and visited == len(find.parent) - 1
    has = np.array([any(sum(abs(a - b) if theta else a != b for a, b in zip(seg[i : i + len(node.run)], node.run, strict=True)) <= theta for seg in row for i in range(len(seg) + 1 - len(node.run))) for row in [[[letters.index(x) for x in seg] for seg in row] for row in segs]])
    assert node.series.tolist() == np.flatnonzero(has).tolist()
    assert abs(g) == pytest.approx(abs(y[has].sum()) - s.C * s.alpha)


def test_workloads_run_fits_side_by_side(spark):
    meet = threading.Barrier(2, timeout=60)

    def run(train, test):
        meet.wait()
        return test.select("series_id", "cls", F.col("cls").alias("predicted"))

    series = spark.createDataFrame([(1, "a", "train"), (2, "b", "test")], "series_id long, cls string, split string")
    rows = W._all(spark, {"one": series}, {"p": run, "q": run}, together=2).collect()
    assert [(r["dataset"], r["method"], r["n_train"], r["n_test"], r["n_wrong"]) for r in rows] == [("one", "p", 1, 1, 0), ("one", "q", 1, 1, 0)]


@pytest.mark.parametrize("cells", [1 << 24, 0])
@pytest.mark.parametrize(("theta", "weight"), [(0, "indicator"), (1, "similarity"), (2, "indicator"), (2, "similarity_len")])
def test_first_levels_are_bits_that_stay(spark, monkeypatch, theta, weight, cells):
    monkeypatch.setattr(spread, "CHUNK", 60)
    monkeypatch.setattr(spread, "DENSE", 16)
    monkeypatch.setattr(spread, "CELLS", cells)
    df, s = _df(spark, 7, 16, list("abcd"), 12), Settings(theta=theta, weight=weight, C=0.01, max_len=6)
    find = spread.SpreadSearch(spread.compact(df), s)
    rows = sorted(df.collect(), key=lambda r: r["series_id"])
    near = local.Searcher(local.Corpus([r["segs"] for r in rows], list("abcd")), s)
    y, rng, kept = np.where([r["cls"] == "p" for r in rows], 1.0, -1.0), np.random.default_rng(0), set()
    for beta in ({}, {(0, 1): 0.5}, {(2,): -0.5}):
        weights = rng.integers(1, 1 << 30, len(rows))
        (g, a, *counts), (h, b, *same) = find.best(weights, y, beta), near.best(weights, y, beta)
        assert (g, a.run, counts) == (h, b.run, same) and a.series.tolist() == b.series.tolist() and a.x.tolist() == b.x.tolist()
        kept.add(id(find.bits))
    assert len(kept) == 1 and find.kept >= 2
    find.close()
