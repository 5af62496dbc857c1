"""The methods that the learner is compared with. All take labelled train and test DataFrames and give series_id, cls, predicted."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import fast
from ..functions.discretize import FIXED, Spec, fold, sax_words, texts, znorm

#: Training series in a tile of nearest-neighbour search by warping, test series in a block, and either without warping, at least.
TILE, WARPED_BLOCK, BLOCK = 512, 32, 4096
#: Tasks of such a search at most; series that one vector operation warps at a time; rows of a product of matrices; pairs summed at once.
PARTS, TOGETHER, ROWS, PAIRS = 20_000, 128, 512, 20_000
#: Costs are compared after rounding to 6 places, so a bound that is larger by less may still tie.
ROUNDED = 1e-6


def majority(train: DataFrame, test: DataFrame) -> DataFrame:
    """The commonest class; of equals the first."""
    top = train.groupBy("cls").count().agg(F.min(F.struct((-F.col("count")).alias("n"), F.col("cls").alias("predicted"))).alias("x")).select("x.predicted")
    return test.select("series_id", "cls").join(F.broadcast(top))


# --- nearest neighbours ---------------------------------------------------------------------------------------------


def euclidean(a: Column, b: Column) -> Column:
    """Squared distance of arrays of one length."""
    return fold(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)))


def nn_euclidean(train: DataFrame, test: DataFrame) -> DataFrame:
    """One nearest neighbour after z-normalising; of equal distances the smaller id."""
    return _nearest(train, test, _closest, _even, BLOCK, BLOCK)


def _even(values: list[np.ndarray]) -> np.ndarray:
    """z-normalised series of one length as rows; sums from the left, as the column expression has them."""
    v = np.stack(values)
    n = max(v.shape[1], 1)
    v = v - np.cumsum(v, axis=1)[:, -1:] / n
    sd = np.sqrt(np.cumsum(v * v, axis=1)[:, -1:] / n)
    return np.where(sd == 0, v * 0.0, v / np.where(sd == 0, 1.0, sd))


def _closest(zs: np.ndarray, ys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least squared distance to a row of ys and that row's place, for each row of zs; of equals the first.

    Products of matrices leave the few rows that may be it; their distances are summed from the left and rounded as in SQL."""
    half, slack = (ys * ys).sum(axis=1) / 2, ROUNDED + ys.shape[1] ** 2 * 1e-16
    d, at = np.empty(len(zs)), np.empty(len(zs), np.int64)
    for lo in range(0, len(zs), ROWS):
        z = zs[lo : lo + ROWS]
        g = half - z @ ys.T
        g[np.isnan(g)] = np.inf
        i, j = np.nonzero(g <= (g.min(axis=1) + slack)[:, None])
        sums = [np.cumsum((z[i[k : k + PAIRS]] - ys[j[k : k + PAIRS]]) ** 2, axis=1)[:, -1] for k in range(0, len(i), PAIRS)]
        exact = np.concatenate(sums)
        scaled = exact * 1e6
        whole = np.floor(scaled)
        exact = np.where(scaled < 2.0**52, (whole + (scaled - whole >= 0.5)) / 1e6, exact)
        order = np.lexsort((j, exact, i))
        first = order[np.r_[True, i[order][1:] != i[order][:-1]]]
        d[lo : lo + ROWS], at[lo : lo + ROWS] = exact[first], j[first]
    return d, at


def _nearest(train: DataFrame, test: DataFrame, closest, normal, tile: int, block: int) -> DataFrame:
    """Test series against tiles of training series; the least of all tiles wins.

    A tile is one row, and so is a block of test series. A task reads the tiles and the blocks of one partition each, so every series is
    shuffled once, however many tasks it meets. normal(values) -> z-normalised series; closest(zs, ys) -> (distance, place in ys) for each z."""
    most = int(PARTS**0.5)

    def packed(df: DataFrame, size: int, names: tuple[str, str, str]) -> DataFrame:
        n = min(max(1, -(-df.count() // size)), most)
        rows = df.withColumn("part", F.pmod(F.xxhash64("series_id"), F.lit(n))).repartition(n, "part").groupBy("part")
        rows = rows.agg(F.array_sort(F.collect_list(F.struct("series_id", "cls", "values"))).alias("x"))
        return rows.select(*[F.col("x")[c].alias(name) for c, name in zip(("series_id", "cls", "values"), names, strict=True)])

    def meet(batches):
        for batch in batches:
            ids, cls, values, nears, kinds, others = (batch.column(k) for k in range(6))
            for k in range(batch.num_rows):
                zs, ys = (normal([np.asarray(v.values, float) for v in x[k].values]) for x in (values, others))
                d, at = closest(zs, ys)
                at = pa.array(at)
                yield pa.RecordBatch.from_arrays([ids[k].values, cls[k].values, pa.array(d), nears[k].values.take(at), kinds[k].values.take(at)], names=["series_id", "cls", "d", "near", "predicted"])

    asked, dealt = packed(test, block, ("series_id", "cls", "values")), packed(train, tile, ("near", "predicted", "others"))
    found = asked.crossJoin(dealt.hint("shuffle_replicate_nl")).mapInArrow(meet, "series_id long, cls string, d double, near long, predicted string")
    best = found.groupBy("series_id", "cls").agg(F.min(F.struct("d", "near", "predicted")).alias("m"))
    return best.select("series_id", "cls", F.col("m.predicted").alias("predicted"), F.col("m.d").alias("distance"))


def dtw(a: np.ndarray, b: np.ndarray, band: int | None = None, best: float = np.inf) -> float:
    """Squared warping cost; infinite as soon as no path can stay below best. band: how far a path may leave the diagonal.

    Cells of an anti-diagonal depend on the two before it only, so each is one vector operation."""
    n, m = len(a), len(b)
    band = max(band if band is not None else max(n, m), abs(n - m))
    one = two = np.full(n + 1, np.inf)
    two = two.copy()
    two[0] = 0.0
    for s in range(2, n + m + 1):
        lo, hi = max(1, s - m, (s - band + 1) // 2), min(n, s - 1, (s + band) // 2)
        now = np.full(n + 1, np.inf)
        if lo <= hi:
            i = np.arange(lo, hi + 1)
            cost = (a[i - 1] - b[s - i - 1]) ** 2
            now[i] = cost + np.minimum(np.minimum(one[i - 1], one[i]), two[i - 1])
            if min(now[lo : hi + 1].min(), one.min()) > best:
                return np.inf
        one, two = now, one
    return float(one[n])


def dtw_many(a: np.ndarray, bs: np.ndarray, band: int | None = None) -> np.ndarray:
    """Squared warping costs of a series and each row of bs, all of one length; the cells of a diagonal are one operation for all rows."""
    n, m = len(a), bs.shape[1]
    band = max(band if band is not None else max(n, m), abs(n - m))
    back, a = np.ascontiguousarray(bs.T[::-1]), a[:, None]
    one, two, now = (np.full((n + 1, len(bs)), np.inf) for _ in range(3))
    least, two[0] = np.empty_like(one), 0.0
    for s in range(2, n + m + 1):
        lo, hi = max(1, s - m, (s - band + 1) // 2), min(n, s - 1, (s + band) // 2)
        if lo <= hi:
            # Beside these cells, later diagonals read one on either side.
            now[lo - 1] = now[min(hi + 1, n)] = np.inf
            cost, some = now[lo : hi + 1], least[lo : hi + 1]
            np.subtract(a[lo - 1 : hi], back[m - s + lo : m - s + hi + 1], out=cost)
            np.multiply(cost, cost, out=cost)
            np.minimum(one[lo - 1 : hi], one[lo : hi + 1], out=some)
            np.minimum(some, two[lo - 1 : hi], out=some)
            np.add(cost, some, out=cost)
        else:
            now.fill(np.inf)
        one, two, now = now, one, two
    return one[n].copy()


def envelope(v: Column, band: int) -> tuple[Column, Column]:
    """Least and greatest value within band places."""
    near = lambda f: F.transform(v, lambda x, i: f(F.slice(v, F.greatest(i - band, F.lit(0)) + 1, F.least(i + band, F.size(v) - 1) - F.greatest(i - band, F.lit(0)) + 1)))
    return near(F.array_min), near(F.array_max)


def lower_bound(z: Column, low: Column, high: Column) -> Column:
    """No more than the squared warping cost within the band of the envelope."""
    out = F.transform(z, lambda x, i: F.when(x > F.get(high, i), (x - F.get(high, i)) * (x - F.get(high, i))).when(x < F.get(low, i), (x - F.get(low, i)) * (x - F.get(low, i))).otherwise(0.0))
    return fold(out)


def nn_dtw(train: DataFrame, test: DataFrame, band: int | None = None, prefilter: bool = True) -> DataFrame:
    """One nearest neighbour under warping; candidates in the order of their lower bound, until it passes the best cost."""

    def distances(z, ys, best):
        out = np.full(len(ys), np.inf)
        bounds = np.zeros(len(ys))
        if prefilter and band is not None and all(len(y) == len(z) for y in ys):
            n = len(z)
            high = np.array([z[max(0, i - band) : i + band + 1].max() for i in range(n)])
            low = np.array([z[max(0, i - band) : i + band + 1].min() for i in range(n)])
            bounds = np.array([(np.clip(y - high, 0, None) ** 2 + np.clip(low - y, 0, None) ** 2).sum() for y in ys])
        order = np.argsort(bounds, kind="stable")
        if isinstance(ys, np.ndarray):
            for at in range(0, len(order), TOGETHER):
                some = order[at : at + TOGETHER]
                some = some[bounds[some] <= best + ROUNDED]
                if not len(some):
                    break
                out[some] = np.round(dtw_many(z, ys[some], band), 6)
                best = min(best, out[some].min())
            return out
        for k in order:
            if bounds[k] > best + ROUNDED:
                break
            out[k] = round(dtw(z, ys[k], band, best + ROUNDED), 6)
            best = min(best, out[k])
        return out

    def closest(zs, ys):
        even = np.stack(ys) if len({len(y) for y in ys}) == 1 else ys
        each = [distances(z, even, np.inf) for z in zs]
        at = np.array([int(np.argmin(d)) for d in each], np.int64)
        return np.array([d[k] for d, k in zip(each, at, strict=True)]), at

    return _nearest(train, test, closest, lambda values: [fast.znorm(v) for v in values], TILE, WARPED_BLOCK)


def tuned_band(train: DataFrame, bands: list[int], folds: int = 2) -> int:
    """The band of least error over folds of the training series; of equals the narrowest."""
    best = None
    for band in bands:
        wrong = 0
        for k in range(folds):
            held = F.pmod(F.xxhash64("series_id"), F.lit(folds)) == k
            wrong += nn_dtw(train.where(~held), train.where(held), band).where("cls <> predicted").count()
        best = min(best or (wrong, band), (wrong, band))
    return best[1]


# --- centroids ------------------------------------------------------------------------------------------------------


def mean_centroids(train: DataFrame) -> DataFrame:
    """cls, center: the mean of z-normalised series of each class, place by place."""
    z = train.select("cls", F.posexplode(znorm(F.col("values"))).alias("t", "x"))
    means = z.groupBy("cls", "t").agg((F.sum(F.round(F.col("x"), 9).cast("decimal(28,9)")).cast("double") / F.count("*")).alias("m"))
    return means.groupBy("cls").agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "m"))), lambda p: p["m"]).alias("center"))


def _path(a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
    n, m = len(a), len(b)
    d = np.full((n + 1, m + 1), np.inf)
    d[0, 0] = 0
    for i in range(1, n + 1):
        for j in range(1, m + 1):
            d[i, j] = (a[i - 1] - b[j - 1]) ** 2 + min(d[i - 1, j - 1], d[i - 1, j], d[i, j - 1])
    out, i, j = [], n, m
    while i and j:
        out.append((i - 1, j - 1))
        i, j = min(((i - 1, j - 1), (i - 1, j), (i, j - 1)), key=lambda p: d[p])
    return out


def dtw_barycenters(train: DataFrame, rounds: int = 3) -> DataFrame:
    """cls, center: averages under warping. Each round aligns every series to its class's center and averages what meets a place."""
    centers = {r["cls"]: np.array(r["center"]) for r in mean_centroids(train).collect()}
    spark = train.sparkSession
    for _ in range(rounds):
        sent = spark.sparkContext.broadcast(centers)

        def align(batches, sent=sent):
            for pdf in batches:
                rows = []
                for cls, v in zip(pdf["cls"], pdf["values"], strict=True):
                    z, c = fast.znorm(np.asarray(v, float)), sent.value[cls]
                    total, n = np.zeros(len(c)), np.zeros(len(c))
                    for i, j in _path(c, z):
                        total[i] += z[j]
                        n[i] += 1
                    rows.append(pd.DataFrame({"cls": cls, "t": np.arange(len(c)), "s": total, "n": n}))
                yield pd.concat(rows) if rows else pd.DataFrame(columns=["cls", "t", "s", "n"])

        sums = train.mapInPandas(align, "cls string, t int, s double, n double").groupBy("cls", "t").agg((F.sum("s") / F.sum("n")).alias("m")).collect()
        for r in sums:
            centers[r["cls"]][r["t"]] = r["m"]
    return spark.createDataFrame([(c, [float(x) for x in v]) for c, v in sorted(centers.items())], "cls string, center array<double>")


def nearest_centroid(centers: DataFrame, test: DataFrame, warping: bool = False) -> DataFrame:
    """Class of the nearest center; a center per class, so they are broadcast."""
    if not warping:
        pairs = test.select("series_id", "cls", znorm(F.col("values")).alias("z")).join(F.broadcast(centers.withColumnRenamed("cls", "c")))
        best = pairs.groupBy("series_id", "cls").agg(F.min(F.struct(F.round(euclidean(F.col("z"), F.col("center")), 6).alias("d"), F.col("c").alias("predicted"))).alias("m"))
        return best.select("series_id", "cls", "m.predicted")
    known = [(r["cls"], np.array(r["center"])) for r in centers.orderBy("cls").collect()]

    @F.pandas_udf("string")
    def label(values: pd.Series) -> pd.Series:
        return pd.Series([min((dtw(fast.znorm(np.asarray(v, float)), c), name) for name, c in known)[1] for v in values])

    return test.select("series_id", "cls", label("values").alias("predicted"))


# --- prototypes of words --------------------------------------------------------------------------------------------


def bags(series: DataFrame, spec: Spec = FIXED, engine: str = "arrow") -> DataFrame:
    """series_id, cls, word, n."""
    if engine == "sql":
        words = series.select("series_id", "cls", F.explode(texts(sax_words(F.col("values"), spec))).alias("word"))
    else:
        words = fast.symbols(series, "words", spec).select("series_id", "cls", F.explode(texts(F.col("words"))).alias("word"))
    return words.groupBy("series_id", "cls", "word").agg(F.count("*").alias("n"))


def prototypes(bag: DataFrame, *by: str) -> DataFrame:
    """cls, word, weight: (1 + ln count) ln(classes / classes with the word). by: further keys that stand for runs of their own."""
    counts = bag.groupBy(*by, "cls", "word").agg(F.sum("n").alias("n"))
    classes = bag.select(*by, "cls").distinct().groupBy(*by).agg(F.count("*").alias("k")) if by else bag.agg(F.countDistinct("cls").alias("k"))
    spread = counts.groupBy(*by, "word").agg(F.count("*").alias("df"))
    joined = counts.join(spread, [*by, "word"])
    joined = joined.join(F.broadcast(classes), list(by)) if by else joined.join(F.broadcast(classes))
    return joined.select(*by, "cls", "word", ((1 + F.log("n")) * F.log(F.col("k") / F.col("df"))).alias("weight"))


def classify_by_prototypes(proto: DataFrame, bag: DataFrame, *by: str) -> DataFrame:
    """Largest cosine of a series' words and a class's weights; rounded, so that equals are equals; of those the first class."""
    norms = proto.groupBy(*by, "cls").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))
    weighted = bag.select(*by, "series_id", F.col("cls").alias("truth"), "word", (1 + F.log("n")).alias("tf"))
    dots = weighted.join(proto, [*by, "word"]).groupBy(*by, "series_id", "truth", "cls").agg(F.sum(F.col("tf") * F.col("weight")).alias("dot"))
    every = weighted.select(*by, "series_id", "truth").distinct().join(F.broadcast(norms), list(by)) if by else weighted.select("series_id", "truth").distinct().join(F.broadcast(norms))
    scored = every.join(dots, [*by, "series_id", "truth", "cls"], "left")
    cosine = F.round(F.coalesce(F.col("dot") / F.when(F.col("norm") > 0, F.col("norm")), F.lit(0.0)), 6)
    best = scored.groupBy(*by, "series_id", "truth").agg(F.min(F.struct((-cosine).alias("s"), F.col("cls").alias("predicted"))).alias("m"))
    return best.select(*by, "series_id", F.col("truth").alias("cls"), "m.predicted")


def word_prototypes(train: DataFrame, test: DataFrame, spec: Spec = FIXED) -> DataFrame:
    return classify_by_prototypes(prototypes(bags(train, spec)), bags(test, spec))


GRID = [(f, w, a) for f in (0.1, 0.2, 0.3) for w in (4, 8, 16) for a in (3, 4, 6)]


def tune_prototypes(train: DataFrame, grid=GRID, folds: int = 3) -> tuple[Spec, DataFrame]:
    """The best of a grid by folds of the training series, and the errors of all: one job, with the parameters as a key."""
    wide = None
    for i, (f, w, a) in enumerate(grid):
        part = bags(train, Spec(frac=f, w=w, a=a)).withColumn("param", F.lit(i))
        wide = part if wide is None else wide.unionByName(part)
    wide = wide.withColumn("fold", F.pmod(F.xxhash64("series_id"), F.lit(folds)).cast("int"))
    k = F.explode(F.array(*[F.lit(i) for i in range(folds)])).alias("held")
    each = wide.select("*", k).persist()
    learned = prototypes(each.where("fold <> held"), "param", "held")
    got = classify_by_prototypes(learned, each.where("fold = held"), "param", "held")
    errors = got.groupBy("param").agg(F.avg((F.col("cls") != F.col("predicted")).cast("int")).alias("error"), F.count("*").alias("n"))
    rows = sorted((round(r["error"], 9), r["param"]) for r in errors.collect())
    f, w, a = grid[rows[0][1]]
    return Spec(frac=f, w=w, a=a), errors


# --- spectral words -------------------------------------------------------------------------------------------------


def _coefficients(v: np.ndarray, size: int, n_coef: int, drop_first: bool) -> np.ndarray:
    """Real and imaginary parts of the first coefficients of every window: windows x n_coef."""
    z = fast.znorm(v)
    view = np.lib.stride_tricks.sliding_window_view(z, size)
    freq = np.fft.rfft(view, axis=1)[:, int(drop_first) :]
    parts = np.stack([freq.real, freq.imag], axis=2).reshape(len(view), -1)[:, :n_coef]
    return np.pad(parts, ((0, 0), (0, n_coef - parts.shape[1])))


def fourier_bins(train: DataFrame, spec: Spec = FIXED, n_coef: int = 8, drop_first: bool = True) -> DataFrame:
    """dim, cuts: quantiles of each coefficient over all windows of the training series."""

    def run(batches):
        for pdf in batches:
            for v in pdf["values"]:
                v = np.asarray(v, float)
                c = _coefficients(v, spec.window_of(len(v)), n_coef, drop_first)
                yield pd.DataFrame({"dim": np.tile(np.arange(n_coef), len(c)), "x": c.ravel()})

    q = [i / spec.a for i in range(1, spec.a)]
    return train.select("values").mapInPandas(run, "dim int, x double").groupBy("dim").agg(F.percentile_approx("x", q, 10_000).alias("cuts"))


def fourier_bags(series: DataFrame, bins: DataFrame, spec: Spec = FIXED, n_coef: int = 8, drop_first: bool = True) -> DataFrame:
    """series_id, cls, word, n of spectral words, consecutive repeats once."""
    cuts = [np.array(r["cuts"]) for r in bins.orderBy("dim").collect()]

    def run(batches):
        for pdf in batches:
            rows = []
            for sid, cls, v in zip(pdf["series_id"], pdf["cls"], pdf["values"], strict=True):
                v = np.asarray(v, float)
                c = _coefficients(v, spec.window_of(len(v)), n_coef, drop_first)
                codes = np.stack([np.searchsorted(cuts[d], c[:, d], side="right") for d in range(n_coef)], axis=1)
                words = np.ascontiguousarray(fast.CODES[codes]).view(f"S{n_coef}").ravel().astype(str)
                rows += [(sid, cls, w) for w in words[np.r_[True, words[1:] != words[:-1]]]]
            yield pd.DataFrame(rows, columns=["series_id", "cls", "word"])

    words = series.mapInPandas(run, "series_id long, cls string, word string")
    return words.groupBy("series_id", "cls", "word").agg(F.count("*").alias("n"))


def fourier_prototypes(train: DataFrame, test: DataFrame, spec: Spec = FIXED, n_coef: int = 8) -> DataFrame:
    bins = fourier_bins(train, spec, n_coef)
    return classify_by_prototypes(prototypes(fourier_bags(train, bins, spec, n_coef)), fourier_bags(test, bins, spec, n_coef))


def nn_fourier_histogram(train: DataFrame, test: DataFrame, spec: Spec = FIXED, n_coef: int = 8) -> DataFrame:
    """Nearest histogram of spectral words; only words of the test series count, each by its squared difference."""
    bins = fourier_bins(train, spec, n_coef)
    a, b = fourier_bags(test, bins, spec, n_coef), fourier_bags(train, bins, spec, n_coef)
    own = a.groupBy("series_id", "cls").agg(F.sum(F.col("n") * F.col("n")).alias("all"))
    met = a.alias("a").join(b.alias("b"), "word").groupBy(F.col("a.series_id").alias("series_id"), F.col("b.series_id").alias("near"), F.col("b.cls").alias("c"))
    less = met.agg(F.sum((F.col("a.n") - F.col("b.n")) ** 2 - F.col("a.n") * F.col("a.n")).alias("less"))
    best = less.groupBy("series_id").agg(F.min(F.struct("less", "near", "c")).alias("m"))
    first = train.agg(F.min("cls").alias("first"))
    return own.join(best, "series_id", "left").join(F.broadcast(first)).select("series_id", "cls", F.coalesce("m.c", "first").alias("predicted"))


# --- shapelets ------------------------------------------------------------------------------------------------------


def _profile(v: np.ndarray, shape: np.ndarray) -> float:
    """Least mean squared distance of a z-normalised shape to z-normalised windows of its length."""
    n = len(shape)
    if len(v) < n:
        return np.inf
    view = np.lib.stride_tricks.sliding_window_view(v, n)
    m, s = view.mean(axis=1), view.std(axis=1)
    s[s == 0] = 1
    return float((((view - m[:, None]) / s[:, None] - shape) ** 2).mean(axis=1).min())


def _entropy(y: np.ndarray) -> float:
    _, n = np.unique(y, return_counts=True)
    p = n / n.sum()
    return float(-(p * np.log2(p)).sum())


def _split(d: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """(information gain, threshold) of the best cut of distances; of gains that differ by rounding only the first. All cuts from running counts of classes."""
    n, order = len(d), np.argsort(d, kind="stable")
    names, code = np.unique(y, return_inverse=True)
    d, left = d[order], np.zeros((n, len(names)), np.int64)
    left[np.arange(n), code[order]] = 1
    left = np.cumsum(left, axis=0)
    at = np.flatnonzero(d[1:] > d[:-1])
    if not len(at):
        return 0.0, np.inf

    def entropy(counts: np.ndarray) -> np.ndarray:
        p = counts / counts.sum(axis=1, keepdims=True)
        return -(p * np.log2(np.where(p > 0, p, 1.0))).sum(axis=1)

    k = at + 1
    gain = _entropy(y) - (k * entropy(left[at]) + (n - k) * entropy(left[-1] - left[at])) / n
    best = (0.0, np.inf)
    # Only a gain above all before it can be more than the best so far.
    for i in np.flatnonzero(gain > np.r_[-np.inf, np.maximum.accumulate(gain)[:-1]]):
        if gain[i] > best[0] + 1e-12:
            best = (float(gain[i]), float((d[k[i]] + d[at[i]]) / 2))
    return best


def mask_buckets(words: DataFrame, masks: list[tuple[int, ...]]) -> DataFrame:
    """words: series_id, cls, word. mask, key, cls, n: series of a class whose words agree outside the masked places."""
    parts = [F.struct(F.lit(i).alias("mask"), F.concat(*[F.lit("_") if p in m else F.substring("word", p + 1, 1) for p in range(16)]).alias("key")) for i, m in enumerate(masks)]
    each = words.select("series_id", "cls", F.explode(F.array(*parts)).alias("b")).select("series_id", "cls", "b.*").distinct()
    return each.groupBy("mask", "key", "cls").agg(F.count("*").alias("n"))


def _counted(train: DataFrame, spec: Spec, masks: list[tuple[int, ...]]) -> DataFrame:
    """mask, key, cls, n as mask_buckets has them, and w: (series_id, at) of the first such word. One pass; series are counted where they are worded."""

    def run(batches):
        for whole in batches:
            for lo in range(0, len(whole), fast.TOGETHER):
                pdf = whole.iloc[lo : lo + fast.TOGETHER].sort_values("series_id")
                found = [fast.words(np.asarray(v if v is not None else [], float), spec) for v in pdf["values"]]
                who = np.repeat(np.arange(len(pdf)), [len(x) for x in found])
                if not len(who):
                    continue
                letters = np.array([w for x in found for _, _, w in x], dtype="S16").view(np.uint8).reshape(-1, 16)
                at, ids = np.array([p for x in found for p, _, _ in x]), pdf["series_id"].to_numpy()
                kind, kinds = pd.factorize(pdf["cls"], use_na_sentinel=False)
                for i, mask in enumerate(masks):
                    masked = letters.copy()
                    masked[:, list(mask)] = ord("_")
                    keys, code = np.unique(masked.view("S16").ravel(), return_inverse=True)
                    # A series counts once, by its first word of a key; series come in the order of their ids.
                    pair, word = np.unique(code * len(pdf) + who, return_index=True)
                    bucket, first, n = np.unique(pair // len(pdf) * len(kinds) + kind[pair % len(pdf)], return_index=True, return_counts=True)
                    texts_ = [k.replace("\0", "") for k in keys[bucket // len(kinds)].astype(str)]
                    yield pd.DataFrame({"mask": i, "key": texts_, "cls": kinds[bucket % len(kinds)], "n": n, "series_id": ids[pair[first] % len(pdf)], "at": at[word[first]]})

    parts = train.select("series_id", "cls", "values").mapInPandas(run, "mask int, key string, cls string, n long, series_id long, at int")
    return parts.groupBy("mask", "key", "cls").agg(F.sum("n").alias("n"), F.min(F.struct("series_id", "at")).alias("w"))


def shapelet_candidates(train: DataFrame, spec: Spec, masks: list[tuple[int, ...]], top: int) -> list[np.ndarray]:
    """Windows whose masked words tell classes apart most: the symbolic way to few candidates. train: a row per series_id."""
    counts = _counted(train, spec, masks)
    sizes = {r["cls"]: r["count"] for r in train.groupBy("cls").count().collect()}
    share = F.col("n") / F.create_map(*[F.lit(x) for kv in sizes.items() for x in kv])[F.col("cls")]
    skew = counts.groupBy("mask", "key").agg(F.max(share).alias("hi"), F.sum(share).alias("all"), F.max_by("w", share).alias("w")).withColumn("power", F.col("hi") - (F.col("all") - F.col("hi")) / max(len(sizes) - 1, 1))
    best = skew.orderBy(F.desc("power"), "mask", "key").limit(top)
    spots = F.broadcast(best.select("power", "w.*")).join(train.select("series_id", "values"), "series_id").orderBy(F.desc("power"), "series_id", "at").collect()
    return [fast.znorm(np.asarray(r["values"], float)[r["at"] : r["at"] + spec.window_of(len(r["values"]))]) for r in spots]


def shapelet_tree(train: DataFrame, test: DataFrame, spec: Spec = FIXED, depth: int = 3, top: int = 20, seed: int = 7, shapes: list[np.ndarray] | None = None) -> DataFrame:
    """A decision tree over distances to symbolic shapelets. The candidates are few and broadcast; distances are made in parallel."""
    rng = np.random.default_rng(seed)
    masks = [tuple(sorted(rng.choice(16, 4, replace=False).tolist())) for _ in range(8)]
    shapes = shapes if shapes is not None else shapelet_candidates(train, spec, masks, top)
    sent = train.sparkSession.sparkContext.broadcast(shapes)

    def run(batches):
        for pdf in batches:
            d = [[_profile(fast.znorm(np.asarray(v, float)), s) for s in sent.value] for v in pdf["values"]]
            yield pd.DataFrame({"series_id": pdf["series_id"], "cls": pdf["cls"], "d": d})

    schema = "series_id long, cls string, d array<double>"
    rows = train.mapInPandas(run, schema).orderBy("series_id").collect()
    d, y = np.array([r["d"] for r in rows], dtype=float), np.array([r["cls"] for r in rows])

    def grow(ix: np.ndarray, left: int):
        names, n = np.unique(y[ix], return_counts=True)
        if left == 0 or len(names) == 1 or not shapes:
            return str(names[np.argmax(n)])
        gain, cut, k = max(((*_split(d[ix, k], y[ix]), -k) for k in range(d.shape[1])), key=lambda t: (t[0], t[2]))
        if gain <= 0:
            return str(names[np.argmax(n)])
        near = d[ix, -k] < cut
        return (-k, cut, grow(ix[near], left - 1), grow(ix[~near], left - 1))

    tree = grow(np.arange(len(y)), depth)

    def expr(node) -> Column:
        return F.lit(node) if isinstance(node, str) else F.when(F.get("d", F.lit(node[0])) < node[1], expr(node[2])).otherwise(expr(node[3]))

    return test.mapInPandas(run, schema).select("series_id", "cls", expr(tree).alias("predicted"))


def best_shapelet_bruteforce(train: DataFrame, length: int, stride: int = 1) -> tuple[float, int, int]:
    """(gain, series_id, place) of the best window of a length among all: small sets only."""
    rows = train.select("series_id", "cls", "values").orderBy("series_id").collect()
    zs, y = [fast.znorm(np.asarray(r["values"], float)) for r in rows], np.array([r["cls"] for r in rows])
    best = (0.0, -1, -1)
    for r, z in zip(rows, zs, strict=True):
        for p in range(0, len(z) - length + 1, stride):
            gain = _split(np.array([_profile(v, fast.znorm(z[p : p + length])) for v in zs]), y)[0]
            if gain > best[0] + 1e-12:
                best = (gain, r["series_id"], p)
    return best


#: Distance of windows that a shorter series does not have.
FAR = 1e6


def learned_shapelets(train: DataFrame, test: DataFrame, n: int = 4, length: int = 16, rounds: int = 200, rate: float = 0.05, seed: int = 7) -> DataFrame:
    """Shapelets and a logistic model by gradient descent on soft minima of distances; one task per class, for small sets.

    Every window of every series counts; series may differ in length, and one shorter than a shapelet is a single window, filled up with 0."""
    classes = [r[0] for r in train.select("cls").distinct().orderBy("cls").collect()]
    both = train.select(F.lit("train").alias("part"), "series_id", "cls", "values").unionByName(test.select(F.lit("test").alias("part"), "series_id", "cls", "values"))
    jobs = both.withColumn("target", F.explode(F.array(*map(F.lit, classes))))

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["part", "series_id"], ascending=[False, True])
        z = [fast.znorm(np.asarray(v, float)) for v in pdf["values"]]
        windows = [np.lib.stride_tricks.sliding_window_view(np.pad(v, (0, max(0, length - len(v)))), length) for v in z]
        view = np.zeros((len(z), max(map(len, windows)), length))
        gap = np.full(view.shape[:2] + (1,), FAR)
        for i, v in enumerate(windows):
            view[i, : len(v)], gap[i, : len(v)] = v, 0.0
        is_train = (pdf["part"] == "train").to_numpy()
        y = (pdf["cls"] == pdf["target"]).to_numpy().astype(float)
        rng = np.random.default_rng(seed)
        flat = np.concatenate([v for v, t in zip(windows, is_train, strict=True) if t])
        s, w, b = flat[rng.choice(len(flat), n)].copy(), rng.normal(0, 0.1, n), 0.0
        alpha = -20.0

        def soft(v, gap):
            d = ((v[:, :, None, :] - s[None, None]) ** 2).mean(axis=3) + gap
            e = np.exp(alpha * (d - d.min(axis=1, keepdims=True)))
            psi = e / e.sum(axis=1, keepdims=True)
            return (d * psi).sum(axis=1), d, psi

        for _ in range(rounds):
            m, d, psi = soft(view[is_train], gap[is_train])
            err = 1 / (1 + np.exp(-(m @ w + b))) - y[is_train]
            dd = psi * (1 + alpha * (d - m[:, None, :]))
            gs = np.einsum("i,k,ijk,ijkl->kl", err, w, dd, 2 * (s[None, None] - view[is_train][:, :, None, :]) / length, optimize=True)
            w, b, s = w - rate * (m.T @ err), b - rate * err.sum(), s - rate * gs / len(err) * 10
        m, _, _ = soft(view[~is_train], gap[~is_train])
        return pd.DataFrame({"series_id": pdf["series_id"][~is_train], "cls": pdf["cls"][~is_train], "target": pdf["target"][~is_train], "p": m @ w + b})

    scored = jobs.groupBy("target").applyInPandas(one, "series_id long, cls string, target string, p double")
    return scored.groupBy("series_id", "cls").agg(F.max(F.struct("p", F.col("target").alias("predicted"))).alias("m")).select("series_id", "cls", "m.predicted")
