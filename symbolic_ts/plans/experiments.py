"""The experiment workloads, W1 to W15, as plans: each gives rows of results (operators.measures.RESULTS) or a small report."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.discretize import FIXED, Spec
from ..operators import baselines as B
from ..operators import explain as E
from ..operators import learner as L
from ..operators import measures as M
from ..operators.loss import Settings
from ..sources import datasets as S

#: Training sizes of the scaling experiment.
SIZES = (60, 120, 240, 480, 960, 1920)
WITHOUT_WINDOW = {"raw": ("raw", "char", 0), "xslice": ("xslice", "char", 0), "yslice": ("yslice", "char", 0), "chars": ("chars", "char", 0)}
WITH_WINDOW = {"words": ("words", "word", 0), "within": ("words", "within", 0), "fuzzy": ("words", "within", 1)}
DEFAULT = Settings(max_iter=20, max_len=16)
#: Fits that run side by side where seconds are not asked for.
TOGETHER = 6


def learner(rep: str, unit: str, theta: int, settings: Settings = DEFAULT, spec: Spec = FIXED):
    settings = Settings(**{**settings.__dict__, "theta": theta})
    return lambda train, test: L.SeriesClassifier(rep, unit, spec, settings).fit(train).predict(test).select("series_id", "cls", "predicted")


def datasets(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Binary sets with signal, and controls without."""
    out = {f"plant_{m}": S.plant(spark, sf_dir, m) for m in ("A", "X", "Y", "XY")}
    cbf = S.cbf(spark, 90)
    out |= {f"cbf_{a}_{b}": cbf.where(F.col("cls").isin(a, b)) for a, b in (("cylinder", "bell"), ("bell", "funnel"), ("cylinder", "funnel"))}
    return out | {"emb_01": S.emb(spark, sf_dir, binary=True)}


def _all(spark: SparkSession, sets: dict[str, DataFrame], methods: dict, together: int = 1) -> DataFrame:
    """A row for every set and method. together: runs side by side, as the jobs of one round leave cores idle; their seconds then overlap."""
    rows = []
    with ThreadPoolExecutor(together) as pool:
        for name, series in sets.items():
            series = series.persist()
            train, test = series.where("split = 'train'"), series.where("split = 'test'")
            rows += [pool.submit(M.timed, spark, name, method, train, test, run) for method, run in methods.items()]
        return reduce(DataFrame.unionByName, [r.result() for r in rows])


def representations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four representations without window, beside a constant answer."""
    return _all(spark, datasets(spark, sf_dir), {"majority": B.majority} | {k: learner(*v) for k, v in WITHOUT_WINDOW.items()})


def windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three learners over window words."""
    return _all(spark, datasets(spark, sf_dir), {k: learner(*v) for k, v in WITH_WINDOW.items()})


def state_of_the_art(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tolerant learner against every baseline, with controls where all must stay near the majority."""
    sets = {"cbf": S.cbf(spark, 90), "plant_XY": S.plant(spark, sf_dir), "supp": S.supp(spark, sf_dir)}
    methods = {
        "majority": B.majority, "fuzzy": learner("words", "within", 1), "nn_euclidean": B.nn_euclidean, "nn_dtw": lambda a, b: B.nn_dtw(a, b, 8),
        "centroid": lambda a, b: B.nearest_centroid(B.mean_centroids(a), b), "prototypes": B.word_prototypes,
        "prototypes_tuned": lambda a, b: B.word_prototypes(a, b, B.tune_prototypes(a)[0]), "fourier": B.fourier_prototypes, "fourier_nn": B.nn_fourier_histogram, "shapelet_tree": B.shapelet_tree, "learned_shapelets": B.learned_shapelets,
    }
    return _all(spark, sets, methods)


def scaling(spark: SparkSession, sizes=SIZES, lengths=(128,), methods=("fuzzy", "prototypes_tuned")) -> DataFrame:
    """Seconds against the number and the length of series."""
    known = {"fuzzy": learner("words", "within", 1), "within": learner("words", "within", 0), "prototypes_tuned": lambda a, b: B.word_prototypes(a, b, B.tune_prototypes(a)[0]), "prototypes": B.word_prototypes}
    rows = []
    for length in lengths:
        for n in sizes:
            train, test = S.cbf(spark, n, length).persist(), S.cbf(spark, 90, length, first=1_000_000)
            for method in methods:
                began = time.time()
                r = M.error_rate(known[method](train, test)).first()
                rows.append((f"cbf_{length}", method, {"n": str(n), "length": str(length)}, n, r["n_test"], r["n_wrong"], r["error"], time.time() - began, {}))
            train.unpersist()
    return spark.createDataFrame(rows, M.RESULTS)


def explained(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points of the planted bumps that positive features cover: series_id, points, of bumps of known place."""
    train = S.plant(spark, sf_dir).where("split = 'train'")
    fitted = L.SeriesClassifier(settings=DEFAULT).fit(train)
    model = fitted.model.to_df(spark).where("cls = '1' and beta > 0").select(F.replace("feature", F.lit(L.SEPARATOR), F.lit("")).alias("feature"), "beta")
    from ..functions import fast

    worded = fast.symbols(train.withColumn("n", F.size("values")), "words", FIXED)
    return E.region_overlap(E.locate(worded, model, FIXED), S.plant_truth(spark, sf_dir))


def tune_learner(train: DataFrame, grid: list[Spec], settings: Settings = DEFAULT, folds: int = 2, rep: str = "words", unit: str = "within") -> tuple[Spec, DataFrame]:
    """The best of a grid for a learner by folds of the training series, and all errors."""
    rows = []
    for i, spec in enumerate(grid):
        wrong = n = 0
        for k in range(folds):
            held = F.pmod(F.xxhash64("series_id"), F.lit(folds)) == k
            r = M.error_rate(learner(rep, unit, settings.theta, settings, spec)(train.where(~held), train.where(held))).first()
            wrong, n = wrong + (r["n_wrong"] or 0), n + r["n_test"]
        rows.append((i, wrong / max(n, 1), n))
    best = min(rows, key=lambda r: (r[1], r[0]))
    return grid[best[0]], train.sparkSession.createDataFrame(rows, "param int, error double, n long")


def fixed_or_tuned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors on test series of parameters as given and as folds of the training series choose them, for words, runs in words and prototypes."""
    train, test = (S.cbf(spark, 90).where(F.col("split") == s).persist() for s in ("train", "test"))
    grid, rows = [FIXED, Spec(frac=0.1, w=8, a=4), Spec(frac=0.3, w=8, a=6)], []
    settings = Settings(max_iter=5, max_len=8)
    for unit in ("word", "within"):
        best, _ = tune_learner(train, grid, settings, unit=unit)
        for kind, spec in (("fixed", FIXED), ("tuned", best)):
            rows.append((unit, kind, str(spec), learner("words", unit, 0, settings, spec)))
    best, _ = B.tune_prototypes(train)
    rows += [("prototypes", kind, str(spec), lambda a, b, spec=spec: B.word_prototypes(a, b, spec)) for kind, spec in (("fixed", FIXED), ("tuned", best))]
    out = None
    for method, kind, spec, run in rows:
        row = M.error_rate(run(train, test)).select(F.lit(method).alias("method"), F.lit(kind).alias("kind"), F.lit(spec).alias("spec"), "n_test", "n_wrong", "error")
        out = row if out is None else out.unionByName(row)
    return out


def length_cap(spark: SparkSession, sf_dir: str, caps=(1, 2, 4, 8, 16)) -> DataFrame:
    """Errors as runs may grow longer."""
    return _all(spark, {"plant_XY": S.plant(spark, sf_dir)}, {f"max_len_{k}": learner("words", "within", 0, Settings(max_iter=20, max_len=k)) for k in caps})


def tolerance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tolerance 0, 1, 2 and the three weights."""
    kinds = {f"theta_{t}": Settings(max_iter=20, max_len=16, theta=t) for t in (0, 1, 2)} | {w: Settings(max_iter=20, max_len=16, theta=1, weight=w) for w in ("similarity", "similarity_len")}
    return _all(spark, {"plant_Y": S.plant(spark, sf_dir, "Y")}, {k: learner("words", "within", s.theta, s) for k, s in kinds.items()}, TOGETHER)


def offsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Heights on both sides of a cut, and starts that move."""
    return _all(spark, {f"plant_{m}": S.plant(spark, sf_dir, m) for m in ("A", "X", "Y", "XY")}, {k: learner(*v) for k, v in {"chars": ("chars", "char", 0), **WITH_WINDOW}.items()}, TOGETHER)


def pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Features whose derivative is worked out with and without the bound; the models are the same."""
    train = L.prepare(S.plant(spark, sf_dir).where("split = 'train'"), "words", "within")
    rows = []
    for prune in (True, False):
        model = L.fit(train, Settings(max_iter=3, max_len=8, prune=prune))
        rows.append((prune, sum(t[6] for t in model.trace), sorted(model.betas[0])))
    return spark.createDataFrame(rows, "prune boolean, visited long, features array<string>")


def shared_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of the same words in another order: counts of words cannot tell them apart, runs of words can.

    The words are the kinds of events of two users, sorted one way for the first and the other way for the second."""
    i = F.col("user_id")
    users = S.table(spark, sf_dir, "events").groupBy("user_id").agg(F.collect_set("event_type").alias("kinds"))
    both = F.flatten(F.collect_list("kinds").over(Window.partitionBy(F.floor(i / 2))))
    kinds = users.select("user_id", F.array_sort(F.array_distinct(both)).alias("kinds"))
    turned = F.when(F.pmod(i, F.lit(2)) == 0, F.col("kinds")).otherwise(F.reverse("kinds"))
    lead = F.array_repeat(F.lit("aaaa"), F.pmod(F.floor(i / 2), F.lit(5)).cast("int"))
    base = kinds.select(i.alias("series_id"), F.pmod(i, F.lit(2)).cast("string").alias("cls"), S.split_of(F.floor(i / 2)).alias("split"), F.concat(lead, turned).alias("words"))
    train, test = base.where("split = 'train'"), base.where("split = 'test'")
    bag = lambda df: df.select("series_id", "cls", F.explode("words").alias("word")).groupBy("series_id", "cls", "word").agg(F.count("*").alias("n"))
    segs = lambda df: df.select("series_id", "cls", "split", F.array("words").alias("segs"))
    model = L.fit(segs(train), Settings(max_iter=10, max_len=4))
    out = None
    for name, pred in (("prototypes", B.classify_by_prototypes(B.prototypes(bag(train)), bag(test))), ("words", L.decide(L.score(segs(test), model), model.classes))):
        row = M.error_rate(pred).select(F.lit(name).alias("method"), "n_test", "n_wrong", "error")
        out = row if out is None else out.unionByName(row)
    return out


def scoring_cost(spark: SparkSession, lengths=(128, 256, 512), n: int = 300) -> DataFrame:
    """Seconds of scoring by length, exact and tolerant."""
    rows = []
    for length in lengths:
        train, test = S.cbf(spark, 60, length), S.cbf(spark, n, length, first=10_000).persist()
        test.count()
        for theta in (0, 1):
            fitted = L.SeriesClassifier(settings=Settings(max_iter=10, theta=theta)).fit(train)
            began = time.time()
            fitted.score(test).write.format("noop").mode("overwrite").save()
            rows.append((length, theta, sum(map(len, fitted.model.betas)), time.time() - began))
        test.unpersist()
    return spark.createDataFrame(rows, "length int, theta int, features int, seconds double")


def summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes, classes and lengths of every dataset."""
    out = None
    for name, df in {"emb": S.emb(spark, sf_dir), "user": S.user(spark, sf_dir), "supp": S.supp(spark, sf_dir), "plant": S.plant(spark, sf_dir), "cust": S.cust(spark, sf_dir), "docwl": S.docwl(spark, sf_dir), "cbf": S.cbf(spark, 90)}.items():
        row = M.dataset_summary(df).withColumn("dataset", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out
