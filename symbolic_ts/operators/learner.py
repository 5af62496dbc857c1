"""Linear classifiers over all runs of symbols: preparation, the distributed search, models, scores, decisions.

The input is a DataFrame of series_id, cls and segs (array of arrays of symbols; runs do not cross from one to the next).

Few symbols are fitted in a task per class (local); more by the same rounds, whose searches are jobs over chunks of series (spread).
masses() is a level of the search as a plan of column expressions, for the queries that show one.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.discretize import FIXED, Spec, as_tokens, sax_chars, sax_words, tokens, xslice_tokens, yslice, znorm
from ..functions import fast
from ..functions.distance import neighbours, run_distance
from . import local, spread
from .loss import LOSSES, SCALE, Settings

#: Up to so many symbols of training input are fitted in one task per class; more are fitted by the distributed search.
LOCAL_SYMBOLS = 2_000_000
SEPARATOR = spread.SEPARATOR
#: Series that a task scores at once.
TOGETHER = 128
TRACE = "cls string, iter int, feature string, grad double, step double, objective double, visited long, pruned long"


def prepare(series: DataFrame, representation: str, unit: str = "within", spec: Spec = FIXED, digits: int | None = 3, engine: str = "arrow") -> DataFrame:
    """series_id, cls, split, segs of labelled series. representation: raw, xslice, yslice, chars, words, or seq / tokens as they are.

    engine: sql makes them by column expressions, arrow by numpy on batches; they agree."""
    if engine == "arrow" and representation in ("yslice", "chars", "words"):
        made = fast.symbols(series, representation, spec)
        unit = "char" if representation != "words" else unit
        return made.select("series_id", "cls", "split", as_tokens(F.col("words") if representation == "words" else F.col("seq"), unit).alias("segs"))
    v = F.col("values") if "values" in series.columns else None
    z = lambda: znorm(v)
    segs = {
        "raw": lambda: F.array(tokens(v, digits)),
        "xslice": lambda: F.array(xslice_tokens(v, spec.w, digits)),
        "yslice": lambda: as_tokens(yslice(z(), spec.a), "char"),
        "chars": lambda: as_tokens(sax_chars(v, spec.w, spec.a), "char"),
        "words": lambda: as_tokens(sax_words(v, spec), unit),
        "seq": lambda: F.array(F.split("seq", "")) if unit == "char" else F.array(F.split("seq", r"\s+")),
        "tokens": lambda: F.array(F.col("tokens")),
    }[representation]()
    return series.select("series_id", "cls", "split", segs.alias("segs"))


def one_vs_all(df: DataFrame, classes: list[str]) -> DataFrame:
    """With y, an array of +1 or -1 for each class; rows are not multiplied by classes."""
    return df.withColumn("y", F.array(*[F.when(F.col("cls") == c, 1).otherwise(-1).cast("tinyint") for c in classes]))


def runs_at(segs: Column, k: Column | int) -> Column:
    """Distinct runs of k symbols of all segments, joined by the separator."""
    k = F.lit(k) if isinstance(k, int) else k

    def of(seg: Column) -> Column:
        last = F.size(seg) - k
        return F.when(last >= 0, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(0)) + 1), lambda i: F.array_join(F.slice(seg, i, k), SEPARATOR))).otherwise(F.array().cast("array<string>"))

    return F.array_distinct(F.flatten(F.transform(segs, of)))


def masses(df: DataFrame, k: int, n_classes: int, survivors: DataFrame | None = None, theta: int = 0, letters: int = 4, settings: Settings = Settings(), word: int = 1) -> DataFrame:
    """run, pos_mass, neg_mass, pos_top, neg_top (arrays of long by class) of all runs of k symbols whose prefix survives. df: segs, y, v (scaled weights).

    Masses are weighted by similarity where settings say so; the tops are what the bound takes, without weights for similarity_len."""

    def live(runs: DataFrame) -> DataFrame:
        prefix = F.array_join(F.slice(F.split("run", SEPARATOR), 1, k - 1), SEPARATOR)
        return runs.withColumn("prefix", prefix).join(survivors.withColumnRenamed("run", "prefix"), "prefix", "left_semi") if survivors is not None else runs

    v, top = (lambda c: F.get("v", F.lit(c))), (lambda c: F.get("v", F.lit(c)))
    if theta:
        row = df.select("series_id", "y", "v", F.explode(runs_at(F.col("segs"), k)).alias("own"))
        known = live(row.select(F.col("own").alias("run")).distinct())
        plain = lambda name: F.replace(name, F.lit(SEPARATOR), F.lit(""))
        near = F.transform(neighbours(plain("own"), letters, theta), lambda r: F.array_join(F.split(r, ""), SEPARATOR))
        observed = row.withColumn("run", F.explode(near)).join(known, "run", "left_semi")
        if settings.weight == "indicator":
            observed = observed.select("series_id", "y", "v", "run").distinct()
        else:
            observed = observed.groupBy("series_id", "y", "v", "run").agg(F.min(run_distance(plain("own"), plain("run"))).alias("distance"))
            z = (settings.letters - 1) * (word if settings.weight == "similarity" else k)
            v = lambda c: F.rint(F.get("v", F.lit(c)) * (1.0 - F.col("distance") / float(z))).cast("long")
            top = v if settings.weight == "similarity" else top
    else:
        observed = live(df.select("y", "v", F.explode(runs_at(F.col("segs"), k)).alias("run")))
    side = lambda x, c, s: F.coalesce(F.sum(F.when(F.get("y", F.lit(c)) == s, x(c))), F.lit(0)).cast("long")
    columns = [(name, x, s) for name, x, s in (("pos_mass", v, 1), ("neg_mass", v, -1), ("pos_top", top, 1), ("neg_top", top, -1))]
    out = observed.groupBy("run").agg(*[side(x, c, s).alias(f"{name}{c}") for c in range(n_classes) for name, x, s in columns])
    return out.select("run", *[F.array(*[F.col(f"{name}{c}") for c in range(n_classes)]).alias(name) for name, _, _ in columns])


def weights(loss: str, score: Column, y: Column) -> Column:
    """Scaled slopes of all classes: array of long."""
    f = LOSSES[loss].slope_column
    return F.zip_with(score, y, lambda s, t: F.round(-f(s * t) * SCALE).cast("long"))


class DistributedFit:
    """Greedy coordinate descent whose searches are Spark jobs over chunks of series; a class after the other. df: series_id, cls, segs."""

    def __init__(self, df: DataFrame, classes: list[str], settings: Settings, rows: DataFrame | None = None):
        self.classes, self.s = classes, settings
        made = rows if rows is not None else spread.compact(df).persist(StorageLevel.DISK_ONLY)
        self.find = spread.SpreadSearch(made, settings)
        if rows is None:
            made.unpersist()
        # As in the local mode: runs go to the longest segment, and a tolerance takes in all letters that occur.
        self.word, self.letters = self.find.word, self.find.A if settings.theta else settings.letters
        self.beta: list[dict[str, float]] = [{} for _ in classes]
        self.order: list[dict[str, int]] = [{} for _ in classes]
        self.trace: list[tuple] = []

    def _y(self, c: str) -> np.ndarray:
        return np.where(self.find.cls == c, 1.0, -1.0)

    def search(self) -> list[tuple[float, str, int, int] | None]:
        """The first search of each class: derivative, run, runs worked out, runs not extended."""
        out = []
        for c in self.classes:
            weight = np.rint(-LOSSES[self.s.loss].slope(np.zeros(self.find.n)) * SCALE).astype(np.int64)
            g, node, visited, pruned = self.find.best(weight, self._y(c), {})
            out.append((g, SEPARATOR.join(self.find.names(node.run)), visited, pruned) if node else None)
        return out

    def run(self) -> DistributedFit:
        for k, c in enumerate(self.classes):
            got = local.fit(self.find, self._y(c), self.s, self.find)
            names = {t["feature"]: self.find.names(t["feature"]) for t in got.trace}
            self.beta[k] = {SEPARATOR.join(names[r]): float(b) for r, b in got.beta.items()}
            self.order[k] = {SEPARATOR.join(names[r]): i for r, i in got.order.items()}
            self.trace += [(c, t["iter"], "".join(names[t["feature"]]), float(t["grad"]), float(t["step"]), float(t["objective"]), t["visited"], t["pruned"]) for t in got.trace]
        self.find.close()
        return self


@dataclass
class Model:
    """Weighted runs of each class, with what is needed to make and score input: a row per feature is all of it."""

    classes: list[str]
    betas: list[dict[str, float]]
    settings: Settings
    alphabet: list[str]
    order: list[dict[str, int]]
    trace: list[tuple]

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(c, run, float(b), self.order[k].get(run, 0), "fuzzy" if self.settings.theta else "exact") for k, c in enumerate(self.classes) for run, b in self.betas[k].items()]
        return spark.createDataFrame(rows, "cls string, feature string, beta double, iter int, kind string")

    def trace_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, TRACE)

    def to_json(self) -> str:
        return json.dumps({"classes": self.classes, "betas": self.betas, "settings": asdict(self.settings), "alphabet": self.alphabet, "order": self.order})

    @staticmethod
    def from_json(text: str) -> Model:
        d = json.loads(text)
        return Model(d["classes"], d["betas"], Settings(**d["settings"]), d["alphabet"], d["order"], [])


def _fit_class(segs: list, y: np.ndarray, settings: Settings, alphabet: list[str]):
    corpus = local.Corpus(segs, alphabet)
    return corpus, local.fit(corpus, y, settings)


def fit(df: DataFrame, settings: Settings = Settings(), mode: str = "auto") -> Model:
    """df: series_id, cls, segs. Two classes are one model and its negative; more are one against the rest.

    mode: local (a task per class), distributed, or auto, by the number of symbols."""
    spark = df.sparkSession
    rows = spread.compact(df).persist(StorageLevel.DISK_ONLY)
    classes, symbols = rows.agg(F.sort_array(F.collect_set("cls")), F.sum("n")).first()
    if mode == "auto":
        mode = "local" if (symbols or 0) <= LOCAL_SYMBOLS else "distributed"
    if not classes:
        return Model([], [], settings, [], [], [])
    targets = classes[1:] if len(classes) == 2 else classes
    if mode == "distributed":
        done = DistributedFit(df, targets, settings, rows).run()
        betas, order = done.beta, done.order
        trace, alphabet = done.trace, [chr(97 + i) for i in range(done.letters)] if settings.theta else []
    else:
        # Every class is a task of its own; the symbols of all come with it, at most LOCAL_SYMBOLS.
        symbols = F.flatten(F.transform(F.split("text", spread.BREAK), lambda x: F.split(x, SEPARATOR)))
        alphabet = [r[0] for r in rows.select(F.explode(symbols).alias("s")).where("s <> ''").distinct().orderBy("s").collect()]
        if settings.theta:
            alphabet = [chr(97 + i) for i in range(max([settings.letters, *(ord(s) - 96 for s in alphabet)]))]
        jobs = rows.select("series_id", "cls", "text", F.explode(F.array(*map(F.lit, targets))).alias("target"))

        def one(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("series_id")
            target = pdf["target"].iloc[0]
            segs = [spread.segments(text) for text in pdf["text"]]
            corpus, got = _fit_class(segs, np.where(pdf["cls"] == target, 1.0, -1.0), settings, alphabet)
            name = lambda run: SEPARATOR.join(corpus.names(run))
            steps = [(target, t["iter"], name(t["feature"]), t["grad"], t["step"], t["objective"], t["visited"], t["pruned"], got.beta.get(t["feature"], 0.0), got.order[t["feature"]]) for t in got.trace]
            return pd.DataFrame(steps, columns=["cls", "iter", "feature", "grad", "step", "objective", "visited", "pruned", "beta", "first"])

        found = jobs.groupBy("target").applyInPandas(one, TRACE + ", beta double, first int").collect()
        found = sorted(found, key=lambda r: (r["cls"], r["iter"]))
        betas = [{r["feature"]: r["beta"] for r in found if r["cls"] == t and r["beta"]} for t in targets]
        order = [{r["feature"]: r["first"] for r in found if r["cls"] == t} for t in targets]
        trace = [(r["cls"], r["iter"], r["feature"].replace(SEPARATOR, ""), r["grad"], r["step"], r["objective"], r["visited"], r["pruned"]) for r in found]
    rows.unpersist()
    if len(classes) == 2:
        betas, order = [{r: -b for r, b in betas[0].items()}, betas[0]], [order[0], order[0]]
    return Model(classes, betas, settings, alphabet, order, trace)


def score(df: DataFrame, model: Model) -> DataFrame:
    """With scores, map<class, double>: each series in its own row, model broadcast. Segments travel as text, and a few series are unfolded at once."""
    sent = df.sparkSession.sparkContext.broadcast(model)
    schema = df.select([c for c in df.columns if c != "segs"]).schema.add("scores", T.MapType(T.StringType(), T.DoubleType()))

    def run(batches):
        m: Model = sent.value
        for pdf in (whole.iloc[at : at + TOGETHER] for whole in batches for at in range(0, len(whole), TOGETHER)):
            segs = [spread.segments(text) for text in pdf["segs"]]
            alphabet = m.alphabet or sorted({s for row in segs for x in row for s in x} | {s for b in m.betas for r in b for s in r.split(SEPARATOR)})
            if m.settings.theta and not m.alphabet:
                alphabet = [chr(97 + i) for i in range(26)]
            corpus = local.Corpus(segs, alphabet)
            code = {s: i for i, s in enumerate(alphabet)}
            each = [local.scores(corpus, {tuple(code[s] for s in r.split(SEPARATOR)): b for r, b in beta.items()}, m.settings) for beta in m.betas]
            out = pdf.drop(columns="segs")
            out["scores"] = [{c: float(each[k][i]) for k, c in enumerate(m.classes)} for i in range(len(pdf))]
            yield out

    text = F.array_join(F.transform("segs", lambda x: F.array_join(x, SEPARATOR)), spread.BREAK)
    return df.select([text.alias("segs") if c == "segs" else c for c in df.columns]).mapInPandas(run, schema)


def decide(scored: DataFrame, classes: list[str], tie_last: bool = True) -> DataFrame:
    """With predicted: the class of largest score. Of equals the last class for two (the positive one), else the first."""
    rank = {c: (i if len(classes) == 2 and tie_last else -i) for i, c in enumerate(classes)}
    options = F.array(*[F.struct(F.col("scores")[c].alias("s"), F.lit(rank[c]).alias("r"), F.lit(c).alias("c")) for c in classes])
    return scored.withColumn("predicted", F.array_max(options)["c"])


def score_sql(seqs: Column, model: list[tuple[str, float]]) -> Column:
    """Score of a string of letters, or an array of words, by runs in the plan: exact matching without Python."""
    runs = F.array(*[F.struct(F.lit(r).alias("run"), F.lit(float(b)).alias("beta")) for r, b in model])
    return F.aggregate(runs, F.lit(0.0), lambda a, f: a + F.when(F.exists(seqs, lambda s: F.contains(s, f["run"])), f["beta"]).otherwise(0.0))


class SeriesClassifier:
    """representation and unit as in prepare(); theta 0 is exact. fit(train) gives a FittedClassifier."""

    def __init__(self, representation: str = "words", unit: str = "within", spec: Spec = FIXED, settings: Settings = Settings(), mode: str = "auto"):
        self.representation, self.unit, self.spec, self.settings, self.mode = representation, unit, spec, settings, mode

    def fit(self, train: DataFrame) -> FittedClassifier:
        return FittedClassifier(self, fit(prepare(train, self.representation, self.unit, self.spec), self.settings, self.mode))


class FittedClassifier:
    def __init__(self, how: SeriesClassifier, model: Model):
        self.how, self.model = how, model

    def score(self, df: DataFrame) -> DataFrame:
        return score(prepare(df, self.how.representation, self.how.unit, self.how.spec), self.model)

    def predict(self, df: DataFrame) -> DataFrame:
        """series_id, cls, split, scores, predicted."""
        return decide(self.score(df), self.model.classes)

    def save(self, spark: SparkSession, path: str) -> None:
        how = {"representation": self.how.representation, "unit": self.how.unit, "spec": asdict(self.how.spec)}
        spark.createDataFrame([(json.dumps(how), self.model.to_json())], "how string, model string").write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> FittedClassifier:
        row = spark.read.parquet(path).first()
        how = json.loads(row["how"])
        model = Model.from_json(row["model"])
        return FittedClassifier(SeriesClassifier(how["representation"], how["unit"], Spec(**how["spec"]), model.settings), model)
