"""All queries of the library with their DuckDB twins, for __spark_entry__.py. A query without a twin cannot be said in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import discretize as D
from .functions import distance as X
from .operators import baselines as B
from .operators import explain as E
from .operators import learner as L
from .operators import measures as M
from .operators.loss import Logistic, Settings, SquaredHinge, penalty_column
from .plans import relational
from .plans import surface
from .sources import datasets as S

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def r6(values: Column) -> Column:
    """An array as text, each number rounded to 6 places."""
    return F.transform(values, lambda x: D.rounded(x, 6))


# --- DuckDB macros: the same definitions, written for lists ---------------------------------------------------------

EMB = "s AS (SELECT vec_id AS series_id, CAST(label AS VARCHAR) AS cls, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings)"
USER = "s AS (SELECT user_id AS series_id, list(value ORDER BY ts, event_id) AS v FROM events GROUP BY user_id)"
CUST = "s AS (SELECT o_custkey AS series_id, list(o_totalprice ORDER BY o_orderdate, o_orderkey) AS v FROM orders GROUP BY o_custkey)"
CUTS4 = D.breakpoints(4)


def z_(source: str = "s", ddof: int = 0, flat: str = "list_transform(v, lambda x: x * 0.0::DOUBLE)") -> str:
    """CTE z: series_id, v, z."""
    total = "list_reduce({}, lambda a, b: a + b, 0.0::DOUBLE)"
    return f"""m0 AS (SELECT *, {total.format('v')} / len(v) AS m FROM {source}),
m1 AS (SELECT *, sqrt({total.format('list_transform(v, lambda x: (x - m) * (x - m))')} / nullif(greatest(len(v) - {ddof}, 0), 0)) AS sd FROM m0),
z AS (SELECT * EXCLUDE (m, sd), CASE WHEN coalesce(sd, 0) = 0 THEN {flat} ELSE list_transform(v, lambda x: (x - m) / sd) END AS z FROM m1)"""


def means_(x: str, w: int) -> str:
    """w segment means of the list expression x."""
    n = f"len({x})"
    share = f"(least((j + 1) * {w}, (i + 1) * {n}) - greatest(j * {w}, i * {n}))::DOUBLE"
    return f"list_transform(range(0, {w}), lambda i: list_reduce(list_transform(range(i * {n} // {w}, ((i + 1) * {n} + {w} - 1) // {w}), lambda j: {share} * {x}[j + 1]), lambda a, b: a + b, 0.0::DOUBLE) / {n})"


def letters_(x: str, cuts: list[float] = CUTS4) -> str:
    """The letters of the list expression x as text."""
    case = "CASE " + " ".join(f"WHEN round(q, 9) < {c!r}::DOUBLE THEN '{D.LETTERS[k]}'" for k, c in enumerate(cuts)) + f" ELSE '{D.LETTERS[len(cuts)]}' END"
    return f"array_to_string(list_transform({x}, lambda q: {case}), '')"


def words_(l: str, w: int, z: str = "z", cuts: list[float] = CUTS4) -> str:
    """CTE o: series_id, p, word of all windows of l points."""
    return f"""l AS (SELECT *, greatest(least({l}, len(v)), 1) AS l FROM z WHERE len(v) > 0),
o0 AS (SELECT series_id, p, {z}[p + 1:p + l] AS win FROM (SELECT *, unnest(range(0, len(v) - l + 1)) AS p FROM l)),
o1 AS (SELECT series_id, p, {means_('win', w)} AS paa FROM o0),
o AS (SELECT series_id, p, {letters_('paa', cuts)} AS word FROM o1)"""


WORDS = f"WITH {EMB}, {z_()}, {words_('CAST(floor(len(v) * 0.2) AS INTEGER)', 16)}"
KEPT = "k AS (SELECT *, word IS DISTINCT FROM lag(word) OVER (PARTITION BY series_id ORDER BY p) AS new FROM o)"


# --- R: discretisation ----------------------------------------------------------------------------------------------


def _z(name: str, source: Callable, cte: str, ddof: int = 0):
    @query(name, f"WITH {cte}, {z_(ddof=ddof)} SELECT series_id, list_transform(z, lambda x: round(x, 6)) AS z FROM z")
    def run(spark, d):
        return source(spark, d).select("series_id", r6(D.znorm(F.col("values"), ddof)).alias("z"))


_z("q_znorm_emb", S.emb, EMB)
_z("q_znorm_user", S.user, USER)
_z("q_znorm_sample", S.user, USER, 1)


@query("q_znorm_constant", f"WITH s AS (SELECT o_custkey AS series_id, list(1.5::DOUBLE) AS v FROM orders GROUP BY o_custkey), {z_()} SELECT series_id, z FROM z")
def _(spark, d):
    flat = S.cust(spark, d).select("series_id", F.transform("values", lambda x: F.lit(1.5)).alias("values"))
    return flat.select("series_id", D.znorm(F.col("values")).alias("z"))


@query("q_raw_tokens", f"WITH {EMB} SELECT series_id, list_transform(v, lambda x: CAST(round(x * 1000) AS BIGINT)) AS tokens FROM s")
def _(spark, d):
    return S.emb(spark, d).select("series_id", F.transform("values", lambda x: F.round(x * 1000).cast("long")).alias("tokens"))


def _slices(name: str, source: Callable, cte: str, w: int):
    @query(name, f"WITH {cte}, {z_()} SELECT series_id, list_transform({means_('z', w)}, lambda x: round(x, 6)) AS paa FROM z")
    def run(spark, d):
        return source(spark, d).select("series_id", r6(D.let(D.znorm(F.col("values")), lambda z: D.segment_means(z, w))).alias("paa"))


_slices("q_xslice_div", S.emb, EMB, 16)
_slices("q_xslice_indiv", S.emb, EMB, 12)
_slices("q_xslice_upsample", S.cust, CUST, 40)
_slices("q_xslice_user", S.user, USER, 16)


@query("q_repeat_points", f"WITH {CUST}, {z_()} SELECT series_id, flatten(list_transform(v, lambda x: [x, x, x])) AS points FROM z")
def _(spark, d):
    return S.cust(spark, d).select("series_id", D.repeat_points(F.col("values"), 3).alias("points"))


@query("q_discx_tokens", f"WITH {EMB}, {z_()} SELECT series_id, list_transform({means_('z', 8)}, lambda x: CAST(floor(round(x, 6) * 1000 + 0.2500001::DOUBLE) AS BIGINT)) AS tokens FROM z")
def _(spark, d):
    means = D.let(D.znorm(F.col("values")), lambda z: D.segment_means(z, 8))
    return S.emb(spark, d).select("series_id", F.transform(means, lambda x: F.floor(F.round(x, 6) * 1000 + 0.2500001)).alias("tokens"))


def _letters(name: str, source: Callable, cte: str, spark_expr: Callable[[], Column], sql: str, out: str = "seq"):
    @query(name, f"WITH {cte}, {z_()} SELECT series_id, {sql} AS {out} FROM z")
    def run(spark, d):
        return source(spark, d).select("series_id", spark_expr().alias(out))


V = lambda: F.col("values")
_letters("q_discy_seq", S.emb, EMB, lambda: D.yslice(D.znorm(V()), 4), letters_("z"))
_letters("q_discy_user", S.user, USER, lambda: D.yslice(D.znorm(V()), 6), letters_("z", D.breakpoints(6)))
_letters("q_discy_width", S.emb, EMB, lambda: D.yslice(D.znorm(V()), 5, "width"), letters_("z", D.width_cuts(5, -3.0, 3.0)))
_letters("q_sax_chars", S.emb, EMB, lambda: D.sax_chars(V(), 16, 4), letters_(means_("z", 16)))
_letters("q_sax_chars_user", S.user, USER, lambda: D.sax_chars(V(), 10, 6), letters_(means_("z", 10), D.breakpoints(6)))


@query("q_discy_quantile", f"WITH {EMB}, {z_()}, p AS (SELECT unnest(z) AS x FROM z), c AS (SELECT quantile_cont(x, [0.25, 0.5, 0.75]) AS c FROM p) SELECT series_id, array_to_string(list_transform(z, lambda q: 'abcd'[1 + len(list_filter(c.c, lambda k: k <= round(q, 9)))]), '') AS seq FROM z, c")
def _(spark, d):
    z = S.emb(spark, d).select("series_id", D.znorm(V()).alias("z"))
    cuts = z.select(F.explode("z").alias("x")).agg(F.percentile("x", [0.25, 0.5, 0.75]).alias("cuts"))
    return z.join(F.broadcast(cuts)).select("series_id", D.encode(F.col("z"), F.col("cuts")).alias("seq"))


def _words(name: str, spec: D.Spec, sql: str, source: Callable = S.emb):
    @query(name, sql)
    def run(spark, d):
        w = source(spark, d).select("series_id", F.explode(D.sax_words(V(), spec)).alias("x"))
        return w.select("series_id", F.col("x.pos_first").alias("p"), F.col("x.word").alias("word"))


FIXED_L = "CAST(floor(len(v) * 0.2) AS INTEGER)"
_words("q_sax_words", D.Spec(length=16, w=8, a=4, numerosity=False), f"WITH {EMB}, {z_()}, {words_('16', 8)} SELECT series_id, p, word FROM o")
_words("q_sax_words_fixed", D.FIXED, f"{WORDS}, {KEPT} SELECT series_id, p, word FROM k WHERE new")
_words("q_sax_words_short", D.Spec(length=1000, w=4, a=4), f"WITH {EMB}, {z_()}, {words_('1000', 4)} SELECT series_id, p, word FROM o")
_words("q_chars_as_words", D.Spec(length=4, w=1, a=4, numerosity=False), f"WITH {EMB}, {z_()}, {words_('4', 1)} SELECT series_id, p, word FROM o")
_words("q_sax_words_user", D.Spec(frac=0.3, w=5, a=3), f"WITH {USER}, {z_()}, {words_('CAST(floor(len(v) * 0.3) AS INTEGER)', 5, cuts=D.breakpoints(3))}, {KEPT} SELECT series_id, p, word FROM k WHERE new", S.user)
_words(
    "q_sax_words_window_norm", D.Spec(length=16, w=4, a=4, normalize="window", numerosity=False),
    f"WITH s0 AS (SELECT vec_id AS sid, list_transform(embedding, lambda x: x::DOUBLE) AS v0 FROM embeddings), s AS (SELECT sid, p, v0[p + 1:p + 16] AS v FROM (SELECT *, unnest(range(0, len(v0) - 15)) AS p FROM s0)), {z_()} SELECT sid AS series_id, p, {letters_(means_('z', 4))} AS word FROM z",
)


@query("q_numerosity_array", f"{WORDS}, {KEPT} SELECT series_id, count(*) FILTER (new) AS n_words, count(*) AS n_windows FROM k GROUP BY series_id")
def _(spark, d):
    w = S.emb(spark, d).select("series_id", D.sax_words(V(), D.Spec(numerosity=False)).alias("w"))
    return w.select("series_id", F.size(D.drop_repeats(F.col("w"))).cast("long").alias("n_words"), F.size("w").cast("long").alias("n_windows"))


@query("q_numerosity_lag", f"{WORDS}, {KEPT}, g AS (SELECT *, sum(new::INT) OVER (PARTITION BY series_id ORDER BY p) AS g FROM k) SELECT series_id, min(p) AS pos_first, max(p) AS pos_last, any_value(word) AS word FROM g GROUP BY series_id, g")
def _(spark, d):
    w = S.emb(spark, d).select("series_id", F.explode(D.sax_words(V(), D.Spec(numerosity=False))).alias("x")).select("series_id", F.col("x.pos_first").alias("p"), F.col("x.word").alias("word"))
    order = Window.partitionBy("series_id").orderBy("p")
    new = (~F.col("word").eqNullSafe(F.lag("word").over(order))).cast("int")
    runs = w.withColumn("new", new).withColumn("g", F.sum("new").over(order))
    return runs.groupBy("series_id", "g").agg(F.min("p").alias("pos_first"), F.max("p").alias("pos_last"), F.first("word").alias("word")).drop("g")


for unit, expr in (("char", "string_split(seq, '')"), ("within", None), ("word", None)):
    sql = {
        "char": f"WITH {EMB}, {z_()} SELECT series_id, 1 AS segments, 16 AS symbols FROM z",
        "word": f"{WORDS}, {KEPT} SELECT series_id, 1 AS segments, count(*) FILTER (new) AS symbols FROM k GROUP BY series_id",
        "within": f"{WORDS}, {KEPT} SELECT series_id, count(*) FILTER (new) AS segments, 16 * count(*) FILTER (new) AS symbols FROM k GROUP BY series_id",
    }[unit]

    def _units(spark, d, unit=unit):
        segs = L.prepare(S.emb(spark, d), "chars" if unit == "char" else "words", unit, engine="sql")
        return segs.select("series_id", F.size("segs").cast("long").alias("segments"), F.aggregate("segs", F.lit(0), lambda a, x: a + F.size(x)).cast("long").alias("symbols"))

    query(f"q_units_{unit}", sql)(_units)


@query("q_fourier_bins")
def _(spark, d):
    return B.fourier_bins(S.emb(spark, d))


# --- F: distances ---------------------------------------------------------------------------------------------------

CHARS = f"WITH {EMB}, {z_()}, q AS (SELECT series_id, {letters_(means_('z', 8))} AS seq FROM z)"
DIST = "list_sum(list_transform(range(1, len({0}) + 1), lambda i: abs(ascii({0}[i]) - ascii({1}[i]))))"


def _chars8(spark, d):
    return S.emb(spark, d).select("series_id", D.sax_chars(V(), 8, 4).alias("seq"))


@query("q_symbol_distance", f"{CHARS} SELECT seq[1] AS a, seq[8] AS b, CAST(abs(ascii(seq[1]) - ascii(seq[8])) AS INTEGER) AS d, count(*) AS n FROM q GROUP BY ALL")
def _(spark, d):
    ends = _chars8(spark, d).select(F.substring("seq", 1, 1).alias("a"), F.substring("seq", 8, 1).alias("b")).groupBy("a", "b").agg(F.count("*").alias("n"))
    return ends.select("a", "b", X.symbol_distance(F.col("a"), F.col("b")).alias("d"), "n")


@query("q_run_distance", f"{CHARS} SELECT a.series_id AS a, b.series_id AS b, CAST({DIST.format('a.seq', 'b.seq')} AS INTEGER) AS d FROM q a JOIN q b ON b.series_id = a.series_id + 1")
def _(spark, d):
    q = _chars8(spark, d)
    p = q.select(F.col("series_id").alias("b"), F.col("seq").alias("other"))
    return q.join(p, F.col("b") == F.col("series_id") + 1).select(F.col("series_id").alias("a"), "b", X.run_distance(F.col("seq"), F.col("other")).alias("d"))


MIND = CHARS + ", m AS (SELECT series_id, list_min(list_transform(range(0, 7), lambda o: abs(ascii(seq[o + 1]) - ascii('b')) + abs(ascii(seq[o + 2]) - ascii('c')))) AS d FROM q)"


@query("q_min_distance", MIND + " SELECT series_id, CAST(d AS INTEGER) AS d FROM m")
def _(spark, d):
    return _chars8(spark, d).select("series_id", X.min_distance(F.col("seq"), F.lit("bc")).alias("d"))


@query("q_fuzzy_match_theta", MIND + " SELECT series_id, d <= 1 AS within, d < 1 AS strict, d <= 0 AS exact FROM m")
def _(spark, d):
    m = _chars8(spark, d).select("series_id", X.min_distance(F.col("seq"), F.lit("bc")).alias("d"))
    return m.select("series_id", X.matches(F.col("d")).alias("within"), X.matches(F.col("d"), 1, True).alias("strict"), X.matches(F.col("d"), 0).alias("exact"))


@query("q_similarity_const", MIND + " SELECT series_id, CASE WHEN d <= 2 THEN round(1 - d / 48.0::DOUBLE, 6) ELSE 0 END AS x FROM m")
def _(spark, d):
    return _chars8(spark, d).select("series_id", F.round(X.similarity(X.min_distance(F.col("seq"), F.lit("bc")), 2, 4, 16), 6).alias("x"))


@query("q_similarity_len", MIND + " SELECT series_id, CASE WHEN d <= 2 THEN round(1 - d / 6.0::DOUBLE, 6) ELSE 0 END AS x FROM m")
def _(spark, d):
    return _chars8(spark, d).select("series_id", F.round(X.similarity(X.min_distance(F.col("seq"), F.lit("bc")), 2, 4, 2), 6).alias("x"))


@query("q_neighbours", f"{CHARS}, r AS (SELECT DISTINCT seq[1:3] AS run FROM q), e AS (SELECT run, run AS near FROM r UNION SELECT run, run[1:i - 1] || chr(ascii(run[i]) + dd) || run[i + 1:] FROM r, range(1, 4) t(i), (VALUES (-1), (1)) u(dd) WHERE ascii(run[i]) + dd BETWEEN 97 AND 100) SELECT * FROM e")
def _(spark, d):
    r = _chars8(spark, d).select(F.substring("seq", 1, 3).alias("run")).distinct()
    return r.select("run", F.explode(X.neighbours(F.col("run"), 4)).alias("near"))


@query("q_fuzzy_pairs", f"{CHARS}, r AS (SELECT DISTINCT seq[1:4] AS run FROM q) SELECT a.run AS a, b.run AS b FROM r a, r b WHERE a.run < b.run AND {DIST.format('a.run', 'b.run')} <= 1")
def _(spark, d):
    r = _chars8(spark, d).select(F.substring("seq", 1, 4).alias("a")).distinct()
    near = r.select("a", F.explode(X.neighbours(F.col("a"), 4)).alias("b")).where("a < b")
    return near.join(r.select(F.col("a").alias("b")), "b", "left_semi")


# --- L: learner, iteration 0 ----------------------------------------------------------------------------------------

RUNS = f"""{WORDS}, {KEPT}, t AS (SELECT series_id, word FROM k WHERE new),
y AS (SELECT vec_id AS series_id, CASE WHEN label = 1 THEN 1 ELSE -1 END AS y FROM embeddings WHERE label IN (0, 1)),
f AS (SELECT DISTINCT t.series_id, y.y, word[i:i + n - 1] AS run FROM t JOIN y USING (series_id), range(1, 17) a(i), range(1, 5) b(n) WHERE i + n - 1 <= 16),
g AS (SELECT run, 2 * count(*) FILTER (y = 1) AS p, 2 * count(*) FILTER (y = -1) AS q FROM f GROUP BY run)"""


def _binary(spark, d):
    return L.prepare(S.emb(spark, d, binary=True), "words", "within", engine="sql")


def _mass(spark, d, top: int = 4, theta: int = 0):
    rows = L.one_vs_all(_binary(spark, d), ["1"]).withColumn("score", F.array(F.lit(0.0)))
    rows = rows.withColumn("v", L.weights("squared_hinge", F.col("score"), F.col("y"))).persist()
    out = None
    for k in range(1, top + 1):
        m = L.masses(rows, k, 1, None, theta)
        out = m if out is None else out.unionByName(m)
    scale = float(L.SCALE)
    return out.select(F.replace("run", F.lit(L.SEPARATOR), F.lit("")).alias("run"), (F.get("pos_mass", F.lit(0)) / scale).alias("p"), (F.get("neg_mass", F.lit(0)) / scale).alias("q"))


@query("q_one_vs_all", "SELECT vec_id AS series_id, list_transform(range(0, 10), lambda c: CASE WHEN c = label THEN 1 ELSE -1 END) AS y FROM embeddings")
def _(spark, d):
    y = L.one_vs_all(S.emb(spark, d), [str(i) for i in range(10)])
    return y.select("series_id", F.transform("y", lambda x: x.cast("int")).alias("y"))


for k in (1, 2, 3):

    def _runs(spark, d, k=k):
        return _binary(spark, d).select("series_id", F.explode(L.runs_at(F.col("segs"), k)).alias("run")).select("series_id", F.replace("run", F.lit(L.SEPARATOR), F.lit("")).alias("run"))

    query(f"q_runs_len{k}", f"{RUNS} SELECT series_id, run FROM f WHERE len(run) = {k}")(_runs)


@query("q_gradient_iter0", f"{RUNS} SELECT run, (q - p)::DOUBLE AS g FROM g")
def _(spark, d):
    return _mass(spark, d).select("run", (F.col("q") - F.col("p")).alias("g"))


@query("q_bound_iter0", f"{RUNS} SELECT run, round(greatest(greatest(p, q) - 0.2::DOUBLE, 0), 6) AS mu FROM g")
def _(spark, d):
    return _mass(spark, d).select("run", F.round(F.greatest(F.greatest("p", "q") - 0.2, F.lit(0.0)), 6).alias("mu"))


@query("q_search_iter0", f"{RUNS} SELECT run, round(abs(q - p) - 0.2::DOUBLE, 6) AS g FROM g WHERE abs(q - p) > 0.2 ORDER BY abs(q - p) DESC, len(run), run LIMIT 1")
def _(spark, d):
    fit = L.DistributedFit(_binary(spark, d), ["1"], Settings(max_len=4))
    g, run, _, _ = fit.search()[0]
    return spark.createDataFrame([(run.replace(L.SEPARATOR, ""), round(abs(g), 6))], "run string, g double")


@query("q_search_unigram", f"{RUNS} SELECT run, round(abs(q - p) - 0.2::DOUBLE, 6) AS g FROM g WHERE len(run) = 1 AND abs(q - p) > 0.2 ORDER BY abs(q - p) DESC, run LIMIT 1")
def _(spark, d):
    got = L.DistributedFit(_binary(spark, d), ["1"], Settings(max_len=1)).search()[0]
    return spark.createDataFrame([(got[1], round(abs(got[0]), 6))] if got else [], "run string, g double")


@query("q_search_counters", f"{RUNS} SELECT count(*) AS features FROM g")
def _(spark, d):
    got = L.DistributedFit(_binary(spark, d), ["1"], Settings(max_len=4, prune=False)).search()[0]
    return spark.createDataFrame([(got[2],)], "features long")


FUZZY = RUNS.replace("g AS (SELECT", "r AS (SELECT DISTINCT run FROM f), e AS (SELECT DISTINCT f.series_id, f.y, r.run FROM f JOIN r ON len(f.run) = len(r.run) AND " + DIST.format("f.run", "r.run") + " <= 1 WHERE len(f.run) <= 3),\ng AS (SELECT").replace("FROM f GROUP BY run)", "FROM e GROUP BY run)")


@query("q_fuzzy_bound_iter0", f"{FUZZY} SELECT run, p::DOUBLE AS p, q::DOUBLE AS q FROM g")
def _(spark, d):
    return _mass(spark, d, 3, 1)


MARGINS = "SELECT event_id, round({}, 6) AS x FROM (SELECT event_id, value / 50.0::DOUBLE - 1 AS m FROM events)"


def _margins(name: str, sql: str, f: Callable[[Column], Column]):
    @query(name, MARGINS.format(sql))
    def run(spark, d):
        return S.table(spark, d, "events").select("event_id", F.round(f(F.col("value") / 50.0 - 1), 6).alias("x"))


_margins("q_loss_logistic", "ln(1 + exp(-m))", Logistic.value_column)
_margins("q_loss_hinge2", "greatest(1 - m, 0) ** 2", SquaredHinge.value_column)
_margins("q_slope_logistic", "-1 / (1 + exp(m))", Logistic.slope_column)
_margins("q_slope_hinge2", "-2 * greatest(1 - m, 0)", SquaredHinge.slope_column)
MODEL = [("aab", 0.5), ("dc", -0.75), ("bcb", 0.25), ("a", -0.125)]
VALUES = ", ".join(f"('{r}', {b}::DOUBLE)" for r, b in MODEL)


@query("q_penalty", "SELECT count(*) AS n, round(sum(0.2::DOUBLE * abs(b) + 0.4::DOUBLE * b * b), 3) AS penalty FROM (SELECT value / 50.0::DOUBLE - 1 AS b FROM events)")
def _(spark, d):
    b = S.table(spark, d, "events").select((F.col("value") / 50.0 - 1).alias("b"))
    return b.agg(F.count("*").alias("n"), F.round(F.sum(penalty_column(F.col("b"), 1.0, 0.2)), 3).alias("penalty"))


SCORED = f"{WORDS}, {KEPT}, t AS (SELECT series_id, word FROM k WHERE new), f(run, beta) AS (VALUES {VALUES}), h AS (SELECT DISTINCT t.series_id, f.run, f.beta FROM t JOIN f ON contains(t.word, f.run)), c AS (SELECT s.series_id, coalesce(sum(beta), 0) AS score FROM s LEFT JOIN h USING (series_id) GROUP BY s.series_id)"


def _scored(spark, d):
    w = S.emb(spark, d).select("series_id", "cls", D.texts(D.sax_words(V())).alias("words"))
    return w.select("series_id", "cls", L.score_sql(F.col("words"), MODEL).alias("score"))


@query("q_score_fixed_model", f"{SCORED} SELECT series_id, score FROM c")
def _(spark, d):
    return _scored(spark, d).select("series_id", "score")


@query("q_objective", f"{SCORED} SELECT round(sum(greatest(1 - (CASE WHEN cls = '1' THEN 1 ELSE -1 END) * score, 0) ** 2), 6) AS loss FROM c JOIN s USING (series_id)")
def _(spark, d):
    y = F.when(F.col("cls") == "1", 1).otherwise(-1)
    return _scored(spark, d).agg(F.round(F.sum(SquaredHinge.value_column(y * F.col("score"))), 6).alias("loss"))


@query("q_margins_iter1", f"{SCORED} SELECT series_id, (CASE WHEN cls = '1' THEN 1 ELSE -1 END) * score AS margin FROM c JOIN s USING (series_id)")
def _(spark, d):
    return _scored(spark, d).select("series_id", (F.when(F.col("cls") == "1", 1).otherwise(-1) * F.col("score")).alias("margin"))


@query("q_line_search_grid", f"{SCORED} SELECT k AS step, round(sum(greatest(1 - (CASE WHEN cls = '1' THEN 1 ELSE -1 END) * score * k / 8.0::DOUBLE, 0) ** 2), 6) AS loss FROM c JOIN s USING (series_id), range(0, 17) g(k) GROUP BY k")
def _(spark, d):
    y = F.when(F.col("cls") == "1", 1).otherwise(-1)
    sums = _scored(spark, d).agg(*[F.round(F.sum(SquaredHinge.value_column(y * F.col("score") * k / 8.0)), 6).alias(f"s{k}") for k in range(17)])
    return sums.select(F.posexplode(F.array(*[f"s{k}" for k in range(17)])).alias("step", "loss")).select(F.col("step").cast("long").alias("step"), "loss")


@query("q_decide_ties", f"{SCORED} SELECT series_id, CASE WHEN score >= 0 THEN '1' ELSE '0' END AS predicted FROM c")
def _(spark, d):
    scored = _scored(spark, d).select("series_id", F.create_map(F.lit("0"), -F.col("score"), F.lit("1"), F.col("score")).alias("scores"))
    return L.decide(scored, ["0", "1"]).select("series_id", "predicted")


# --- V: variants ----------------------------------------------------------------------------------------------------

VARIANTS = {
    "raw": ("raw", "char", 0), "discx": ("xslice", "char", 0), "discy": ("yslice", "char", 0), "chars": ("chars", "char", 0),
    "words": ("words", "word", 0), "within": ("words", "within", 0), "fuzzy": ("words", "within", 1), "fuzzy_chars": ("chars", "char", 1),
}


def split(series: DataFrame) -> tuple[DataFrame, DataFrame]:
    return series.where("split = 'train'"), series.where("split = 'test'")


for name, (rep, unit, theta) in VARIANTS.items():

    def _fit(spark, d, rep=rep, unit=unit, theta=theta):
        """The model on planted series and its errors: one row per feature."""
        train, test = split(S.plant(spark, d))
        fitted = L.SeriesClassifier(rep, unit, settings=Settings(theta=theta, max_iter=10, max_len=16)).fit(train)
        return fitted.model.to_df(spark)

    query(f"q_fit_{name}")(_fit)


@query("q_predict_fuzzy")
def _(spark, d):
    train, test = split(S.plant(spark, d))
    return L.SeriesClassifier(settings=Settings(theta=1, max_iter=10)).fit(train).predict(test).select("series_id", "cls", "predicted")


@query("q_fit_distributed")
def _(spark, d):
    train, _ = split(S.plant(spark, d))
    return L.fit(L.prepare(train, "words", "within"), Settings(max_iter=2, max_len=3), "distributed").to_df(spark)


@query("q_trace")
def _(spark, d):
    train, _ = split(S.plant(spark, d))
    return L.SeriesClassifier(settings=Settings(max_iter=10)).fit(train).model.trace_df(spark)


@query("q_tune_grid")
def _(spark, d):
    from .plans.experiments import tune_learner

    train, _ = split(S.plant(spark, d))
    return tune_learner(train, [D.Spec(frac=0.2, w=8, a=4), D.Spec(frac=0.1, w=8, a=4)], Settings(max_iter=5))[1]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = split(S.plant(spark, sf_dir))
    return L.SeriesClassifier(settings=Settings(max_iter=3)).fit(train).predict(test).select("series_id", "cls", "predicted")


# --- B: baselines ---------------------------------------------------------------------------------------------------

SPLIT = "CASE WHEN series_id % 10 < 7 THEN 'train' ELSE 'test' END"


@query("q_majority", f"WITH {EMB}, t AS (SELECT cls FROM s WHERE {SPLIT} = 'train' GROUP BY cls ORDER BY count(*) DESC, cls LIMIT 1) SELECT series_id, s.cls, t.cls AS predicted FROM s, t WHERE {SPLIT} = 'test'")
def _(spark, d):
    return B.majority(*split(S.emb(spark, d)))


NN = f"WITH {EMB}, {z_()}, a AS (SELECT * FROM z WHERE {SPLIT} = 'test'), b AS (SELECT series_id AS near, cls AS c, z AS y FROM z WHERE {SPLIT} = 'train'), p AS (SELECT series_id, cls, near, c, round(list_reduce(list_transform(range(1, 65), lambda i: (z[i] - y[i]) * (z[i] - y[i])), lambda a, b: a + b, 0.0::DOUBLE), 6) AS d FROM a, b)"


@query("q_1nn_euclid", f"{NN} SELECT series_id, any_value(cls) AS cls, arg_min(c, struct_pack(d := d, near := near)) AS predicted, min(d) AS distance FROM p GROUP BY series_id")
def _(spark, d):
    return B.nn_euclidean(*split(S.emb(spark, d)))


@query("q_1nn_euclid_tiles", f"{NN} SELECT series_id, any_value(cls) AS cls, arg_min(c, struct_pack(d := d, near := near)) AS predicted FROM p GROUP BY series_id")
def _(spark, d):
    return B.nn_euclidean(*split(S.emb(spark, d))).select("series_id", "cls", "predicted")


@query("q_1nn_dtw")
def _(spark, d):
    return B.nn_dtw(*split(S.emb(spark, d)))


@query("q_1nn_dtw_band")
def _(spark, d):
    return B.nn_dtw(*split(S.emb(spark, d, binary=True)), band=4)


@query("q_dtw_lower_bound", f"WITH {EMB}, {z_()}, e AS (SELECT series_id, z, list_transform(range(1, 65), lambda i: list_max(z[greatest(i - 3, 1):least(i + 3, 64)])) AS hi, list_transform(range(1, 65), lambda i: list_min(z[greatest(i - 3, 1):least(i + 3, 64)])) AS lo FROM z) SELECT a.series_id AS a, b.series_id AS b, round(list_sum(list_transform(range(1, 65), lambda i: CASE WHEN a.z[i] > b.hi[i] THEN (a.z[i] - b.hi[i]) ** 2 WHEN a.z[i] < b.lo[i] THEN (a.z[i] - b.lo[i]) ** 2 ELSE 0 END)), 4) AS bound FROM e a JOIN e b ON b.series_id = a.series_id + 1")
def _(spark, d):
    z = S.emb(spark, d).select("series_id", D.znorm(V()).alias("z"))
    low, high = B.envelope(F.col("z"), 3)
    e = z.select(F.col("series_id").alias("b"), low.alias("low"), high.alias("high"))
    return z.join(e, F.col("b") == F.col("series_id") + 1).select(F.col("series_id").alias("a"), "b", F.round(B.lower_bound(F.col("z"), F.col("low"), F.col("high")), 4).alias("bound"))


@query("q_mean_centroid", f"WITH {EMB}, {z_()}, t AS (SELECT cls, unnest(range(1, 65)) AS i, unnest(z) AS x FROM z WHERE {SPLIT} = 'train') SELECT cls, i - 1 AS t, round(avg(round(x, 9)), 6) AS m FROM t GROUP BY cls, i")
def _(spark, d):
    c = B.mean_centroids(split(S.emb(spark, d))[0])
    return c.select("cls", F.posexplode(r6(F.col("center"))).alias("t", "m")).select("cls", F.col("t").cast("long").alias("t"), "m")


@query("q_barycenter")
def _(spark, d):
    return B.dtw_barycenters(S.emb(spark, d, binary=True), 1)


BAG = f"{WORDS}, {KEPT}, bag AS (SELECT k.series_id, s.cls, word, count(*) AS n FROM k JOIN s USING (series_id) WHERE new GROUP BY ALL), pn AS (SELECT cls, word, sum(n) AS n FROM bag WHERE {SPLIT} = 'train' GROUP BY ALL), kk AS (SELECT count(DISTINCT cls) AS k FROM pn), df AS (SELECT word, count(*) AS df FROM pn GROUP BY word), proto AS (SELECT cls, word, (1 + ln(n)) * ln(kk.k / df.df) AS weight FROM pn JOIN df USING (word), kk)"


@query("q_proto_weights", f"{BAG} SELECT cls, word, round(weight, 6) AS weight FROM proto")
def _(spark, d):
    return B.prototypes(B.bags(split(S.emb(spark, d))[0], engine="sql")).select("cls", "word", F.round("weight", 6).alias("weight"))


@query("q_proto_predict", f"{BAG}, nm AS (SELECT cls, sqrt(sum(weight * weight)) AS norm FROM proto GROUP BY cls), q AS (SELECT series_id, cls AS truth, word, 1 + ln(n) AS tf FROM bag WHERE {SPLIT} = 'test'), dt AS (SELECT series_id, proto.cls, sum(tf * weight) AS dot FROM q JOIN proto USING (word) GROUP BY ALL), e AS (SELECT DISTINCT series_id, truth, nm.cls, norm FROM q, nm), c AS (SELECT e.*, round(coalesce(dot / nullif(norm, 0), 0), 6) AS s FROM e LEFT JOIN dt USING (series_id, cls)) SELECT series_id, any_value(truth) AS cls, arg_min(cls, struct_pack(s := -s, cls := cls)) AS predicted FROM c GROUP BY series_id")
def _(spark, d):
    train, test = split(S.emb(spark, d))
    return B.classify_by_prototypes(B.prototypes(B.bags(train, engine="sql")), B.bags(test, engine="sql"))


@query("q_proto_tune")
def _(spark, d):
    return B.tune_prototypes(split(S.plant(spark, d))[0], [(0.1, 8, 4), (0.2, 8, 4)], 2)[1]


@query("q_fourier_predict")
def _(spark, d):
    return B.fourier_prototypes(*split(S.plant(spark, d)))


@query("q_fourier_histogram")
def _(spark, d):
    return B.nn_fourier_histogram(*split(S.plant(spark, d)))


MASKS = [(0, 5, 9, 14), (2, 3, 7, 11)]


@query("q_mask_buckets", f"{WORDS}, {KEPT}, t AS (SELECT DISTINCT k.series_id, s.cls, word FROM k JOIN s USING (series_id) WHERE new), e AS (" + " UNION ALL ".join(f"SELECT series_id, cls, {i} AS mask, " + " || ".join(f"'_'" if p in m else f"word[{p + 1}]" for p in range(16)) + " AS key FROM t" for i, m in enumerate(MASKS)) + ") SELECT mask, key, cls, count(DISTINCT series_id) AS n FROM e GROUP BY ALL")
def _(spark, d):
    return B.mask_buckets(S.emb(spark, d).select("series_id", "cls", F.explode(D.texts(D.sax_words(V()))).alias("word")), MASKS)


@query("q_shapelet_tree")
def _(spark, d):
    return B.shapelet_tree(*split(S.plant(spark, d)), top=8)


@query("q_learned_shapelets")
def _(spark, d):
    return B.learned_shapelets(*split(S.emb(spark, d, binary=True)), rounds=30)


# --- A: measures ----------------------------------------------------------------------------------------------------

PRED = "p AS (SELECT c_custkey AS series_id, c_mktsegment AS cls, CASE WHEN c_custkey % 3 = 0 THEN 'BUILDING' ELSE c_mktsegment END AS predicted, c_nationkey % 4 AS ds FROM customer)"


def _pred(spark, d):
    p = F.when(F.pmod("c_custkey", F.lit(3)) == 0, "BUILDING").otherwise(F.col("c_mktsegment"))
    return S.table(spark, d, "customer").select(F.col("c_custkey").alias("series_id"), F.col("c_mktsegment").alias("cls"), p.alias("predicted"), F.pmod("c_nationkey", F.lit(4)).alias("ds"))


RES = f"{PRED}, m AS (SELECT 'm' || k AS method, ds, cls, predicted, series_id % (k + 2) = 0 AS bad FROM p, range(3) r(k)), results AS (SELECT 'd' || ds AS dataset, method, avg((bad AND cls <> 'BUILDING')::INT) AS error FROM m GROUP BY ALL)"


def _results(spark, d):
    m = _pred(spark, d).withColumn("k", F.explode(F.array(*map(F.lit, range(3)))))
    bad = (F.pmod(F.col("series_id"), F.col("k") + 2) == 0) & (F.col("cls") != "BUILDING")
    return m.groupBy(F.concat(F.lit("d"), F.col("ds").cast("string")).alias("dataset"), F.concat(F.lit("m"), F.col("k").cast("string")).alias("method")).agg(F.avg(bad.cast("int")).alias("error"))


@query("q_error_rate", f"WITH {PRED} SELECT ds, count(*) AS n_test, sum((cls <> predicted)::INT)::BIGINT AS n_wrong, round(avg((cls <> predicted)::INT), 6) AS error FROM p GROUP BY ds")
def _(spark, d):
    return M.error_rate(_pred(spark, d), "ds").withColumn("error", F.round("error", 6))


@query("q_accuracy", f"WITH {PRED} SELECT ds, round(avg((cls = predicted)::INT), 6) AS accuracy FROM p GROUP BY ds")
def _(spark, d):
    return M.accuracy(_pred(spark, d), "ds").withColumn("accuracy", F.round("accuracy", 6))


@query("q_confusion", f"WITH {PRED} SELECT cls, predicted, count(*) AS n FROM p GROUP BY ALL")
def _(spark, d):
    return M.confusion(_pred(spark, d))


@query("q_confusion_cube", f"WITH {PRED} SELECT cls, predicted, count(*) AS n FROM p GROUP BY CUBE (cls, predicted)")
def _(spark, d):
    return M.confusion_cube(_pred(spark, d))


@query("q_recalls", f"WITH {PRED} SELECT cls, count(*) AS n, round(avg((cls = predicted)::INT), 6) AS recall FROM p GROUP BY cls")
def _(spark, d):
    return M.recalls(_pred(spark, d)).withColumn("recall", F.round("recall", 6))


@query("q_balanced_error", f"WITH {PRED} SELECT round(1 - avg(r), 6) AS balanced_error FROM (SELECT avg((cls = predicted)::INT) AS r FROM p GROUP BY cls)")
def _(spark, d):
    return M.balanced_error(_pred(spark, d)).withColumn("balanced_error", F.round("balanced_error", 6))


@query("q_paired_wins", f"WITH {RES} SELECT count(*) FILTER (a.error < b.error) AS wins, count(*) FILTER (a.error = b.error) AS ties, count(*) FILTER (a.error > b.error) AS losses FROM results a JOIN results b USING (dataset) WHERE a.method = 'm1' AND b.method = 'm0'")
def _(spark, d):
    return M.paired(_results(spark, d), "m1", "m0")


@query("q_mean_rank", f"WITH {RES}, r AS (SELECT *, rank() OVER (PARTITION BY dataset ORDER BY error) + (count(*) OVER (PARTITION BY dataset, error) - 1) / 2.0::DOUBLE AS r FROM results) SELECT method, round(avg(error), 6) AS mean_error, round(avg(r), 6) AS mean_rank FROM r GROUP BY method")
def _(spark, d):
    return M.mean_rank(_results(spark, d)).select("method", F.round("mean_error", 6).alias("mean_error"), F.round("mean_rank", 6).alias("mean_rank"))


@query("q_loglog_slope", "SELECT round(regr_slope(ln(s), ln(n)), 6) AS slope FROM (SELECT count(*) AS n, sum(l_quantity) AS s FROM lineitem GROUP BY l_suppkey)")
def _(spark, d):
    points = S.table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("seconds"))
    return M.loglog_slope(points).withColumn("slope", F.round("slope", 6))


@query("q_class_balance", f"WITH {EMB} SELECT split, sum(n)::BIGINT AS n, max(n) AS largest, count(*) AS classes FROM (SELECT {SPLIT} AS split, cls, count(*) AS n FROM s GROUP BY ALL) GROUP BY split")
def _(spark, d):
    return M.class_balance(S.emb(spark, d))


@query("q_dataset_summary", f"WITH {EMB} SELECT cls, count(*) FILTER ({SPLIT} = 'train') AS n_train, count(*) FILTER ({SPLIT} = 'test') AS n_test, min(len(v)) AS min_length, max(len(v)) AS max_length FROM s GROUP BY cls")
def _(spark, d):
    return M.dataset_summary(S.emb(spark, d))


@query("q_compression", f"{WORDS}, {KEPT} SELECT (SELECT sum(len(v)) FROM s)::BIGINT AS points, count(*) AS windows, count(*) FILTER (new) AS words, round(1 - count(*) FILTER (new) / count(*), 6) AS saved FROM k")
def _(spark, d):
    e = S.emb(spark, d)
    return M.compression(e.select("values", D.sax_words(V(), D.Spec(numerosity=False)).alias("all_words"), D.sax_words(V()).alias("words"))).withColumn("saved", F.round("saved", 6))


# --- X: explanation -------------------------------------------------------------------------------------------------

BETAS = "md AS (SELECT CAST(i % 3 AS VARCHAR) AS cls, word[1:1 + i % 4] AS feature, ((i * 37) % 19 - 9)::DOUBLE / 8 AS beta FROM (SELECT word, row_number() OVER (ORDER BY word) AS i FROM (SELECT DISTINCT word FROM o WHERE p < 5)))"


def _model(spark, d):
    w = S.emb(spark, d).select(F.explode(D.sax_words(V(), D.Spec(numerosity=False))).alias("x")).where("x.pos_first < 5").select("x.word").distinct()
    i = F.row_number().over(Window.orderBy("word"))
    return w.withColumn("i", i).select(F.pmod("i", F.lit(3)).cast("string").alias("cls"), F.substring("word", F.lit(1), F.pmod("i", F.lit(4)) + 1).alias("feature"), ((F.pmod(F.col("i") * 37, F.lit(19)) - 9) / 8.0).alias("beta"))


@query("q_top_features", f"{WORDS}, {BETAS}, r AS (SELECT cls, CASE WHEN beta > 0 THEN '+' ELSE '-' END AS sign, feature, beta, row_number() OVER (PARTITION BY cls, beta > 0 ORDER BY abs(beta) DESC, len(feature), feature) AS rank FROM (SELECT DISTINCT * FROM md) WHERE beta <> 0) SELECT * FROM r WHERE rank <= 3")
def _(spark, d):
    return E.top_features(_model(spark, d).distinct(), 3)


@query("q_rank_features", f"{WORDS}, {BETAS} SELECT cls, feature, beta, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr FROM (SELECT DISTINCT * FROM md) WINDOW w AS (PARTITION BY cls ORDER BY beta DESC)")
def _(spark, d):
    w = Window.partitionBy("cls").orderBy(F.desc("beta"))
    return _model(spark, d).distinct().select("cls", "feature", "beta", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"))


HITS = f"""{WORDS}, {KEPT}, g0 AS (SELECT *, sum(new::INT) OVER (PARTITION BY series_id ORDER BY p) AS g FROM k),
runs AS (SELECT series_id, min(p) AS pf, max(p) AS pl, any_value(word) AS word FROM g0 GROUP BY series_id, g), f(feature, beta) AS (VALUES {VALUES}),
hit AS (SELECT series_id, feature, beta, pf AS word_pos, i AS "offset", CAST(pf + i * 12 // 16 AS INTEGER) AS t_start, CAST(pl + ((i + len(feature)) * 12 + 15) // 16 - 1 AS INTEGER) AS t_end FROM runs, f, range(0, 16) a(i) WHERE i + len(feature) <= 16 AND word[i + 1:i + len(feature)] = feature)"""


def _hits(spark, d):
    words = S.emb(spark, d).select("series_id", F.size("values").alias("n"), D.sax_words(V()).alias("words"))
    return E.locate(words, spark.createDataFrame(MODEL, "feature string, beta double"), D.FIXED)


@query("q_locate_feature", f"{HITS} SELECT * FROM hit")
def _(spark, d):
    return _hits(spark, d)


@query("q_contributions", f"{HITS} SELECT DISTINCT series_id, feature, beta FROM hit")
def _(spark, d):
    return E.contributions(_hits(spark, d))


@query("q_saliency", f"{HITS}, pt AS (SELECT DISTINCT series_id, feature, beta, unnest(range(t_start, t_end + 1)) AS t FROM hit) SELECT series_id, t, round(sum(beta), 6) AS weight FROM pt GROUP BY ALL")
def _(spark, d):
    return E.saliency(_hits(spark, d)).withColumn("weight", F.round("weight", 6))


@query("q_region_overlap", f"{HITS}, a AS (SELECT DISTINCT series_id, unnest(range(t_start, t_end + 1)) AS t FROM hit WHERE feature = 'aab'), b AS (SELECT DISTINCT series_id, unnest(range(t_start, t_end + 1)) AS t FROM hit WHERE feature = 'bcb') SELECT series_id, count(*) AS points FROM a JOIN b USING (series_id, t) GROUP BY series_id")
def _(spark, d):
    h = _hits(spark, d)
    return E.region_overlap(h.where("feature = 'aab'"), h.where("feature = 'bcb'"))


@query("q_compare_rankings", f"{BAG}, w AS (SELECT cls, word, row_number() OVER (PARTITION BY cls ORDER BY round(weight, 6) DESC, word) AS rank FROM proto), f AS (SELECT * FROM (VALUES ('1', 1, 'aab'), ('1', 2, 'bcb'), ('99', 1, 'dc')) t(cls, rank, feature)) SELECT coalesce(f.cls, w.cls) AS cls, coalesce(f.rank, w.rank) AS rank, feature, word FROM f FULL JOIN (SELECT * FROM w WHERE rank <= 2) w ON f.cls = w.cls AND f.rank = w.rank")
def _(spark, d):
    model = spark.createDataFrame([("1", "aab", 0.5), ("1", "bcb", 0.25), ("99", "dc", 1.0)], "cls string, feature string, beta double")
    proto = B.prototypes(B.bags(split(S.emb(spark, d))[0], engine="sql")).withColumn("weight", F.round("weight", 6))
    return E.compare_rankings(model, proto, 2).withColumn("rank", F.col("rank").cast("long"))


@query("q_shared_top_words", f"{BAG}, w AS (SELECT cls, word, row_number() OVER (PARTITION BY cls ORDER BY n DESC, word) AS rank FROM pn) SELECT word, count(*) AS n FROM w WHERE rank <= 5 GROUP BY word HAVING count(*) > 1")
def _(spark, d):
    counts = B.bags(split(S.emb(spark, d))[0], engine="sql").groupBy("cls", "word").agg(F.sum("n").alias("weight"))
    return E.shared_top_words(counts, 5)


# --- functions from SQL text, and files -----------------------------------------------------------------------------

RUNS_AT = " UNION ALL ".join(f"SELECT series_id, '{run}' AS run, i::INT AS pos FROM q, range(0, 8) t(i) WHERE seq[i + 1:i + {len(run)}] = '{run}'" for run in ("bc", "aa", "d"))
ROUNDED = "list_transform(v, lambda x: round(x, 6)) AS v"
for name, sql in {
    "q_udf_min_distance": MIND + " SELECT series_id, CAST(d AS INTEGER) AS d FROM m",
    "q_udaf_centroid": f"WITH {EMB}, {z_()}, t AS (SELECT cls, unnest(range(0, len(z))) AS t, unnest(z) AS x FROM z), m AS (SELECT cls, t, sum(x) / count(*) AS m FROM t GROUP BY ALL) SELECT cls, list(round(m, 6) ORDER BY t) AS center FROM m GROUP BY cls",
    "q_udtf_windows": f"WITH {EMB} SELECT series_id, p::INT AS pos_first, (p + 11)::INT AS pos_last, round(list_sum(v[p + 1:p + 12]) / 12, 6) AS level FROM s, range(0, 53) t(p)",
    "q_udtf_runs": f"{CHARS} {RUNS_AT}",
    "q_sql_surface": MIND + " SELECT seq, count(*) AS n, CAST(min(d) AS INTEGER) AS d FROM q JOIN m USING (series_id) GROUP BY seq",
    "q_roundtrip_tsv": f"WITH {EMB} SELECT cls, {ROUNDED} FROM s",
    "q_roundtrip_json": f"WITH {EMB} SELECT series_id, cls, {ROUNDED} FROM s",
    "q_roundtrip_orc": f"WITH {EMB} SELECT series_id, cls, {ROUNDED} FROM s",
    "q_roundtrip_parquet": f"WITH {EMB} SELECT series_id, cls, {ROUNDED} FROM s WHERE series_id % 10 < 7",
}.items():
    query(name, sql)(surface.QUERIES[name])


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return SQL | relational.SQL


def _workload(name: str, f: Callable[[SparkSession, str], DataFrame]):
    query(name)(f)


def _experiments():
    from .plans import experiments as W

    _workload("w_pruning", W.pruning)
    _workload("w_shared_words", W.shared_words)
    _workload("w_summary", W.summary)
    _workload("w_explained", W.explained)
    _workload("w_windows", lambda spark, d: W._all(spark, {"plant_XY": S.plant(spark, d)}, {k: W.learner(*v) for k, v in W.WITH_WINDOW.items()}, W.TOGETHER).drop("seconds"))
    _workload("w_representations", lambda spark, d: W._all(spark, {"plant_XY": S.plant(spark, d)}, {k: W.learner(*v) for k, v in W.WITHOUT_WINDOW.items()}).drop("seconds"))
    _workload("w_scaling", lambda spark, d: W.scaling(spark, (60, 120), (64, 128), ("fuzzy", "prototypes")))
    _workload("w_fixed_or_tuned", W.fixed_or_tuned)
    _workload("w_length_cap", lambda spark, d: W.length_cap(spark, d).drop("seconds"))
    _workload("w_offsets", lambda spark, d: W.offsets(spark, d).drop("seconds"))
    _workload("w_scoring_cost", lambda spark, d: W.scoring_cost(spark))
    _workload("w_tolerance", lambda spark, d: W.tolerance(spark, d).drop("seconds"))


_experiments()
