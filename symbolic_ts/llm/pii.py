"""Personal data: strict patterns, and candidates that boosted trees accept (DataFrame functions only).

Generators with high recall propose spans, which may overlap. A candidate's features are small integers (digits,
separators, marks, context). The counts of each feature vector, over all documents, with the share that strict patterns
confirm, come to the driver: at most VECTORS rows, whatever the input. Trees are boosted on them, the threshold is the
lowest score at which PRECISION of the candidates are confirmed, and the trees become one expression. Accepted
candidates that overlap no strict span are added to the strict ones.

The threshold is calibrated on rows that the trees have not seen (a fifth, by a hash of the row's place).

Defined cases: a null text is empty and has no spans; rows are told apart by their place, so repeated rows, and rows that share an id
or have none, are handled each on its own; a very long text is scanned whole; an empty table gives an empty result; other columns,
whatever their names, are not looked at, and redact() keeps them (a null text stays null).
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .spans import SPAN, digits, find, listed, luhn, overlapping, replaced, unmarked
from .work import documents, fresh, numbered, settle

KINDS = ["email", "ip", "card", "phone"]
#: The strict patterns. Written without backtracking, so that long runs cost no more than their length.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
BYTE = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
#: The generators of candidates.
NUMERIC = r"[+(]?[0-9](?:[\x20()./-]{0,3}[0-9]){6,39}+"
MAILISH = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]{1,64}+\x20?(?:@|\(at\)|\[at\])\x20?[A-Za-z0-9-]{1,63}+(?:\x20?(?:\.|\(dot\)|\[dot\])\x20?[A-Za-z0-9-]{1,63}+){1,8}+"
#: Words before a candidate that speak for one.
CUES = r"(?i)(?:tel|phone|call|fax|mobile|card|visa|account|mail|contact|write|reach)[a-z]*[\x20:.=-]*$"
#: Characters before a candidate, after the one before it, in which a cue is sought.
CONTEXT = 24
FEATURES = {"n_digits": 21, "n_seps": 6, "plus": 2, "paren": 2, "at": 2, "cue": 2, "dots": 4}
VECTORS = math.prod(FEATURES.values())
ROUNDS, DEPTH, RATE, PRECISION = 20, 3, 0.3, 0.95
#: One row in so many is held out for the threshold; characters of a range in which candidates meet strict spans.
HELD_OUT, SCOPE = 5, 256


def strict_spans(text: Column) -> dict[str, Column]:
    n = lambda hit: F.length(digits(hit))
    numbered = text.rlike("[0-9]")
    return {
        "email": find(text, EMAIL, "email", F.contains(text, F.lit("@"))),
        "ip": find(text, IP, "ip", numbered, lambda hit: hit.rlike(rf"^{BYTE}\.{BYTE}\.{BYTE}\.{BYTE}$")),
        "card": find(text, CARD, "card", numbered, lambda hit: n(hit).between(14, 19) & luhn(digits(hit))),
        "phone": find(text, PHONE, "phone", F.contains(text, F.lit("+")), lambda hit: n(hit).between(10, 15)),
    }


def candidates(text: Column) -> Column:
    return F.concat(find(text, NUMERIC, "numeric", text.rlike("[0-9]"), context=CONTEXT), find(text, MAILISH, "email", text.rlike(r"@|\(at\)|\[at\]"), context=CONTEXT))


def features(hit: Column, before: Column) -> dict[str, Column]:
    cap = lambda c, name: F.least(c, F.lit(FEATURES[name] - 1)).cast("int")
    return {
        "n_digits": cap(F.length(digits(hit)), "n_digits"),
        "n_seps": cap(F.length(F.regexp_replace(hit, r"[^\x20()./-]+", "")), "n_seps"),
        "plus": F.startswith(hit, F.lit("+")).cast("int"),
        "paren": F.contains(hit, F.lit("(")).cast("int"),
        "at": F.contains(hit, F.lit("@")).cast("int"),
        "cue": before.rlike(CUES).cast("int"),
        "dots": cap(F.length(F.regexp_replace(hit, r"[^.]+", "")), "dots"),
    }


def boost(table: list[tuple[tuple[int, ...], int, int]]) -> tuple[float, list]:
    """Trees by logistic boosting on (vector, confirmed, all); a tree is a leaf value or (feature, cut, low, high)."""
    pos, all_ = sum(p for _, p, _ in table), sum(n for _, _, n in table)
    if not 0 < pos < all_:
        return (50.0 if pos else -50.0), []
    base = math.log(pos / (all_ - pos))
    score, trees = [base] * len(table), []

    def grow(rows: list[int], g: list[float], h: list[float], depth: int):
        gs, hs = sum(g[i] for i in rows), sum(h[i] for i in rows)
        best, leaf = None, gs / (hs + 1)
        for f in range(len(FEATURES)) if depth else ():
            sums: dict[int, list[float]] = {}
            for i in rows:
                s = sums.setdefault(table[i][0][f], [0.0, 0.0])
                s[0] += g[i]
                s[1] += h[i]
            a = b = 0.0
            for cut in sorted(sums)[:-1]:
                a, b = a + sums[cut][0], b + sums[cut][1]
                gain = a * a / (b + 1) + (gs - a) ** 2 / (hs - b + 1) - gs * gs / (hs + 1)
                if gain > 1e-9 and (best is None or gain > best[0] + 1e-12):
                    best = (gain, f, cut)
        if best is None:
            return RATE * leaf
        _, f, cut = best
        low, high = [i for i in rows if table[i][0][f] <= cut], [i for i in rows if table[i][0][f] > cut]
        return (f, cut, grow(low, g, h, depth - 1), grow(high, g, h, depth - 1))

    for _ in range(ROUNDS):
        p = [1 / (1 + math.exp(-s)) for s in score]
        g = [pos_i - n * q for (_, pos_i, n), q in zip(table, p, strict=True)]
        h = [n * q * (1 - q) for (_, _, n), q in zip(table, p, strict=True)]
        trees.append(grow(list(range(len(table))), g, h, DEPTH))
        score = [s + value(trees[-1], v) for s, (v, _, _) in zip(score, table, strict=True)]
    return base, trees


def value(tree, vector: tuple[int, ...]) -> float:
    while isinstance(tree, tuple):
        tree = tree[2] if vector[tree[0]] <= tree[1] else tree[3]
    return tree


def calibrated(table, base: float, trees: list) -> float:
    """The lowest score from which on PRECISION of the candidates are confirmed; infinite if none."""
    scored = sorted(((base + sum(value(t, v) for t in trees), p, n) for v, p, n in table), reverse=True)
    best, pos, all_ = math.inf, 0, 0
    for s, p, n in scored:
        pos, all_ = pos + p, all_ + n
        if pos >= PRECISION * all_:
            best = s
    return best


def expression(tree, columns: list[Column]) -> Column:
    if not isinstance(tree, tuple):
        return F.lit(float(tree))
    return F.when(columns[tree[0]] <= tree[1], expression(tree[2], columns)).otherwise(expression(tree[3], columns))


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per document: row (its place), id, base and added (arrays of struct(kind, s, e, hit))."""
    return _find(*numbered(docs), id_col, text_col)


def _find(docs: DataFrame, row: str, id_col: str, text_col: str) -> DataFrame:
    text = F.col("text")
    whole = docs.select(F.col(row).alias("row"), F.col(f"`{id_col}`").alias("id"), unmarked(F.col(f"`{text_col}`").cast("string")).alias("text"))
    strict = strict_spans(text)
    scanned = settle(whole.select("row", "id", F.concat(*[strict[k] for k in KINDS]).alias("base"), candidates(text).alias("proposed")))
    each = scanned.select("row", F.posexplode("proposed").alias("nr", "c")).select("row", "nr", "c.*")
    each = settle(each.select("row", "nr", "kind", "s", "e", "hit", *[c.alias(k) for k, c in features(F.col("hit"), F.col("before")).items()]))
    known = scanned.where(F.size("proposed") > 0).select("row", F.explode("base").alias("x")).select("row", F.col("x.s").alias("s"), F.col("x.e").alias("e"))
    sure = overlapping(each.select("row", F.col("nr").alias("at"), "s", "e"), known, SCOPE).select("row", F.col("at").alias("nr"), F.lit(True).alias("sure"))
    scored = settle(each.join(sure, ["row", "nr"], "left").withColumn("confirmed", F.col("sure").isNotNull()).drop("sure"))
    held = (F.pmod(F.xxhash64("row"), F.lit(HELD_OUT)) == 0).alias("held")
    counts = scored.groupBy(held, *FEATURES).agg(F.sum(F.col("confirmed").cast("long")).alias("p"), F.count("*").alias("n")).collect()
    table = {part: sorted((tuple(r[1:-2]), r["p"], r["n"]) for r in counts if r["held"] == part) for part in (False, True)}
    base, trees = boost(table[False])
    bar = calibrated(table[True], base, trees)
    score = F.lit(base)
    for tree in trees:
        score = score + expression(tree, [F.col(k) for k in FEATURES])
    kind = F.when(F.col("kind") == "email", "email").when(F.col("n_digits") >= 13, "card").otherwise("phone")
    added = scored.where(~F.col("confirmed") & (score >= F.lit(bar) - 1e-9)).select("row", F.struct(kind.alias("kind"), "s", "e", "hit").alias("x"))
    added = added.groupBy("row").agg(F.collect_set("x").alias("added"))
    none = F.from_json(F.lit("[]"), SPAN)
    return scanned.select("row", "id", "base").join(added, "row", "left").select("row", "id", "base", F.coalesce("added", none).alias("added"))


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with each span of text_col replaced by its kind in brackets; overlapping spans become one, named after the first."""
    told, row = numbered(docs)
    found, spans, text = _find(told, row, id_col, text_col).where(F.size("base") + F.size("added") > 0), fresh(told, "_spans"), F.col(f"`{text_col}`")
    ordered = F.array_sort(F.transform(F.concat("base", "added"), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["kind"].alias("kind"))))
    found = found.select(F.col("row").alias(row), ordered.alias(spans))
    clean = replaced(text, F.col(spans), lambda x: F.concat(F.lit("["), x["kind"], F.lit("]")))
    return told.join(found, row, "left").withColumn(text_col, F.when(F.col(spans).isNull(), text).otherwise(clean)).select(*[f"`{c}`" for c in docs.columns])


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_personal_data(documents(spark, sf_dir))
    n = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select(F.col("id").alias("doc_id"), *map(n, KINDS), F.sha2(listed(F.col("base"), KINDS), 256).alias("base_sha256"), listed(F.concat("base", "added"), KINDS).alias("spans"))
