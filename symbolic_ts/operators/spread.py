"""The learner's search over series that the executors hold: the rounds are those of local.fit, only the best run is found by Spark.

Series lie in chunks, a row each, of symbol codes with a border after every segment. A job walks the runs that survive and goes on for
as many levels as stay in a table of DENSE runs, or for one; what comes back is summed by run. A task sums its chunks first. The levels of
the first job are the same in every round, so its chunks keep a bit for each series and run, and a round is products of matrices. Levels are
then cut on the driver as in the local search, so runs, ties and counts are the same. The driver holds a few numbers a series (id, sign,
score, weight), tables of a job's levels, and the surviving runs; longer levels are cut in Spark.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .local import BORDER
from .loss import SCALE, Settings, better, bound, slope_at

SEPARATOR, BREAK = "\x1f", "\x1e"
#: Symbols and series of a chunk; tasks that hold chunks and chunks that are worth a task; runs in the table of a job that takes several levels.
CHUNK, SERIES, PARTS, FEW, DENSE = 250_000, 1_000, 48, 4, 1 << 14
#: Bits that are unpacked at once; entries of a table of survivors of any length, above which it is made of shorter ones.
TOGETHER, ENTRIES = 1 << 19, 2_000_000
#: Cells of a chunk's table of all runs, up to which it is cheaper than lists of places and survivors near them.
CELLS = 1 << 24
MASSES = "level int, code long, p long, q long, top_p long, top_q long, seen long"


def compact(df: DataFrame) -> DataFrame:
    """series_id, cls, text of series with segs: segments between breaks, symbols between separators."""
    return df.select("series_id", "cls", F.array_join(F.transform("segs", lambda x: F.array_join(x, SEPARATOR)), BREAK).alias("text"), F.aggregate("segs", F.lit(0).cast("long"), lambda a, x: a + F.size(x)).alias("n"))


def segments(text: str | None) -> list[list[str]]:
    return [x.split(SEPARATOR) if x else [] for x in (text or "").split(BREAK)]


def _letters(text: str) -> np.ndarray | None:
    """Code points of a text whose symbols are single characters, borders in place of breaks and at the end; None if they are not."""
    raw = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int32)
    apart, edge = raw == ord(SEPARATOR), np.r_[True, raw == ord(BREAK), True]
    symbol = ~apart & ~edge[1:-1]
    if (symbol[1:] & symbol[:-1]).any() or (apart & ~(np.r_[False, symbol[:-1]] & np.r_[symbol[1:], False])).any():
        return None
    return np.r_[np.where(symbol, raw, BORDER)[~apart], BORDER].astype(np.int32)


@dataclass
class Found:
    """The winner of a search: series that have it, by place, and the feature's value there."""

    run: tuple
    series: np.ndarray
    x: np.ndarray


def _roll(text: np.ndarray, at: np.ndarray | None, k: int, levels: int, A: int):
    """Codes of the symbols k to k + levels - 1 of every place (None: all but the last), and whether none is a border."""
    n = len(text) - 1
    code, ok = np.zeros(n if at is None else len(at), np.int64), None
    for j in range(k, k + levels):
        sym = np.full(n, BORDER, text.dtype) if at is None else text[np.minimum(at + j, n)]
        if at is None and j < n:
            sym[: n - j] = text[j:n]
        live = sym != BORDER
        ok = live if ok is None else ok & live
        code = code * A + np.where(ok, sym, 0)
    return code, ok


def _distinct(text: np.ndarray, owner: np.ndarray, n: int, k: int, A: int) -> np.ndarray | None:
    """The first of the places of a series that begin with the same k symbols, as far as there are no borders; None if codes are too long."""
    if (A + 1) ** k * n >= 1 << 62:
        return None
    at = np.flatnonzero(text[:-1] != BORDER)
    key, live = owner[at].astype(np.int64), np.ones(len(at), bool)
    for j in range(k):
        sym = text[np.minimum(at + j, len(text) - 1)]
        live &= sym != BORDER
        key = key * (A + 1) + np.where(live, sym, A)
    return at[np.unique(key, return_index=True)[1]]


def _walk(text: np.ndarray, steps: list[tuple], A: int, theta: int, at: np.ndarray | None = None):
    """(at, dist, code, length) of all places that begin with a surviving run; code is its rank among the survivors of the last level.

    steps: (levels, table) of each job before; table: codes that meet a survivor, the survivor, the distance, sorted by code."""
    dist = code = None
    k = 0
    for levels, (table, to, far) in steps:
        key, ok = _roll(text, at, k, levels, A)
        spot = np.flatnonzero(ok)
        key = key[spot] if code is None else code[spot] * A**levels + key[spot]
        if code is None and A**levels <= DENSE:
            edges = np.searchsorted(table, np.arange(A**levels + 1))
            lo, n = edges[key], np.diff(edges)[key]
        else:
            lo = np.searchsorted(table, key)
            n = np.searchsorted(table, key, side="right") - lo
        some = n > 0
        spot, lo, n = spot[some], lo[some], n[some]
        which = np.repeat(np.arange(len(spot)), n)
        entry = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
        spot = spot[which]
        d = far[entry] if dist is None else dist[spot] + far[entry]
        ok = d <= theta
        at, dist, code = (spot if at is None else at[spot])[ok], d[ok], to[entry][ok]
        k += levels
    return at, dist, code, k


def _least(key: np.ndarray, dist: np.ndarray):
    """Distinct keys and the least distance of each."""
    order = np.lexsort((dist, key))
    key, dist = key[order], dist[order]
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, int)
    return key[first], dist[first]


def _sums(run: np.ndarray, x: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros(n, np.int64)
    np.add.at(out, run, x)
    return out


def _near(table: np.ndarray, A: int, levels: int, theta: int) -> np.ndarray:
    """Least distances to the runs of a table (series, survivor, run): along each symbol up and down, as steps add up."""
    d = table.reshape(len(table), -1, *[A] * levels)
    for axis in range(2, levels + 2):
        v = np.moveaxis(d, axis, 0)
        for i in range(1, A):
            np.minimum(v[i], v[i - 1] + 1, out=v[i])
        for i in range(A - 2, -1, -1):
            np.minimum(v[i], v[i + 1] + 1, out=v[i])
    return d.reshape(table.shape)


def _masses(s: Settings, v: np.ndarray, pos: np.ndarray, series: np.ndarray, d: np.ndarray, k: int, word: int) -> list[np.ndarray]:
    """Of pairs of series and runs of k symbols at a distance: weights of either class, those that the bound takes, and whether the run occurs."""
    mass = v[series] if s.weight == "indicator" else np.rint(v[series] * s.x(d, k, word)).astype(np.int64)
    top = v[series] if s.weight == "similarity_len" else mass
    up = pos[series]
    return [np.where(up, mass, 0), np.where(up, 0, mass), np.where(up, top, 0), np.where(up, 0, top), (d == 0).astype(np.int64)]


class SpreadSearch:
    """rows: what compact() gives. Has what local.fit asks of a corpus (n, word) and of a searcher (best)."""

    def __init__(self, rows: DataFrame, settings: Settings):
        self.s, self.spark = settings, rows.sparkSession
        n, symbols = rows.agg(F.count("*"), F.coalesce(F.sum("n"), F.lit(0))).first()
        chunks = max(1, -(-symbols // CHUNK), -(-n // SERIES))
        self.parts, theta = max(1, min(chunks // FEW, PARTS)), settings.theta

        def encode(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.fillna({"text": ""}).sort_values(["series_id", "cls", "text"])
            codes: dict[str, int] = {}
            flat, sizes, word = [], [], 1
            quick = [_letters(text) for text in pdf["text"]]
            short = all(q is not None for q in quick)
            if short:
                flat = np.concatenate(quick)
                sizes, word = list(map(len, quick)), max(1, int(np.diff(np.flatnonzero(flat == BORDER), prepend=-1).max()) - 1)
                if theta:
                    flat = np.where(flat >= 97, flat - 97, BORDER)
                else:
                    known = np.unique(flat[flat != BORDER])
                    flat = np.where(flat == BORDER, BORDER, np.searchsorted(known, flat))
                    codes = {chr(c): i for i, c in enumerate(known.tolist())}
            for text in () if short else pdf["text"]:
                before = len(flat)
                for seg in segments(text):
                    flat.extend([ord(s) - 97 if len(s) == 1 and s >= "a" else BORDER for s in seg] if theta else [codes.setdefault(s, len(codes)) for s in seg])
                    flat.append(BORDER)
                    word = max(word, len(seg))
                sizes.append(len(flat) - before)
            text = np.array(flat, dtype=np.int8 if max(flat, default=0) < 127 else np.int32) if not short else flat.astype(np.int8 if flat.max(initial=0) < 127 else np.int32)
            row = (int(pdf["chunk"].iloc[0]), pdf["series_id"].tolist(), pdf["cls"].tolist(), np.array(sizes, dtype=np.int32).tobytes(), text.tobytes(), list(codes), word, int(text.max(initial=-1)))
            return pd.DataFrame([row], columns=["chunk", "ids", "cls", "sizes", "text", "alphabet", "word", "last"])

        dealt = rows.select("series_id", "cls", "text", F.pmod(F.xxhash64("series_id"), F.lit(chunks)).alias("chunk")).repartition(self.parts, "chunk")
        made = dealt.groupBy("chunk").applyInPandas(encode, "chunk long, ids array<long>, cls array<string>, sizes binary, text binary, alphabet array<string>, word int, last int")
        self.held = [made.persist(StorageLevel.DISK_ONLY)]
        meta = self.held[0].select("chunk", "ids", "cls", "word", "last").orderBy("chunk").collect()
        ids = np.array([i for r in meta for i in r["ids"]], dtype=np.int64)
        self.order = np.argsort(ids, kind="stable")
        self.cls = np.array([c for r in meta for c in r["cls"]], dtype=object)[self.order]
        self.start = dict(zip([r["chunk"] for r in meta], np.r_[0, np.cumsum([len(r["ids"]) for r in meta])][:-1].tolist(), strict=True))
        self.n, self.word = len(ids), max([1, *(r["word"] for r in meta)])
        self.max_len = settings.max_len or self.word
        self.symbols = self.bits = None
        self.size = int(symbols)
        if theta:
            self.A = max(settings.letters, *[r["last"] + 1 for r in meta]) if meta else settings.letters
            self.data = self.held[0].select("chunk", "sizes", "text", F.lit(None).cast("array<int>").alias("codes"))
        else:
            # Symbols get their place in order; the alphabet stays in Spark, as words may be as many as the input's windows.
            own = self.held[0].select(F.explode("alphabet").alias("symbol")).distinct()
            self.symbols = own.select("symbol", (F.row_number().over(Window.orderBy("symbol")) - 1).alias("code")).persist(StorageLevel.DISK_ONLY)
            self.held.append(self.symbols)
            self.A = max(1, self.symbols.count())
            each = self.held[0].select("chunk", F.posexplode("alphabet").alias("i", "symbol")).join(self.symbols, "symbol")
            codes = each.groupBy("chunk").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "code"))), lambda x: x["code"]).alias("codes"))
            coded = self.held[0].select("chunk", "sizes", "text").join(codes, "chunk", "left").repartition(self.parts, "chunk")
            self.data = coded.persist(StorageLevel.DISK_ONLY)
            self.held.append(self.data)

    def close(self) -> None:
        for df in self.held:
            df.unpersist()

    def names(self, run: tuple) -> list[str]:
        if self.symbols is None:
            return [chr(97 + c) for c in run]
        known = {r["code"]: r["symbol"] for r in self.symbols.where(F.col("code").isin(list(set(map(int, run))))).collect()}
        return [known[c] for c in run]

    def _chunks(self, body, schema: str) -> DataFrame:
        """body(iterator of (chunk, text, owner, number of series)) -> DataFrames."""

        def run(batches):
            def each():
                for pdf in batches:
                    for chunk, sizes, text, codes in zip(pdf["chunk"], pdf["sizes"], pdf["text"], pdf["codes"], strict=True):
                        sizes = np.frombuffer(sizes, np.int32)
                        text = np.frombuffer(text, np.int8 if len(text) == sizes.sum() else np.int32)
                        if codes is not None and len(codes):
                            text = np.r_[np.asarray(codes, dtype=np.int32), BORDER][text]
                        # A border more, so that looking one symbol on never leaves the array.
                        yield chunk, np.r_[text, BORDER].astype(np.int32), np.repeat(np.arange(len(sizes)), sizes), len(sizes)

            yield from body(each())

        return self.data.mapInPandas(run, schema)

    def _near_table(self, own: np.ndarray, code: np.ndarray, dist: np.ndarray | None, n: int, size: int, j: int) -> np.ndarray:
        """Of each series of a chunk and each run of j more symbols, the least distance; above the tolerance if there is none."""
        theta = self.s.theta
        table = np.full((n, size * self.A**j), theta + 1, np.uint8)
        if dist is None:
            table[own, code] = 0
        else:
            for far in range(theta, -1, -1):
                here = dist == far
                table[own[here], code[here]] = far
        return _near(table, self.A, j, theta) if theta else table

    def _sent(self, weight: np.ndarray, y: np.ndarray, steps: list):
        placed = np.empty((2, self.n), dtype=np.int64)
        placed[:, self.order] = weight, y > 0
        return self.spark.sparkContext.broadcast((placed, steps))

    def _bit_levels(self) -> int:
        """Levels that are kept as bits: as many as fit a table four times DENSE, in no more bytes than four a symbol, and one at least."""
        kinds, k = 1 if self.s.weight == "indicator" else self.s.theta + 1, 1
        while k < self.max_len and self.A ** (k + 1) <= 4 * DENSE and kinds * self.n * self.A ** (k + 1) <= 32 * self.size:
            k += 1
        return k

    def _keep_bits(self) -> None:
        """For the first levels, a bit for each run and series of a chunk: within the tolerance, or at each distance where weights ask for it."""
        A, s, table, levels = self.A, self.s, self._plain()._near_table, self._bit_levels()
        at_each = s.weight != "indicator"

        def body(chunks):
            for chunk, text, owner, n in chunks:
                code, live, kept, seen = np.zeros(len(text) - 1, np.int64), np.ones(len(text) - 1, bool), {}, []
                for j in range(1, levels + 1):
                    # Whole arrays, shifted, are quicker than lists of places.
                    sym = np.full(len(text) - 1, BORDER, text.dtype)
                    sym[: len(text) - j] = text[j - 1 : -1]
                    live &= sym != BORDER
                    code = code * A + np.where(live, sym, 0)
                    near = table(owner[live], code[live], None, n, 1, j)
                    seen.append((near == 0).any(axis=0))
                    kept[f"b{j}"] = [[np.packbits(np.ascontiguousarray(x.T), axis=1).tobytes() for x in ([near == d for d in range(s.theta + 1)] if at_each else [near <= s.theta])]]
                yield pd.DataFrame({"chunk": [chunk], "n": [n], **kept, "seen": [np.packbits(np.concatenate(seen)).tobytes()]})

        self.kept = levels
        self.bits = self._chunks(body, "chunk long, n int, " + ", ".join(f"b{j} array<binary>" for j in range(1, levels + 1)) + ", seen binary").persist(StorageLevel.DISK_ONLY)
        self.held.append(self.bits)
        size = sum(A**j for j in range(1, levels + 1))

        def one(batches):
            found = np.zeros(-(-size // 8), np.uint8)
            for pdf in batches:
                for seen in pdf["seen"]:
                    found |= np.frombuffer(seen, np.uint8)
            yield pd.DataFrame({"seen": [found.tobytes()]})

        found = [np.frombuffer(r["seen"], np.uint8) for r in self.bits.select("seen").mapInPandas(one, "seen binary").collect()]
        self.occurs = np.unpackbits(np.bitwise_or.reduce(found), count=size).astype(bool)

    def _plain(self) -> SpreadSearch:
        """What a task needs of this search: settings and the size of the alphabet."""
        out = object.__new__(SpreadSearch)
        out.A, out.s = self.A, self.s
        return out

    def _summed(self, found: DataFrame, size: int, rows: int) -> np.ndarray:
        """Tables of sums, one of each task, added up; there are at most PARTS."""
        out = np.zeros((rows, size), np.int64)
        for r in found.collect():
            out += np.frombuffer(r["sums"], np.int64).reshape(rows, size)
        return out

    @staticmethod
    def _listed(total: np.ndarray, occurs: np.ndarray, sizes: list[int], done: int) -> pd.DataFrame:
        """Tables of all levels, one after the other, as rows of the runs that occur."""
        level = np.repeat(np.arange(len(sizes)), sizes)
        code = np.arange(len(level)) - np.r_[0, np.cumsum(sizes)][level]
        return pd.DataFrame({"level": done + 1 + level, "code": code, **dict(zip(("p", "q", "top_p", "top_q"), total, strict=True))})[occurs]

    def _first(self, weight: np.ndarray, y: np.ndarray, heads: np.ndarray, done: int, levels: int) -> pd.DataFrame:
        """Masses of all runs of the next levels, from bits; heads: codes of the runs of done symbols that survive."""
        A, s, word, start, sent = self.A, self.s, self.word, self.start, self._sent(weight, y, heads)
        sizes = [len(heads) * A**j for j in range(1, levels + 1)]
        kinds = [None] if s.weight == "indicator" else list(range(s.theta + 1))
        several, read = s.weight == "similarity_len", ["chunk", "n", *(f"b{done + j}" for j in range(1, levels + 1))]

        def body(batches):
            (weight, sign), heads = sent.value
            total = np.zeros((4 if several else 2, sum(sizes)), np.int64)
            for pdf in batches:
                for chunk, n, *bits in zip(*(pdf[c] for c in read), strict=True):
                    v, pos = weight[start[chunk] : start[chunk] + n], sign[start[chunk] : start[chunk] + n] > 0
                    for j, size in enumerate(sizes, 1):
                        here = total[:, sum(sizes[: j - 1]) :][:, :size]
                        codes = (heads[:, None] * A**j + np.arange(A**j)).ravel()
                        for i, d in enumerate(kinds):
                            mass = v if d is None else np.rint(v * s.x(np.array(d), done + j, word)).astype(np.int64)
                            rows = np.stack([np.where(side, x, 0) for x in ([mass, v] if several else [mass]) for side in (pos, ~pos)])
                            packed = np.frombuffer(bits[j - 1][i], np.uint8).reshape(A ** (done + j), -1)
                            # Sums of a chunk stay below 2**53, where doubles are exact, unless scores run away.
                            kind = float if np.abs(rows.astype(float)).sum() < 2.0**52 else np.int64
                            by = rows.T.astype(kind)
                            step = max(1, TOGETHER // n)
                            for at in range(0, size, step):
                                some = np.unpackbits(packed[codes[at : at + step]], axis=1, count=n).astype(kind)
                                here[:, at : at + step] += (some @ by).T.astype(np.int64)
            yield pd.DataFrame({"sums": [total.tobytes()]})

        total = self._summed(self.bits.select(read).mapInPandas(body, "sums binary"), sum(sizes), 4 if several else 2)
        sent.unpersist()
        first = np.cumsum([0, *(A**j for j in range(1, done + levels))])
        occurs = np.concatenate([self.occurs[first[done + j - 1] + (heads[:, None] * A**j + np.arange(A**j)).ravel()] for j in range(1, levels + 1)])
        return self._listed(total if several else np.r_[total, total], occurs, sizes, done)

    def _next(self, weight: np.ndarray, y: np.ndarray, steps: list, size: int, levels: int) -> pd.DataFrame:
        """Masses of all runs of the next levels, by level and code; code is rank of the survivor * A**level + symbols."""
        A, s, word, start, table, sent = self.A, self.s, self.word, self.start, self._plain()._near_table, self._sent(weight, y, steps)
        sizes, done = [size * A**j for j in range(1, levels + 1)], sum(n for n, _ in steps)

        def body(chunks):
            (weight, sign), steps = sent.value
            total = np.zeros((5, sum(sizes)), np.int64)
            for chunk, text, owner, n in chunks:
                v, pos = weight[start[chunk] : start[chunk] + n], sign[start[chunk] : start[chunk] + n] > 0
                whole = s.theta and len(steps) == 1 and n * A ** (done + levels) <= CELLS
                if whole:
                    runs, to, far = steps[0][1]
                    heads = runs[far == 0][np.argsort(to[far == 0])]
                    at = np.flatnonzero(text[:-1] != BORDER)
                    code, live = _roll(text, at, 0, done, A)
                    at, code, k = at[live], code[live], done
                else:
                    at, dist, code, k = _walk(text, steps, A, s.theta, _distinct(text, owner, n, done + levels, A) if s.theta else None)
                for j, most in enumerate(sizes, 1):
                    sym = text[at + k + j - 1]
                    ok = sym != BORDER
                    at, code = at[ok], code[ok] * A + sym[ok]
                    if whole:
                        near = table(owner[at], code, None, n, 1, k + j)[:, (heads[:, None] * A**j + np.arange(A**j)).ravel()]
                    else:
                        dist = dist[ok]
                        near = table(owner[at], code, dist, n, size, j)
                    series, run = np.nonzero(near <= s.theta)
                    here = total[:, sum(sizes[: j - 1]) :][:, :most]
                    for i, r in enumerate(_masses(s, v, pos, series, near[series, run].astype(np.int32), k + j, word)):
                        exact = np.abs(r).sum(dtype=float) < 2.0**52
                        here[i] += np.bincount(run, r, most).astype(np.int64) if exact else _sums(run, r, most)
            yield pd.DataFrame({"sums": [total.tobytes()]})

        total = self._summed(self._chunks(body, "sums binary"), sum(sizes), 5)
        sent.unpersist()
        return self._listed(total[:4], total[4] > 0, sizes, done)

    def _level(self, weight: np.ndarray, y: np.ndarray, steps: list) -> DataFrame:
        """Masses of all runs of the next level, where they are too many for a table; summed in Spark."""
        A, s, word, start, theta, sent = self.A, self.s, self.word, self.start, self.s.theta, self._sent(weight, y, steps)

        def body(chunks):
            (weight, sign), steps = sent.value
            for chunk, text, owner, n in chunks:
                v, pos = weight[start[chunk] : start[chunk] + n], sign[start[chunk] : start[chunk] + n] > 0
                at, dist, code, k = _walk(text, steps, A, theta)
                if at is None:
                    at = np.arange(len(text) - 1)
                    dist, code = np.zeros(len(at), np.int32), np.zeros(len(at), np.int64)
                sym = text[at + k]
                ok = sym != BORDER
                own, here, far = owner[at[ok]], code[ok] * A + sym[ok], dist[ok]
                if theta:
                    parts = [(own, here, far)]
                    for step in range(1, theta + 1):
                        for way in (-step, step):
                            fit = (here % A + way >= 0) & (here % A + way < A) & (far + step <= theta)
                            parts.append((own[fit], here[fit] + way, far[fit] + step))
                    own_, code_, dist_ = (np.concatenate(x) for x in zip(*parts, strict=True))
                    key, d = _least(code_ * n + own_, dist_)
                    run, series = key // n, key % n
                else:
                    key = np.unique(here * n + own)
                    run, series, d = key // n, key % n, np.zeros(len(key), np.int32)
                rows = _masses(s, v, pos, series, d, k + 1, word)
                if len(run):
                    order = np.argsort(run, kind="stable")
                    first = np.flatnonzero(np.r_[True, run[order][1:] != run[order][:-1]])
                    yield pd.DataFrame({"level": k + 1, "code": run[order][first], **dict(zip(("p", "q", "top_p", "top_q", "seen"), (np.add.reduceat(r[order], first) for r in rows), strict=True))})

        got = self._chunks(body, MASSES).groupBy("level", "code").agg(*[F.sum(c).alias(c) for c in ("p", "q", "top_p", "top_q", "seen")])
        return got.where("seen > 0")

    def best(self, weight: np.ndarray, y: np.ndarray, beta: dict[tuple, float]) -> tuple[float, Found | None, int, int]:
        """As local.Searcher.best."""
        s, A = self.s, self.A
        found, visited, pruned = None, 0, 0
        below: dict[tuple, float] = {}
        for run, b in beta.items():
            if b:
                size = abs(s.alpha * np.sign(b) + (1 - s.alpha) * b)
                for k in range(1, len(run) + 1):
                    below[run[:k]] = max(below.get(run[:k], 0.0), size)
        steps: list = []
        heads: list[tuple] | None = [()]
        done = 0
        if self.bits is None and A <= DENSE:
            self._keep_bits()
        while heads and done < self.max_len:
            levels, in_bits = 1, self.bits is not None and done < self.kept
            while len(heads) * A ** (levels + 1) <= DENSE and done + levels < (self.kept if in_bits else self.max_len):
                levels += 1
            wide = len(heads) * A > DENSE
            rank = {h: i for i, h in enumerate(heads)}

            def code(run, j, rank=rank):
                c = rank.get(run[: len(run) - j])
                for sym in run[len(run) - j :]:
                    c = None if c is None else c * A + int(sym)
                return c

            def run_of(c, j, heads=heads):
                tail = []
                for _ in range(j):
                    c, sym = divmod(c, A)
                    tail.append(sym)
                return (*heads[c], *reversed(tail))

            got = self._level(weight, y, steps).persist(StorageLevel.DISK_ONLY) if wide else None
            if not wide:
                full = self._first(weight, y, self._codes(heads), done, levels) if in_bits else self._next(weight, y, steps, len(heads), levels)
            live = None  # codes that survive at the level before, within this job
            for j in range(1, levels + 1):
                k = done + j
                mine = {code(r, j): b for r, b in below.items() if len(r) == k}
                mine.pop(None, None)
                own = {code(r, j): b for r, b in beta.items() if len(r) == k}
                own.pop(None, None)
                if wide:
                    here, n = self._cut(got, set(mine) | set(own), found, k)
                else:
                    here = full[full["level"] == k]
                    here = here[np.isin(here["code"].to_numpy() // A, live)] if live is not None else here
                    n = len(here)
                visited += n
                rows = list(zip(*(here[c].tolist() for c in ("code", "p", "q", "top_p", "top_q")), strict=True))
                if k >= s.min_len:
                    for c, p, q, _, _ in rows:
                        g = slope_at((q - p) / SCALE, own.get(c, 0.0), s.C, s.alpha)
                        if g and (found is None or abs(g) >= abs(found[0])) and better(g, run := run_of(c, j), found):
                            found = (g, run)
                tau = abs(found[0]) if found else 0.0
                live = np.array([c for c, _, _, p, q in rows if not s.prune or bound(p, q, mine.get(c, 0.0), s.C, s.alpha) > tau], dtype=np.int64)
                pruned += n - len(live)
            if wide:
                got.unpersist()
            done += levels
            heads_next = [run_of(int(c), levels) for c in live]
            # Places are looked up by whole runs where their codes are numbers and their neighbours few: no others are met on the way.
            if A**done < 1 << 62 and len(heads_next) * (2 * done + 1) ** s.theta <= ENTRIES:
                steps = [(done, self._table(self._codes(heads_next), done))]
            else:
                steps = [*steps, (levels, self._table(live, levels))]
            heads = heads_next
        return (found[0] if found else 0.0), (self.where(found[1]) if found else None), visited, pruned

    def _cut(self, level: DataFrame, known: set, found, k: int):
        """Of a level too long for the driver: runs that may be the best or survive, those of the model, and the number of all."""
        s, C = self.s, self.s.C * self.s.alpha
        g = F.abs((F.col("q") - F.col("p")) / float(SCALE)) - C
        most = F.greatest("top_p", "top_q") / float(SCALE)
        special = F.col("code").isin(list(known)) if known else F.lit(False)
        n, top = level.agg(F.count("*"), F.max(F.when(~special, g))).first()
        first = level.where(~special & (g == top)).orderBy("code").limit(1).toPandas() if top is not None and top > 0 and k >= s.min_len else None
        tau = max(abs(found[0]) if found else 0.0, top if first is not None else 0.0)
        rest = level.where(special | F.lit(not s.prune) | (most - F.least(F.lit(C), most) > tau)).toPandas()
        out = rest if first is None else pd.concat([rest, first]).drop_duplicates("code")
        return out.sort_values("code"), n

    def _codes(self, runs: list[tuple]) -> np.ndarray:
        out = np.zeros(len(runs), np.int64)
        for column in np.array(runs, dtype=np.int64).reshape(len(runs), len(runs[0]) if runs else 0).T:
            out = out * self.A + column
        return out

    def _table(self, live: np.ndarray, levels: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(own code, survivor, distance) of all codes within the tolerance of survivors, sorted by code."""
        A, theta = self.A, self.s.theta
        code, to = np.asarray(live, np.int64), np.arange(len(live))
        far = np.zeros(len(live), np.int32)
        edge = code, to
        for d in range(1, theta + 1):
            made = []
            for j in range(levels):
                sym = edge[0] // A**j % A
                for way in (-1, 1):
                    ok = (sym + way >= 0) & (sym + way < A)
                    made.append((edge[0][ok] + way * A**j, edge[1][ok]))
            near = [np.concatenate(x) for x in zip(*made, strict=True)]
            # Of the same code and survivor the least distance stays; what is new goes on.
            code, to, far = np.r_[code, near[0]], np.r_[to, near[1]], np.r_[far, np.full(len(near[0]), d, np.int32)]
            order = np.lexsort((far, to, code))
            code, to, far = code[order], to[order], far[order]
            first = np.r_[True, (code[1:] != code[:-1]) | (to[1:] != to[:-1])][: len(code)]
            code, to, far = code[first], to[first], far[first]
            edge = code[far == d], to[far == d]
        order = np.lexsort((to, code))
        return code[order], to[order], far[order]

    def where(self, run: tuple) -> Found:
        """Series that have a run, and its value there."""
        theta, start = self.s.theta, self.start
        run_ = tuple(int(c) for c in run)

        def body(chunks):
            for chunk, text, owner, _ in chunks:
                at, dist = np.arange(len(owner)), np.zeros(len(owner), np.int32)
                for j, sym in enumerate(run_):
                    c = text[at + j]
                    d = dist + (np.abs(c - sym) if theta else (c != sym)).astype(np.int32)
                    ok = (c != BORDER) & (d <= theta)
                    at, dist = at[ok], d[ok]
                place, far = _least(owner[at] + start[chunk], dist)
                yield pd.DataFrame({"place": place, "far": far})

        if self.bits is not None and len(run_) <= self.kept:
            # A run of a kept level has its bits in one place of a chunk.
            width = F.ceil(F.col("n") / 8).cast("int")
            own = F.transform(f"b{len(run_)}", lambda b: F.substr(b, F.lit(int(self._codes([run_])[0])) * width + 1, width))
            each = [(start[r["chunk"]], d, np.unpackbits(np.frombuffer(b, np.uint8), count=r["n"])) for r in self.bits.select("chunk", "n", own.alias("own")).collect() for d, b in enumerate(r["own"])]
            got = pd.DataFrame({"place": np.concatenate([at + np.flatnonzero(x) for at, _, x in each]), "far": np.concatenate([np.full(x.sum(), d, np.int32) for _, d, x in each])})
        else:
            got = self._chunks(body, "place long, far int").toPandas()
        back = np.empty(self.n, dtype=np.int64)
        back[self.order] = np.arange(self.n)
        series, far = back[got["place"].to_numpy(dtype=np.int64)], got["far"].to_numpy()
        sort = np.argsort(series)
        return Found(run, series[sort], np.asarray(self.s.x(far[sort], len(run), self.word), dtype=float))
