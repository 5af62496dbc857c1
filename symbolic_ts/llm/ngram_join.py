"""Similarity join on word shingles: documents link at Jaccard similarity SHARE or more.

1. A document becomes the sorted array of its shingles' hashes, made once and kept; documents with equal sets are one class.
2. In an order that all documents share (shingles that are frequent last, else by hash) two linked sets have one of
   their first n - ceil(SHARE n) + 1 shingles in common. A tile holds the classes of one such shingle in the order of
   their sizes; in it, a class meets those up to the size bound. The places of that shingle in either order bound the overlap too.
3. A class also has a bitmap, the parity of its shingles' hashes modulo the width (and a narrow one that goes into large tiles). Bits in which two bitmaps differ are at most
   as many as shingles in one set only, which bounds the overlap from above; pairs that cannot reach SHARE go.
4. The rest intersect their sorted arrays.

Large groups of near copies do not yield all their pairs: classes that agree in a short sketch first link to the most typical
of them, and tiles compare only classes that these links have not joined. A tile of a frequent shingle is split: the
classes of its largest group in blocks of TILE, each of which meets the other classes, in blocks of TILE as well.
All rows are told apart by a number of their own, never by id.

Shingles are compared by hashes of 64 bits and classes by two sums of them; a wrong link needs equal hashes among the
shingles of one pair of texts, with a chance below n * m / 2**64 for sets of n and m.

Defined cases: null or empty texts have empty sets and link with nothing; fewer words than a shingle are one shingle;
repeated rows, and rows that share an id or have none, are documents of their own, and component_id is the smallest id that is not
null (null if there is none); a very long text is one block; an empty table gives an empty result; other columns,
whatever their names, are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytescan import Powers, Rolling, blocks, columns, mix, trim
from .components import components
from .work import discard, documents, fresh, join_grouped, likely, numbered, parted, settle, small_batches, without

U = np.uint64
WORDS = 5
#: Link when SHARE_NUM / SHARE_DEN of the union is shared.
SHARE_NUM, SHARE_DEN = 80, 100
#: A shingle that more documents have is frequent; of frequent ones so many at most are sent to executors.
FREQUENT, SENT = 24, 300_000
#: Counted are so many times the shingles that the prefix takes.
EXTRA = 1.25
SKETCHES, MIXED = 4, 3
#: Classes in a block of a split tile; bytes of text that are hashed at a time; pairs that a task holds before it hands them on.
TILE, BLOCK, HELD = 4096, 1 << 19, 250_000
#: Bits of the signatures in tiles of frequent shingles.
SIGNED = 256
SEPARATOR = np.zeros(256, dtype=bool)
SEPARATOR[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32
NONE = np.zeros(0, dtype=U)


def shingle_sets(batch: pa.RecordBatch, text: int, powers: Powers, words: int = WORDS) -> Iterator[tuple[int, list[np.ndarray]]]:
    """(first row, the sorted distinct shingle hashes of each row) of blocks of the batch's rows."""
    data, offsets = columns(batch, text)
    for first, last in blocks(offsets, BLOCK):
        lo, hi = int(offsets[first]), int(offsets[last])
        block, cuts = LOWER[data[lo:hi]], (offsets[first : last + 1] - lo).astype(np.int64)
        rolling = Rolling(block, powers)
        inside = np.zeros(len(block) + 2, dtype=np.int8)
        inside[1:-1] = ~SEPARATOR[block]
        # A word ends at the end of its text even if the next one begins with a word.
        cut = np.zeros(len(block) + 1, dtype=bool)
        cut[cuts] = True
        starts = np.flatnonzero((inside[1:-1] == 1) & ((inside[:-2] == 0) | cut[:-1]))
        ends = np.flatnonzero((inside[1:-1] == 1) & ((inside[2:] == 0) | cut[1:])) + 1
        w = rolling.of(starts, ends)
        n = len(w)
        joined = np.zeros(n, dtype=U)
        for k in range(min(words, n)):
            joined[: n - k] = mix(joined[: n - k] * U(0x100000001B3) + w[k:]) if k else w
        of_row = np.searchsorted(starts, cuts)
        sets = []
        for i in range(last - first):
            a, b = int(of_row[i]), int(of_row[i + 1])
            if b - a >= words:
                sets.append(np.unique(joined[a : b - words + 1]))
            elif b > a:
                h = U(b - a)
                for x in w[a:b]:
                    h = mix(np.array([h], dtype=U) * U(0x100000001B3) + x)[0]
                sets.append(np.array([h ^ U(0x5DEECE66D)], dtype=U))
            else:
                sets.append(NONE)
        yield first, sets


def bitmap(hashes: np.ndarray) -> bytes:
    """Parity of the hashes modulo a width, the power of two from the set's size on."""
    width = 64
    while width < len(hashes):
        width *= 2
    bits = np.bincount((hashes & U(width - 1)).astype(np.int64), minlength=width) & 1
    return np.packbits(bits.astype(np.uint8)).tobytes()


def differing(a: bytes, b: bytes) -> int:
    """Bits in which two bitmaps differ, the wider one folded; a lower bound of the symmetric difference."""
    x, y = np.frombuffer(a, dtype=np.uint8), np.frombuffer(b, dtype=np.uint8)
    while len(x) > len(y):
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] ^ y[len(y) // 2 :]
    return int(np.bitwise_count(x ^ y).sum())


def _known(h: np.ndarray, last: np.ndarray) -> np.ndarray:
    return last[np.minimum(np.searchsorted(last, h), len(last) - 1)] == h if len(last) else np.zeros(len(h), bool)


def _first(n: int, extra: float = 1.0) -> int:
    """Shingles that the prefix of a set of n needs (times extra)."""
    return int((n - (SHARE_NUM * n + SHARE_DEN - 1) // SHARE_DEN) * extra) + 1 if n else 0


def _totals(flat: np.ndarray, sizes: np.ndarray, how: np.ufunc, empty: int) -> np.ndarray:
    """how of each stretch of flat, whose sizes are given."""
    out, full = np.full(len(sizes), empty, dtype=U), sizes > 0
    if full.any():
        out[full] = how.reduceat(flat, np.r_[0, np.cumsum(sizes[full])[:-1]])
    return out


HASHED = "n int, k1 long, k2 long, sketch array<long>, bits binary, hashes binary"


def _hashed(docs: DataFrame, id_col: str, text_col: str, row: str) -> DataFrame:
    """A row per document: at (its number from now on), id, row, n, k1, k2, sketch, bits, hashes. The only pass over texts."""
    keys = docs.select(F.monotonically_increasing_id().alias("at"), F.col(f"`{id_col}`").cast("long").alias("id"), F.col(row).alias("row"), F.col(f"`{text_col}`").cast("string").alias("text"))

    def build(batches):
        powers = Powers()
        for batch in batches:
            for first, sets in shingle_sets(batch, 3, powers):
                sizes, flat = np.array([len(s) for s in sets]), np.concatenate(sets)
                one = lambda k: _totals(mix(flat ^ mix(np.array([k], dtype=U))), sizes, np.minimum, 0)  # noqa: E731, B023
                sketch = np.stack([mix(mix(one(2 * k + 1)) + one(2 * k + 2)) for k in range(SKETCHES)], axis=1)[sizes > 0].ravel().view(np.int64)
                offsets = np.r_[0, np.cumsum((sizes > 0) * SKETCHES)].astype(np.int32)
                made = [
                    pa.array(sizes.astype(np.int32)),
                    pa.array(_totals(mix(flat), sizes, np.add, 0).view(np.int64)),
                    pa.array(_totals(mix(flat ^ U(0xA5A5A5A5A5A5A5A5)), sizes, np.add, 0).view(np.int64)),
                    pa.ListArray.from_arrays(pa.array(offsets), pa.array(sketch)),
                    pa.array([bitmap(s) for s in sets], pa.binary()),
                    pa.array([s.tobytes() for s in sets], pa.binary()),
                ]
                kept = [batch.column(i).slice(first, len(sets)) for i in range(3)]
                yield pa.RecordBatch.from_arrays([*kept, *made], names=["at", "id", "row", "n", "k1", "k2", "sketch", "bits", "hashes"])
        trim()

    return settle(keys.mapInArrow(build, f"at long, id long, row {dict(keys.dtypes)['row']}, {HASHED}"))


def _sets(batch: pa.RecordBatch, column: int) -> Iterator[np.ndarray]:
    for x in batch.column(column):
        yield np.frombuffer(x.as_buffer(), dtype=U)


def _frequent(classes: DataFrame) -> np.ndarray:
    """Hashes of shingles that more than FREQUENT classes have among their first ones: the SENT most frequent of them.

    Which these are never matters for what links, only for the size of tiles."""

    def rows(batches, last):
        for batch in batches:
            tokens = []
            for h in _sets(batch, 0):
                first = h[: _first(len(h), EXTRA)]
                if last is None:
                    tokens.append(first)
                # Where so many are frequent that the order's first ones were not counted, the others are.
                elif _known(first, last).sum() > len(first) - _first(len(h)):
                    tokens.append(h[len(first) :])
            h, n = np.unique(np.concatenate(tokens), return_counts=True) if tokens else (NONE, np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int32))], names=["h", "n"])
        trim()

    found = None
    for _ in range(2):
        sent = classes.sparkSession.sparkContext.broadcast(found)
        counted = classes.select("hashes").mapInArrow(lambda batches, sent=sent: rows(batches, sent.value), "h long, n int").repartition("h")
        counted = counted.groupBy("h").agg(F.sum("n").alias("n")).where(F.col("n") > FREQUENT)
        more = counted.orderBy(F.desc("n"), "h").limit(SENT).select("h").toArrow().column("h").to_numpy().view(U)
        found = np.sort(more if found is None else np.union1d(found, more))
        sent.destroy()
    return found


def _tokens(classes: DataFrame, frequent: np.ndarray) -> DataFrame:
    """classes: (at, c, hashes). Their prefixes, a row per shingle: token, i (its place), at, n, c, often, and sign.

    sign: parity of all hashes modulo SIGNED, in rows of frequent shingles, whose tiles are large; null in others."""
    sent = classes.sparkSession.sparkContext.broadcast(frequent)

    def build(batches):
        last = sent.value
        for batch in batches:
            at, c = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for a in range(0, batch.num_rows, 500):
                parts, marks, sizes, signs = [], [], [], []
                for h in _sets(batch.slice(a, 500), 2):
                    take, often = _first(len(h)), _known(h, last)
                    parts.append(np.concatenate([h[~often], h[often]])[:take])
                    marks.append(np.arange(take) >= len(h) - int(often.sum()))
                    sign = np.packbits((np.bincount((h % U(SIGNED)).astype(np.int64), minlength=SIGNED) & 1).astype(np.uint8)).tobytes()
                    signs.extend(sign if x else None for x in marks[-1])
                    sizes.append((take, len(h)))
                take, n = np.array(sizes).T
                whose = np.repeat(np.arange(len(take)), take)
                place = np.arange(len(whose)) - np.repeat(np.cumsum(take) - take, take)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate(parts).view(np.int64)), pa.array(place.astype(np.int32)), pa.array(at[a : a + 500][whose]), pa.array(n[whose].astype(np.int32)), pa.array(c[a : a + 500][whose]), pa.array(np.concatenate(marks)), pa.array(signs, pa.binary())],
                    names=["token", "i", "at", "n", "c", "often", "sign"],
                )
        trim()

    return classes.select("at", "c", "hashes").mapInArrow(build, "token long, i int, at long, n int, c long, often boolean, sign binary")


def _split(often: DataFrame) -> DataFrame:
    """Rows of frequent tiles, dealt to blocks: token, part, i, at, n, c, block. Tiles of one group have nothing to compare.

    The blocks of a tile's largest group are numbered first. A part is a pair of blocks, not both of that group; rows of
    one block meet in the part of the block with itself."""
    groups = often.groupBy("token", "c").agg(F.count("*").alias("n")).groupBy("token").agg(F.sum("n").alias("rows"), F.max(F.struct("n", "c")).alias("main"), F.count("*").alias("groups"))
    blocks_ = lambda n: F.ceil(n / F.lit(TILE)).cast("int")
    mixed = groups.where("groups > 1").select("token", F.col("main.c").alias("main"), blocks_(F.col("main.n")).alias("own"), blocks_(F.col("rows") - F.col("main.n")).alias("others"))
    # At most 2 * SENT rows.
    met = often.join(F.broadcast(mixed), "token")
    block = F.when(F.col("c") == F.col("main"), F.pmod(F.xxhash64("at"), F.col("own"))).otherwise(F.col("own") + F.pmod(F.xxhash64("at"), F.col("others"))).cast("int")
    partner = F.when(F.col("c") == F.col("main"), F.sequence(F.col("own"), F.col("own") + F.col("others") - 1)).otherwise(F.sequence(F.lit(0), F.col("own") + F.col("others") - 1))
    met = met.withColumn("block", block).withColumn("partner", F.explode(partner))
    part = F.least("block", "partner").cast("long") * F.lit(1 << 31) + F.greatest("block", "partner")
    return met.select("token", part.alias("part"), "i", "at", "n", "c", "block", "sign")


def _tile_pairs(rows: DataFrame) -> DataFrame:
    """rows: (token, i, at, n, c, often, sign), a class in a tile at place i of its order; pairs (a, b) of one tile that c does not join.

    Up to the first shared shingle the order holds no other, so no more than n - i can be shared. The smaller of a
    pair must have it in its first ninth, so the larger classes of a tile do not meet each other."""

    def met(col: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        """Pairs of whole tiles, which lie one after the other, each in the order of n."""
        token, part, place, at, n, c, block, sign = col
        n = n.astype(np.int64)
        rest, both = (SHARE_NUM + SHARE_DEN) * (n - place), 2 * SHARE_NUM * n
        same = (part >> 31) == (part & 0x7FFFFFFF)
        size, k, left, right, held = len(token), 1, [], [], 0
        # The k-th neighbour in the tile, as long as any tile has one within the size bound.
        alive = np.flatnonzero(rest >= both)
        while len(alive):
            alive = alive[alive + k < size]
            other = alive + k
            alive = alive[(token[alive] == token[other]) & (part[alive] == part[other]) & (2 * rest[alive] >= both[alive] + both[other])]
            other = alive + k
            take = alive[(c[alive] != c[other]) & (same[alive] | (block[alive] != block[other])) & (2 * rest[other] >= both[alive] + both[other])]
            if len(take):
                # Bits in which signatures differ are at most the shingles that only one of the two has.
                apart, whole = np.bitwise_count(sign[take] ^ sign[take + k]).sum(axis=1, dtype=np.int64), n[take] + n[take + k]
                take = take[(SHARE_NUM + SHARE_DEN) * (whole - apart) >= 2 * SHARE_NUM * whole]
            left.append(at[take])
            right.append(at[take + k])
            held += len(take)
            k += 1
            if held and (held > HELD or not len(alive)):
                a, b = np.concatenate(left), np.concatenate(right)
                a, b = np.minimum(a, b), np.maximum(a, b)
                order = np.lexsort((b, a))
                a, b = a[order], b[order]
                new = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]
                yield pa.RecordBatch.from_arrays([pa.array(a[new]), pa.array(b[new])], names=["a", "b"])
                left, right, held = [], [], 0

    def pairs(batches):
        # Tiles come sorted; the last one of a batch may go on in the next.
        kept = None
        for batch in batches:
            if not batch.num_rows:
                continue
            col = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(7)]
            signs = batch.column(7).fill_null(bytes(SIGNED // 8))
            col.append(np.frombuffer(b"".join(signs.to_pylist()), dtype=U).reshape(-1, SIGNED // 64))
            col = col if kept is None else [np.concatenate(x) for x in zip(kept, col, strict=True)]
            open_ = np.searchsorted((col[0][::-1] != col[0][-1]) | (col[1][::-1] != col[1][-1]), True)
            whole = len(col[0]) - int(open_)
            kept = [x[whole:].copy() for x in col]
            if whole:
                yield from met([x[:whole] for x in col])
        if kept is not None:
            yield from met(kept)
        trim()

    none = F.lit(0)
    whole = rows.where("not often").select("token", none.cast("long").alias("part"), "i", "at", "n", "c", none.cast("int").alias("block"), "sign")
    every = whole.unionByName(_split(rows.where("often")))
    return every.repartition("token", "part").sortWithinPartitions("token", "part", "n", "at").mapInArrow(pairs, "a long, b long").distinct()


def _bounded(pairs: DataFrame, hashed: DataFrame) -> DataFrame:
    """The pairs whose bitmaps allow SHARE."""
    side = lambda x: some.select(F.col("at").alias(x), F.col("n").alias(f"n{x}"), F.col("bits").alias(f"bits{x}"))

    def keep(batches):
        for batch in batches:
            na, nb = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            x, y = batch.column(4), batch.column(5)
            mask = [(SHARE_NUM + SHARE_DEN) * (p + q - differing(x[i].as_buffer(), y[i].as_buffer())) >= 2 * SHARE_NUM * (p + q) for i, (p, q) in enumerate(zip(na, nb, strict=True))]
            yield batch.select([0, 1]).filter(pa.array(mask, pa.bool_()))
        trim()

    needed = settle(pairs.select(F.col("a").alias("at")).unionByName(pairs.select(F.col("b").alias("at"))).distinct())
    some = likely(hashed.select("at", "n", "bits"), needed, "at")
    return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "na", "nb", "bitsa", "bitsb").mapInArrow(keep, "a long, b long")


def verified(pairs: DataFrame, hashed: DataFrame) -> DataFrame:
    """Pairs (a, b) of classes that link: bound by bitmaps, then intersection of the arrays of those that are left."""
    left = settle(_bounded(pairs, hashed), after=True)
    needed = settle(left.select(F.col("a").alias("at")).unionByName(left.select(F.col("b").alias("at"))).distinct())
    arrays = settle(likely(hashed.select("at", "hashes"), needed, "at").join(needed, "at", "left_semi"), after=True)
    side = lambda x: arrays.select(F.col("at").alias(x), F.col("hashes").alias(f"hashes{x}"))

    def link(batches):
        for batch in batches:
            mask = []
            for p, q in zip(_sets(batch, 2), _sets(batch, 3), strict=True):
                if len(p) > len(q):
                    p, q = q, p
                both = int(_known(p, q).sum()) if len(p) else 0
                mask.append(both > 0 and SHARE_DEN * both >= SHARE_NUM * (len(p) + len(q) - both))
            yield batch.select([0, 1]).filter(pa.array(mask, pa.bool_()))
        trim()

    out = settle(left.join(side("a"), "a").join(side("b"), "b").select("a", "b", "hashesa", "hashesb").mapInArrow(link, "a long, b long"), after=True)
    discard(left, arrays)
    return out


def _stars(classes: DataFrame, total: int) -> DataFrame:
    """Pairs of classes that agree in a sketch: each with the most typical of its sketch, the one whose sketches most classes have,
    and with one of each handful that the sketch's classes are dealt to, MIXED times, at random: near copies that link with
    many others but not with the typical one are joined through these."""
    keyed = classes.select("at", F.explode("sketch").alias("key"))
    sizes = keyed.groupBy("key").agg(F.count("*").alias("members")).where("members > 1")
    met = settle(join_grouped(keyed, sizes, ["key"], "members", SKETCHES * total).where("members > 1"))
    typical = met.join(met.groupBy("at").agg(F.sum("members").alias("score")), "at")
    centre = typical.groupBy("key").agg(F.max(F.struct("score", (-F.col("at")).alias("at"))).alias("x"), F.count("*").alias("members")).select("key", (-F.col("x.at")).alias("centre"), "members")
    pairs = join_grouped(met.drop("members"), centre, ["key"], "members", SKETCHES * total).where("at <> centre")
    dealt = met.withColumn("salt", F.explode(F.array(*[F.lit(k) for k in range(MIXED)])))
    dealt = dealt.withColumn("hand", F.pmod(F.xxhash64("at", "salt"), F.ceil(F.col("members") / 4)))
    hands = dealt.groupBy("key", "salt", "hand").agg(F.collect_list("at").alias("x")).where(F.size("x") > 1)
    near = hands.select(F.explode("x").alias("at"), F.array_min("x").alias("centre")).where("at <> centre")
    pairs = pairs.select("at", "centre").unionByName(near)
    return pairs.select(F.least("at", "centre").alias("a"), F.greatest("at", "centre").alias("b")).distinct()


def _classes(docs: DataFrame, id_col: str, text_col: str, row: str) -> DataFrame:
    """A row per document: at, id, row, n, best (struct of its group's document that stays: null ids last, then id, then at)."""
    with small_batches(docs.sparkSession):
        return _linked(_hashed(docs, id_col, text_col, row))


def _linked(hashed: DataFrame) -> DataFrame:
    own = F.struct(F.col("id").isNull().alias("none"), F.col("id").alias("id"), F.col("at").alias("at"))
    every = hashed.select("at", "id", "row", "n", "k1", "k2", own.alias("own"))
    full = every.where("n > 0")
    total = every.count()
    classes = settle(full.groupBy("k1", "k2", "n").agg(F.min("own").alias("best"), F.count("*").alias("members")))
    copies = join_grouped(full, classes.where("members > 1"), ["k1", "k2", "n"], "members", total).where("best.at <> at").select("at")
    empty = every.where("n = 0").select("at")
    firsts = without(hashed.withColumn("_at", F.col("at")), settle(copies.unionByName(empty)).withColumnRenamed("at", "_at"), "_at")
    sure = verified(_stars(firsts, total), hashed)
    # Classes that stars have joined learn their group, which grows with the documents and so is never broadcast.
    joined = settle(components(sure).select(F.col("id").alias("at"), F.col("component").alias("c")))
    frequent = _frequent(firsts)
    some, others = parted(firsts.select("at", "hashes"), joined, "at")
    grouped = others.select("at", F.col("at").alias("c"), "hashes").unionByName(some.join(joined.hint("merge"), "at", "left").select("at", F.coalesce("c", "at").alias("c"), "hashes"))
    pairs = settle(_tile_pairs(_tokens(grouped, frequent)), after=True)
    more = verified(pairs, hashed)
    discard(pairs)
    found = settle(components(sure.unionByName(more)))
    found = found.unionByName(found.select(F.col("component").alias("id"), "component").distinct())
    # The group's best document, over its classes; classes without links are their own group.
    met = classes.select("k1", "k2", "n", "members", "best", F.col("best.at").alias("id")).join(found, "id", "left").drop("id")
    groups = met.where("component is not null").groupBy("component").agg(F.min("best").alias("least"), F.count("*").alias("classes"))
    linked = join_grouped(met.where("component is not null"), groups, ["component"], "classes", total).select("k1", "k2", "n", "members", F.col("least").alias("best"))
    named = settle(linked.unionByName(met.where("component is null").select("k1", "k2", "n", "members", "best")))
    rows = join_grouped(full.drop("own"), named, ["k1", "k2", "n"], "members", total)
    out = settle(rows.select("at", "id", "row", "n", "best").unionByName(every.where("n = 0").select("at", "id", "row", "n", F.col("own").alias("best"))), after=True)
    discard(hashed)
    return out


def similarity_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per document: id_col, n_shingles, component_id."""
    return _classes(docs.withColumn(row := fresh(docs), F.lit(None).cast("int")), id_col, text_col, row).select(F.col("id").alias(id_col), F.col("n").cast("long").alias("n_shingles"), F.col("best.id").alias("component_id"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document of each group, the one of smallest id, and all that link with nothing, with all their columns.

    Of rows with one id and one text the first is kept; a row without an id goes where its group has one with an id."""
    told, row = numbered(docs)
    gone = settle(_classes(told, id_col, text_col, row).where("best.at <> at").select(F.col("row").alias(row)))
    return without(told, gone, row)


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_classes(documents(spark, sf_dir))


OP5_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, greatest(len(w) - 5, 0) + 2), lambda i: array_to_string(w[i:i + 4], ' '))) AS g FROM d WHERE len(w) > 0),
h AS (SELECT doc_id, md5_number(g) AS g FROM s),
n AS (SELECT doc_id, count(*) AS n FROM h GROUP BY doc_id),
o AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM h a JOIN h b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT x, y FROM o JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * c >= 80 * (p.n + q.n - c)),
r AS (SELECT doc_id, doc_id AS t FROM d UNION SELECT r.doc_id, l.y FROM r JOIN l ON l.x = r.t)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id FROM d LEFT JOIN n USING (doc_id) JOIN (SELECT doc_id, min(t) AS c FROM r GROUP BY doc_id) m USING (doc_id)
"""
