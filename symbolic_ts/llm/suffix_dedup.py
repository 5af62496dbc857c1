"""Removal of repeated passages: every byte under a string of LENGTH bytes that also starts earlier goes.

Prefix doubling ranks positions by ever longer strings and lets go of positions whose rank is unique. Over every byte of
a corpus that is a sort of all bytes for each doubling (prefix_doubling(), for small tables), so here the positions are anchors:

1. Of the grams of GRAM bytes in a string of LENGTH bytes, the one of least hash is its anchor. Equal strings have
   equal anchors at equal places, so strings need comparing only where anchors agree. An anchor stands for a run of
   consecutive strings. Spark sorts (rank of the gram, rank of the whole run, id, place); ranks are hashes, so they need no
   renumbering. Anchors whose gram is unique leave; of equal pairs all but the first are repeats, whole.
2. Where one gram has different runs, the first of each go on: Spark sorts their strings by rank at LENGTH bytes,
   and of equal ones all but the first are repeats.

Sorted rows are read as a stream; a task holds one batch and the last row before it, however many rows a gram has. A block of
texts removes its own repeats before anything is shuffled, so a passage that a third of all texts hold sends a
row per block. A gram with many different runs in a block sends those on to the strings, with one row that says so.
Rank pairs and strings are compared by 128 bits of two hashes each.

Defined cases: null is the empty text; texts shorter than LENGTH lose nothing; a very long text is a block of its own; rows are
told apart by their place, so of repeated rows, and of rows that share an id, the one read later is the later one; rows without an
id are later than all others; an empty table gives an empty result; other columns, whatever their names, are not looked at.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bytescan import Powers, Rolling, blocks, columns, mix, trim
from .work import documents, likely, numbered, parted, release, settle

U = np.uint64
LENGTH, GRAM = 100, 32
#: A gram with so many different runs in one block skips round two.
MANY = 16
#: Kinds of rows: an anchor that has to meet others; a repeat; a run to be ranked string by string.
MEET, REPEAT, STRINGS = 0, 1, 2
#: deal is the gram's hash where anchors meet. run and span pack small numbers: first, strings and kind; s and e.
ANCHORS = {"deal": "long", "whole": "long", "id": "long", "row": "long", "run": "long"}
MET = {"row": "long", "first": "int", "last": "int", "kind": "int"}
SPANS = {"deal": "long", "other": "long", "id": "long", "row": "long", "span": "long"}
#: Stands for a null id, after all others.
LAST = 2**63 - 1


def _ddl(schema: dict) -> str:
    return ", ".join(f"{k} {v}" for k, v in schema.items())


def _batch(schema: dict, **cols) -> pa.RecordBatch:
    kinds = {"long": np.int64, "int": np.int32}
    return pa.RecordBatch.from_arrays([pa.array(cols[k].view(np.int64).astype(kinds[v]) if cols[k].dtype == U else cols[k].astype(kinds[v])) for k, v in schema.items()], names=list(schema))


def _anchors(block: np.ndarray, cuts: np.ndarray, rolling: Rolling, length: int, gram: int):
    """(at, first, last) of each anchor, as places in the block; its strings start from first to last."""
    n, width, none = len(block), length - gram + 1, (np.zeros(0, np.int64),) * 3
    if n < length:
        return none
    bits = U(n.bit_length())
    hashes = rolling.each(gram)
    key = (hashes >> bits << bits) | np.arange(len(hashes), dtype=U)
    # Least key over each window of width grams: running minima of blocks of that width, from both ends.
    padded = np.full(-(-len(key) // width) * width, np.iinfo(U).max, dtype=U)
    padded[: len(key)] = key
    tiles = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(tiles, axis=1).ravel()
    behind = np.minimum.accumulate(tiles[:, ::-1], axis=1)[:, ::-1].ravel()
    best = (np.minimum(behind[: n - length + 1], ahead[width - 1 : width + n - length]) & ((U(1) << bits) - U(1))).astype(np.int64)
    end = np.repeat(cuts[1:], np.diff(cuts))[: len(best)]
    p = np.flatnonzero(np.arange(length, length + len(best)) <= end)
    if not len(p):
        return none
    a = best[p]
    new = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (p[1:] != p[:-1] + 1)])
    return a[new], p[new], p[np.r_[new[1:] - 1, len(p) - 1]]


def _later(*keys: np.ndarray) -> np.ndarray:
    """Whether a row before has the same keys."""
    if not len(keys[0]):
        return np.zeros(0, bool)
    order = np.lexsort(keys[::-1]) if len(keys) > 1 else np.argsort(keys[0], kind="stable")
    same = np.ones(len(order) - 1, dtype=bool)
    for k in keys:
        s = k[order]
        same &= s[1:] == s[:-1]
    out = np.empty(len(order), dtype=bool)
    out[order] = np.r_[False, same]
    return out


def _run(first: np.ndarray, strings: np.ndarray, kind: np.ndarray) -> np.ndarray:
    return first << 18 | strings << 2 | kind


def _each_block(batch: pa.RecordBatch, powers: Powers):
    """(rolling, block, cuts, ids, rows, first row) of blocks of the batch's texts, which are column 2."""
    ids, rows = (batch.column(i).fill_null(LAST).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 1))
    data, offsets = columns(batch, 2)
    for a, b in blocks(offsets):
        lo = int(offsets[a])
        block, cuts = data[lo : int(offsets[b])], (offsets[a : b + 1] - lo).astype(np.int64)
        yield Rolling(block, powers), block, cuts, ids[a:b], rows[a:b], a


def _scan(docs: DataFrame, length: int, gram: int) -> DataFrame:
    def build(batches):
        powers = Powers()
        for batch in batches:
            for rolling, block, cuts, ids, rows, _ in _each_block(batch, powers):
                at, first, last = _anchors(block, cuts, rolling, length, gram)
                doc = np.searchsorted(cuts[1:], at, side="right")
                order = np.lexsort((at, rows[doc], ids[doc]))
                at, first, last, doc = at[order], first[order], last[order], doc[order]
                g = rolling.of(at, at + gram)
                whole = mix(rolling.of(first, last + length) + (at - first).astype(U) * U(0x9E37))
                again = _later(g, whole)
                kind = np.where(again, REPEAT, MEET)
                open_ = np.flatnonzero(~again)
                _, of, n = np.unique(g[open_], return_inverse=True, return_counts=True)
                kind[open_[n[of] >= MANY]] = STRINGS
                deal = np.where(kind == MEET, g, mix(rows[doc].view(U)))
                out = {"deal": deal, "whole": whole, "id": ids[doc], "row": rows[doc], "run": _run(first - cuts[doc], last - first + 1, kind)}
                yield _batch(ANCHORS, **out)
                if (n >= MANY).any():
                    # One row for each such gram, of an empty run, brings round two to send the others on as well.
                    _, one = np.unique(g[open_[n[of] >= MANY]], return_index=True)
                    one = open_[n[of] >= MANY][one]
                    told = {k: v[one] for k, v in out.items()} | {"deal": g[one], "run": np.full(len(one), MEET), "whole": mix(g[one])}
                    yield _batch(ANCHORS, **told)
        trim()

    return docs.mapInArrow(build, _ddl(ANCHORS))


def _arrays(batch: pa.RecordBatch, schema: dict) -> dict:
    return {k: batch.column(i).to_numpy() for i, k in enumerate(schema)}


def _meet(anchors: DataFrame) -> DataFrame:
    """Repeats, and the runs that have to be ranked string by string."""

    def meet(batches):
        # The last gram so far: its first row if its runs are all equal yet, else any row of it, which is done.
        kept, done = None, True
        for batch in batches:
            if not batch.num_rows:
                continue
            col = _arrays(batch, ANCHORS)
            loose = (col["run"] & 3) != MEET
            some, passed = {k: v[~loose] for k, v in col.items()}, {k: v[loose] for k, v in col.items()}
            kinds, told = [passed["run"] & 3], [passed]
            if len(some["deal"]):
                x = some if kept is None else {k: np.r_[kept[k], some[k]] for k in ANCHORS}
                gram = np.r_[True, x["deal"][1:] != x["deal"][:-1]]
                pair = gram | np.r_[True, x["whole"][1:] != x["whole"][:-1]]
                first = np.flatnonzero(gram)
                mixed = np.add.reduceat(pair.astype(np.int64), first) > 1
                kind = np.where(pair, STRINGS, REPEAT)
                kind[first] = np.where(mixed, STRINGS, MEET)
                if kept is not None and done:
                    # Only the rows after it count, and as its gram has different runs, or none that is first, they are sure.
                    kind[0] = MEET
                told.append(x)
                kinds.append(kind)
                last = first[-1]
                open_ = not mixed[-1] and not (last == 0 and kept is not None and done)
                at = last if open_ else len(gram) - 1
                kept, done = {k: v[at : at + 1].copy() for k, v in x.items()}, not open_
            col = {k: np.concatenate([t[k] for t in told]) for k in ANCHORS}
            kind, count, start = np.concatenate(kinds), (col["run"] >> 2) & 0xFFFF, col["run"] >> 18
            keep = (kind != MEET) & (count > 0)
            yield _batch(MET, row=col["row"][keep], first=start[keep], last=(start + count - 1)[keep], kind=kind[keep])

    order = [F.col("deal"), F.col("whole"), F.col("id"), F.col("row"), F.expr("shiftright(run, 18)")]
    return anchors.repartition("deal").sortWithinPartitions(*order).mapInArrow(meet, _ddl(MET))


def _strings(asked: DataFrame, length: int) -> DataFrame:
    """asked: id, row, text, runs (bytes of pairs of int32: first, last). Repeats among their strings, as spans.

    In the answer's shuffle a string that its block has first is dealt by its hash, and one that it has again is a span."""

    def build(batches):
        powers = Powers()
        for batch in batches:
            runs = batch.column(3)
            for rolling, block, cuts, ids, rows, a in _each_block(batch, powers):
                at, doc = [], []
                for i in range(len(ids)):
                    for first, last in np.frombuffer(runs[a + i].as_buffer(), dtype=np.int32).reshape(-1, 2):
                        at.append(np.arange(first, last + 1, dtype=np.int64) + cuts[i])
                        doc.append(np.full(last + 1 - first, i))
                if not at:
                    continue
                at, doc = np.concatenate(at), np.concatenate(doc)
                order = np.lexsort((at, rows[doc], ids[doc]))
                at, doc = at[order], doc[order]
                h, other = rolling.of(at, at + length), Rolling(block, powers, 1).of(at, at + length)
                again = _later(h, other)
                s = at - cuts[doc]
                yield _batch(SPANS, deal=h[~again], other=other[~again], id=ids[doc][~again], row=rows[doc][~again], span=s[~again])
                s, e, own = _merged(doc[again], s[again], s[again] + length)
                yield _batch(SPANS, deal=mix(rows[own].view(U)), other=rows[own], id=ids[own], row=rows[own], span=e << 31 | s)
        trim()

    def meet(batches):
        before = (0, 0, False)
        for batch in batches:
            if not batch.num_rows:
                continue
            col = _arrays(batch, SPANS)
            start, stop = col["span"] & 0x7FFFFFFF, col["span"] >> 31
            open_, done = np.flatnonzero(stop == 0), np.flatnonzero(stop > 0)
            again = np.zeros(0, bool)
            if len(open_):
                h, other = col["deal"][open_], col["other"][open_]
                again = np.r_[before == (int(h[0]), int(other[0]), True), (h[1:] == h[:-1]) & (other[1:] == other[:-1])]
                before = (int(h[-1]), int(other[-1]), True)
            later = open_[again]
            s, e, rows = _merged(np.r_[col["row"][done], col["row"][later]], np.r_[start[done], start[later]], np.r_[stop[done], start[later] + length])
            yield pa.RecordBatch.from_arrays([pa.array(rows), pa.array(s.astype(np.int32)), pa.array(e.astype(np.int32))], names=["row", "s", "e"])

    order = ["deal", "other", "id", "row", "span"]
    return asked.mapInArrow(build, _ddl(SPANS)).repartition("deal").sortWithinPartitions(*order).mapInArrow(meet, "row long, s int, e int")


def _merged(own: np.ndarray, s: np.ndarray, e: np.ndarray):
    """Spans of each owner joined where they touch: s, e, owner."""
    if not len(own):
        return s, e, own
    order = np.lexsort((s, own))
    own, s, e = own[order], s[order].astype(np.int64), e[order].astype(np.int64)
    # Owners set apart by more than any text's length, so that one running maximum serves all.
    rank = np.cumsum(np.r_[0, own[1:] != own[:-1]]) * (int(e.max()) + 2)
    reach = np.maximum.accumulate(e + rank)
    new = np.flatnonzero(np.r_[True, s[1:] + rank[1:] > reach[:-1]])
    stop = np.r_[new[1:] - 1, len(own) - 1]
    return s[new], reach[stop] - rank[stop], own[new]


def _packed(spans: DataFrame, s: str, e: str, out: str) -> DataFrame:
    """A row per text: its pairs of s and e as bytes of int32, in no order."""

    def pack(batches):
        for batch in batches:
            a, b = batch.column(1), batch.column(2)
            packed = [np.stack([x.values.to_numpy(), y.values.to_numpy()], axis=1).astype(np.int32).tobytes() for x, y in zip(a, b, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(packed, pa.binary())], names=["row", out])

    return spans.groupBy("row").agg(F.collect_list(F.struct(s, e)).alias("x")).select("row", F.col("x")[s].alias("s"), F.col("x")[e].alias("e")).mapInArrow(pack, f"row long, {out} binary")


def repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """docs: id, row, text (binary). Spans (row, s, e) of bytes under strings that earlier ones equal; they may overlap."""
    met = settle(_meet(_scan(docs, length, gram)), after=True)
    some = met.where(f"kind = {STRINGS}")
    runs = _packed(some, "first", "last", "runs")
    strings = settle(_strings(likely(docs, some, "row").join(runs, "row").select("id", "row", "text", "runs"), length), after=True)
    del runs
    release(docs.sparkSession)
    return met.where(f"kind = {REPEAT}").select("row", F.col("first").alias("s"), (F.col("last") + length).alias("e")).unionByName(strings)


def remove_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per text: id_col, n_bytes, n_removed, n_spans, kept (the bytes that stay)."""
    told, row = numbered(docs)
    told = told.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(row).alias("row"), F.col(f"`{text_col}`").cast("string").cast("binary").alias("text"))
    found = repeats(told, length, gram)
    spans = _packed(found, "s", "e", "spans")

    def cut(batches):
        for batch in batches:
            out = {"n_bytes": [], "n_removed": [], "n_spans": [], "kept": []}
            texts, found = batch.column(1), batch.column(2)
            for i in range(batch.num_rows):
                text, x = texts[i].as_py() or b"", found[i].as_py()
                parts, gone, n, at = [], 0, 0, 0
                if x:
                    pairs = np.frombuffer(x, dtype=np.int32).reshape(-1, 2)
                    s, e, _ = _merged(np.zeros(len(pairs), np.int64), pairs[:, 0], pairs[:, 1])
                    n = len(s)
                    for a, b in zip(s.tolist(), e.tolist(), strict=True):
                        parts.append(text[at:a])
                        gone, at = gone + b - a, b
                parts.append(text[at:])
                for k, v in (("n_bytes", len(text)), ("n_removed", gone), ("n_spans", n), ("kept", b"".join(parts))):
                    out[k].append(v)
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(out[k], pa.int64()) for k in ("n_bytes", "n_removed", "n_spans")], pa.array(out["kept"], pa.binary())], names=["id", *out])

    # Texts without a repeat need not move to meet their spans.
    some, others = parted(told, found, "row")
    whole = others.select("id", "text", F.lit(None).cast("binary").alias("spans"))
    rows = some.join(spans, "row", "left").select("id", "text", "spans").unionByName(whole)
    return rows.mapInArrow(cut, "id long, n_bytes long, n_removed long, n_spans long, kept binary").withColumnRenamed("id", id_col)


def prefix_doubling(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, at) of every string of length bytes that also starts earlier, by plain doubling: a sort of all ranks a round.

    A round pairs each position's rank with that of the position an offset on and ranks the pairs anew; positions whose
    rank is unique leave. The last offset makes the ranked strings length bytes exactly."""
    bytes_ = F.transform(F.sequence(F.lit(1), F.octet_length("text"), F.lit(1)), lambda i: F.conv(F.hex(F.substring("text", i, 1)), 16, 10).cast("long"))
    text = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).cast("binary").alias("text")).where(F.octet_length("text") >= length)
    ranks = settle(text.select("id", F.posexplode(bytes_).alias("at", "rank")))
    span = 1
    while span < length:
        step = min(span, length - span)
        ahead = ranks.select("id", (F.col("at") - step).alias("at"), F.col("rank").alias("next"))
        pairs = ranks.join(ahead, ["id", "at"])
        count = F.count("*").over(Window.partitionBy("rank", "next"))
        ranked = pairs.withColumn("n", count).where("n > 1").select("id", "at", F.xxhash64("rank", "next").alias("rank"))
        ranks, span = settle(ranked), span + step
    first = F.row_number().over(Window.partitionBy("rank").orderBy("id", "at"))
    return ranks.withColumn("k", first).where("k > 1").select("id", "at")


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir)).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
