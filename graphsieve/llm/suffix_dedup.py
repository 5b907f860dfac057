"""Removal of repeated byte strings by a distributed merge sort of suffixes.

A byte goes if it lies in a string of ``length`` bytes that also starts earlier (in a smaller id, or in
the same text further left), judged on the input.  Only suffixes at anchors are sorted (``anchors``): equal
windows have their anchor at the same offset, so nothing is lost.

1. Each anchor is sent once with the hash of its first bytes and the hash of everything that its windows
   cover.  In sorted order an equal neighbour means that all its windows were seen before; these ranges are
   done, and each distinct surrounding goes on only if its anchor string has several.  Each task first
   settles its own repeats, so a passage in a third of all texts is small before it is shuffled.  Equality of whole
   surroundings is that of two 64-bit hashes.
2. The suffixes at the anchors left (``length`` bytes, with what stands before them) are sorted by each task
   and sent as front-coded runs.  A receiver merges its runs with a loser tree that carries the common
   prefix with the last suffix put out, so known prefixes are never compared again and the merge yields the
   common-prefix array.  From it and the same array of the texts leftwards, for each window offset, follow the
   classes of equal windows; all but the first of a class are repeats.
3. An anchor string with more than ``group_max`` surroundings would make one receiver unbounded; its windows
   are hashed one by one instead and sorted as plain rows, with the same result.

Null texts count as empty.  Texts shorter than ``length`` keep all bytes.  Rows that repeat id and text each
get the same result; different texts under one id share their removals, clipped to each text.  Null ids take no
part and keep everything.  Other columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.llm.anchors import Hasher, K, find
from graphsieve.llm.shingles import mix
from graphsieve.llm.util import discard, slices, stored, tidy_worker

_BUFFER = 15 << 17
_LONGS = lambda *names: T.StructType([T.StructField(n, T.LongType()) for n in names])


# ---- step 1 ----
def _anchor_rows(docs: DataFrame, length: int) -> DataFrame:
    """``(key, ctx, doc, place)`` of each anchor; ``place`` packs whether the task itself has found the surrounding
    before, the anchor's offset, and the offsets of its last and first window before it."""
    names = ["key", "ctx", "doc", "place"]

    def run(batches):
        tidy_worker()
        for batch in batches:
            for part in slices(batch, _BUFFER):
                raws = [(t or "").encode("utf-8", "surrogatepass") for t in part.column(1).to_pylist()]
                for load in _loads(part.column(0).to_pylist(), raws, length, _BUFFER):
                    whose, offset = (np.array([x[i] for x in load], np.int64) for i in (0, 1))
                    sizes = np.array([len(x[2]) for x in load], np.int64)
                    a, f, z, h = find(np.frombuffer(b"".join(x[2] for x in load), np.uint8), sizes, length)
                    if not len(a):
                        continue
                    ends = np.cumsum(sizes)
                    at = np.searchsorted(ends, a, side="right")
                    doc, shift = whose[at], (offset - (ends - sizes))[at]
                    key, ctx = h.of(a, a + K).view(np.int64), mix(h.of(f, z + length) ^ ((a - f).astype(np.uint64) * np.uint64(977))).view(np.int64)
                    at, f, z = a + shift, f + shift, z + shift
                    order = np.lexsort((at, doc, ctx, key))
                    key, ctx, doc, at, f, z = (x[order] for x in (key, ctx, doc, at, f, z))
                    settled, same = np.zeros(len(key), np.int64), np.zeros(len(key), bool)
                    settled[1:] = (key[1:] == key[:-1]) & (ctx[1:] == ctx[:-1])
                    same[1:] = (settled[1:] == 1) & (doc[1:] == doc[:-1]) & (at[1:] == at[:-1])  # a repeated row
                    place = settled << 62 | at << 16 | (at - z) << 8 | (at - f)
                    yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x[~same])) for x in (key, ctx, doc, place)], names=names)

    return docs.mapInArrow(run, _LONGS(*names))


def _loads(ids: list, raws: list[bytes], length: int, buffer: int):
    """Lists of ``(id, offset, bytes)`` that fit the hash buffer; longer texts come in parts that overlap by
    ``length - 1`` bytes, so every window lies in exactly one part."""
    load, total = [], 0
    for i, raw in zip(ids, raws):
        for lo in range(0, max(1, len(raw) - length + 1), buffer):
            piece = raw[lo : lo + buffer + length - 1]
            if load and total + len(piece) > buffer:
                yield load
                load, total = [], 0
            load.append((i, lo, piece))
            total += len(piece)
    if load:
        yield load


def _frequent_anchors(docs: DataFrame, length: int, share: int = 64, least: int = 64) -> list[int]:
    """Anchor strings with at least a 500th of the anchors in every ``share``-th document by hash (so at most 500).  Only the
    way rows are dealt to tasks depends on them, as range partitioning depends on its sample; results do not."""
    some = _anchor_rows(docs.where(F.pmod(F.xxhash64("doc", F.lit(11)), F.lit(share)) == 0), length).groupBy("key").agg(F.count("*").alias("m"))
    some = stored(some)
    total = some.agg(F.sum("m")).first()[0] or 0
    found = [r["key"] for r in some.where(F.col("m") >= max(least, total / 500)).collect()]
    discard(some)
    return found


def _settle(rows: DataFrame, frequent: list[int]) -> tuple[DataFrame, DataFrame]:
    """Ranges of whole repeats, and the distinct surroundings of anchor strings that have several.

    Rows are dealt by anchor string; those of ``frequent`` strings by their surrounding as well, and then each distinct one goes
    on; rows that a task has already settled are repeats wherever they go, so they are dealt by document."""
    names = ["settled", "key", "doc", "at", "first", "last"]

    def run(batches):
        held = None  # last row; whether its key has several surroundings, else the one that waits for a second
        for batch in batches:
            key, ctx, doc, place = (batch.column(i).to_numpy() for i in range(4))
            settled, at = place >> 62, (place & ((1 << 62) - 1)) >> 16
            f, z = at - (place & 0xFF), at - (place >> 8 & 0xFF)
            if not len(key):
                continue
            same_key, same_ctx, same_place = (np.zeros(len(key), bool) for _ in range(3))
            same_key[1:] = key[1:] == key[:-1]
            same_ctx[1:] = same_key[1:] & (ctx[1:] == ctx[:-1])
            same_place[1:] = same_ctx[1:] & (doc[1:] == doc[:-1]) & (at[1:] == at[:-1])
            if held:
                same_key[0] = key[0] == held[0]
                same_ctx[0] = same_key[0] and ctx[0] == held[1]
                same_place[0] = same_ctx[0] and doc[0] == held[2] and at[0] == held[3]
            repeat = (same_ctx | (settled == 1)) & ~same_place
            fresh = np.nonzero(~same_ctx & (settled == 0))[0]  # first of each surrounding
            sent = [np.array([1]).repeat(repeat.sum()), key[repeat], doc[repeat], at[repeat], f[repeat], z[repeat]]
            waiting = held[5] if held else None  # a first surrounding that has not been sent
            if waiting is not None:
                rows_ = [np.concatenate([[w], c[fresh]]) for w, c in zip(waiting, (key, doc, at, f, z))]
            else:
                rows_ = [c[fresh] for c in (key, doc, at, f, z)]
            k = rows_[0]
            several = np.zeros(len(k), bool)
            if len(k) > 1:
                eq = k[1:] == k[:-1]
                several[1:] |= eq
                several[:-1] |= eq
            open_key = held[4] if held else None  # a key that already has a sent surrounding
            if open_key is not None:
                several |= k == open_key
            if frequent:
                several |= np.isin(k, frequent)
            out = [np.concatenate([s, r]) for s, r in zip(sent, [np.zeros(several.sum(), np.int64), *[c[several] for c in rows_]])]
            if len(out[0]):
                yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in out], names=names)
            last_key = key[-1]
            in_last = np.nonzero(k == last_key)[0]
            if len(in_last) and several[in_last].any():
                open_key, waiting = last_key, None
            elif len(in_last):
                open_key, waiting = None, tuple(c[in_last[-1]] for c in rows_)
            else:
                open_key, waiting = (open_key if open_key == last_key else None), None
            held = (key[-1], ctx[-1], doc[-1], at[-1], open_key, waiting)

    dealt = F.xxhash64("key")
    if frequent:
        dealt = F.when(F.col("key").isin(frequent), F.xxhash64("key", "ctx")).otherwise(dealt)
    dealt = F.when(F.shiftright("place", 62) == 1, F.xxhash64("doc")).otherwise(dealt)
    done = stored(rows.repartition(dealt).sortWithinPartitions("key", "ctx", F.shiftright("place", 62), "doc", "place").mapInArrow(run, _LONGS(*names)))
    return done.where("settled = 1"), done.where("settled = 0")


# ---- step 2: runs and their merge ----
def common(a: bytes, b: bytes, known: int) -> int:
    """Length of the common prefix, of which ``known`` bytes are known."""
    n = min(len(a), len(b))
    if a[known:n] == b[known:n]:
        return n
    lo, hi = known, n
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    return lo


def write_run(rows: list[tuple]) -> bytes:
    """Rows ``(suffix, before, doc, at, nearest, farthest)`` in suffix order as one front-coded run."""
    out, prev = [struct.pack("<I", len(rows))], b""
    for suffix, before, doc, at, near, far in rows:
        n = common(prev, suffix, 0)
        out.append(struct.pack("<BBBqqBB", n, len(suffix) - n, len(before), doc, at, near, far))
        out.append(suffix[n:])
        out.append(before)
        prev = suffix
    return b"".join(out)


def read_run(blob: bytes):
    """``(common prefix with the row before, row)`` in turn."""
    (n,), at, prev = struct.unpack_from("<I", blob), 4, b""
    for _ in range(n):
        shared, size, left, doc, pos, near, far = struct.unpack_from("<BBBqqBB", blob, at)
        at += 21
        suffix = prev[:shared] + blob[at : at + size]
        at += size
        yield shared, (suffix, blob[at : at + left], doc, pos, near, far)
        at += left
        prev = suffix


def merge_runs(blobs: list[bytes]):
    """Rows of all runs in suffix order, each with its common prefix with the one before, by a loser tree.

    Every head knows its common prefix with the last row put out.  Of two heads the one that shares more with
    it comes first and the other's value stays right against the winner; only heads that share the same length
    are compared, from there on."""
    runs = [read_run(b) for b in blobs]
    k = 1
    while k < len(runs):
        k *= 2
    heads: list = [next(r, None) for r in runs] + [None] * (k - len(runs))
    shared = [0] * k
    rows = [h[1] if h else None for h in heads]
    losers = [0] * k

    def play(a: int, b: int) -> tuple[int, int]:
        """(winner, loser)"""
        x, y = rows[a], rows[b]
        if y is None:
            return a, b
        if x is None:
            return b, a
        p, q = shared[a], shared[b]
        if p != q:
            return (a, b) if p > q else (b, a)
        s, t = x[0], y[0]
        n = common(s, t, p)
        if n == len(s) or (n < len(t) and s[n] < t[n]):
            shared[b] = n
            return a, b
        shared[a] = n
        return b, a

    level = list(range(k))
    node = k
    while node > 1:
        node //= 2
        won = []
        for i in range(node):
            w, lost = play(level[2 * i], level[2 * i + 1])
            losers[node + i] = lost
            won.append(w)
        level = won
    best = level[0]
    while rows[best] is not None:
        yield shared[best], rows[best]
        nxt = next(runs[best], None)
        if nxt is None:
            rows[best] = None
        else:
            shared[best], rows[best] = nxt
        at = (best + k) >> 1
        while at:
            best, losers[at] = play(best, losers[at])
            at >>= 1


def repeated_windows(rows: list[tuple], lcp: np.ndarray, length: int) -> list[tuple[int, int]]:
    """Starts ``(doc, start)`` of windows that have an equal window earlier, from rows in suffix order."""
    n = len(rows)
    doc, at, near, far = (np.array([r[c] for r in rows], np.int64) for c in (2, 3, 4, 5))
    before = [r[1] for r in rows]
    order = sorted(range(n), key=before.__getitem__)
    left = np.array([0] + [common(before[order[i - 1]], before[order[i]], 0) for i in range(1, n)])
    back = np.empty(n, np.int64)
    back[order] = np.arange(n)
    rank = np.lexsort((at, doc))
    out = []
    for d in range(int(near.min()), int(far.max()) + 1):
        live = rank[(near[rank] <= d) & (far[rank] >= d)]
        if len(live) < 2:
            continue
        right_class = np.cumsum(lcp < length - d)[live]
        left_class = np.cumsum(left < d)[back[live]]
        _, first = np.unique(right_class * (n + 1) + left_class, return_index=True)
        rest = np.ones(len(live), bool)
        rest[first] = False
        out.append(np.stack([doc[live[rest]], at[live[rest]] - d], axis=1))
    return np.concatenate(out) if out else np.zeros((0, 2), np.int64)


def _spread(texts: DataFrame, length: int) -> DataFrame:
    """Runs ``(part, blob)`` of the asked anchors, and single windows ``(part = -1, h, doc, s)`` of hot ones."""
    schema = T.StructType([T.StructField("part", T.LongType()), T.StructField("blob", T.BinaryType()), T.StructField("h", T.LongType()), T.StructField("doc", T.LongType()), T.StructField("s", T.LongType())])

    def single(hot: list[tuple]):
        h, doc, s = (np.concatenate([x[i] for x in hot]).astype(np.int64) for i in range(3))
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(h), -1)), pa.nulls(len(h), pa.binary()), pa.array(h), pa.array(doc), pa.array(s)], names=schema.fieldNames())

    def send(runs: dict[int, list]):
        parts, blobs = [], []
        for p, rows in runs.items():
            rows.sort()
            parts.append(p)
            blobs.append(write_run(rows))
        none = pa.nulls(len(parts), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(parts, pa.int64()), pa.array(blobs, pa.binary()), none, none, none], names=schema.fieldNames())

    def run(batches):
        tidy_worker()
        runs: dict[int, list] = {}
        held = 0
        for batch in batches:
            for part in slices(batch, _BUFFER):
                hot: list[tuple] = []
                for doc, text, asked in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), part.column(2).to_pylist()):
                    raw = (text or "").encode("utf-8", "surrogatepass")
                    for a in asked:
                        at, first, last, to = a["at"], a["first"], a["last"], a["part"]
                        if last + length > len(raw):
                            continue  # of another text under the same id
                        if to >= 0:
                            runs.setdefault(to, []).append((raw[at : last + length], raw[first:at][::-1], doc, at, at - last, at - first))
                            held += 1
                        else:
                            own = Hasher(np.frombuffer(raw[first : last + length], np.uint8))  # hashes do not depend on the place
                            s = np.arange(last - first + 1)
                            hot.append((own.of(s, s + length).view(np.int64), np.full(len(s), doc), s + first))
                            if len(hot) >= 4096:
                                yield single(hot)
                                hot = []
                if hot:
                    yield single(hot)
                if held >= 100_000:
                    yield send(runs)
                    runs, held = {}, 0
        if runs:
            yield send(runs)

    return texts.mapInArrow(run, schema)


RANGES = _LONGS("doc", "lo", "hi")


def removed_ranges(docs: DataFrame, length: int = 100, group_max: int = 16_384, part_rows: int = 40_000) -> DataFrame:
    """Byte ranges ``(doc, lo, hi)`` that go; ranges may overlap.  ``docs``: ``(doc long, text)``."""
    if not K < length < 250:
        raise ValueError("length must lie between the anchor's bytes and 250")
    rows = docs.where("doc is not null")
    whole, reps = _settle(_anchor_rows(rows, length), _frequent_anchors(rows, length))
    n = reps.count()
    parts = max(1, n // part_rows)
    counted = reps.groupBy("key").agg(F.count("*").alias("m")).where(F.col("m") > group_max).select(F.col("key").alias("hot_key"))
    asked = reps.join(counted, F.col("key") == F.col("hot_key"), "left").select(
        F.col("doc").alias("d"), F.struct("at", "first", "last", F.when(F.col("hot_key").isNotNull(), F.lit(-1).cast("long")).otherwise(F.pmod(F.xxhash64("key"), F.lit(parts))).alias("part")).alias("x")
    )
    need = asked.groupBy("d").agg(F.collect_list("x").alias("asked"))
    texts = rows.join(need, F.col("doc") == F.col("d")).select("doc", "text", "asked")
    sent = stored(_spread(texts, length))

    def merge(group: pa.Table) -> pa.Table:
        got = list(merge_runs(group["blob"].to_pylist()))
        # the same place twice comes from a repeated row
        lcp, out, last = [], [], {}
        floor = 1 << 30
        for shared, row in got:
            floor = min(floor, shared)
            if last.get(row[2:]) == row[0]:
                continue
            last[row[2:]] = row[0]
            lcp.append(floor)
            out.append(row)
            floor = 1 << 30
        found = repeated_windows(out, np.array(lcp), length)
        return pa.table({"doc": found[:, 0], "lo": found[:, 1], "hi": found[:, 1] + length})

    def windows(batches):
        h0 = d0 = s0 = None
        for batch in batches:
            h, d, s = (batch.column(i).to_numpy() for i in range(3))
            if not len(h):
                continue
            again, place = np.zeros(len(h), bool), np.zeros(len(h), bool)
            again[1:] = h[1:] == h[:-1]
            place[1:] = again[1:] & (d[1:] == d[:-1]) & (s[1:] == s[:-1])
            if h0 is not None:
                again[0] = h[0] == h0
                place[0] = again[0] and d[0] == d0 and s[0] == s0
            h0, d0, s0 = h[-1], d[-1], s[-1]
            keep = again & ~place
            yield pa.RecordBatch.from_arrays([pa.array(d[keep]), pa.array(s[keep]), pa.array(s[keep] + length)], names=["doc", "lo", "hi"])

    merged = sent.where("part >= 0").select("part", "blob").groupBy("part").applyInArrow(merge, RANGES)
    singles = sent.where("part = -1").select("h", "doc", "s").repartition("h").sortWithinPartitions("h", "doc", "s").mapInArrow(windows, RANGES)
    return whole.select("doc", F.col("first").alias("lo"), (F.col("last") + length).alias("hi")).unionByName(merged).unionByName(singles)


def spans(lo: np.ndarray, hi: np.ndarray, n: int) -> list[tuple[int, int]]:
    """Maximal removed runs, clipped to ``n`` bytes."""
    if not len(lo):
        return []
    order = np.argsort(lo, kind="stable")
    lo, hi = np.minimum(lo[order], n), np.minimum(np.maximum.accumulate(hi[order]), n)
    new = np.concatenate([[True], lo[1:] > hi[:-1]])
    first = lo[new]
    last = hi[np.concatenate([np.nonzero(new)[0][1:] - 1, [len(hi) - 1]])]
    return [(a, b) for a, b in zip(first.tolist(), last.tolist()) if b > a]


def _with_ranges(docs: DataFrame, ranges: DataFrame) -> DataFrame:
    each = ranges.groupBy("doc").agg(F.collect_list("lo").alias("_lo"), F.collect_list("hi").alias("_hi")).withColumnRenamed("doc", "_doc")
    return docs.join(each, F.col("doc_id").cast("long") == F.col("_doc"), "left").drop("_doc")


def dedup_digest(docs: DataFrame, length: int = 100) -> DataFrame:
    """``(doc_id, n_bytes, n_removed, n_spans, kept_sha256)`` of every row."""
    rows = docs.selectExpr("cast(doc_id as long) doc", "text")
    joined = _with_ranges(rows.withColumnRenamed("doc", "doc_id"), removed_ranges(rows, length)).select("doc_id", "text", "_lo", "_hi")
    schema = T.StructType([*(T.StructField(c, T.LongType()) for c in ("doc_id", "n_bytes", "n_removed", "n_spans")), T.StructField("kept_sha256", T.StringType())])

    def run(batches):
        for batch in batches:
            for part in slices(batch, _BUFFER):
                out = []
                for doc, text, lo, hi in zip(*(part.column(i).to_pylist() for i in range(4))):
                    raw = (text or "").encode("utf-8", "surrogatepass")
                    gone = spans(np.array(lo or [], np.int64), np.array(hi or [], np.int64), len(raw))
                    out.append((doc, len(raw), sum(b - a for a, b in gone), len(gone), hashlib.sha256(cut(raw, gone)).hexdigest()))
                yield pa.RecordBatch.from_arrays([pa.array(c) if i == 4 else pa.array(c, pa.int64()) for i, c in enumerate(map(list, zip(*out)))], names=schema.fieldNames())

    return joined.mapInArrow(run, schema)


def cut(raw: bytes, gone: list[tuple[int, int]]) -> bytes:
    out, at = [], 0
    for a, b in gone:
        out.append(raw[at:a])
        at = b
    return b"".join([*out, raw[at:]])


def remove_repeats(docs: DataFrame, length: int = 100) -> DataFrame:
    """``docs`` with repeated strings cut out of ``text``; a character goes only if all its bytes go, so texts
    stay valid.  Columns stay as they are, ``n_chars`` follows the new text."""
    ranges = removed_ranges(docs.selectExpr("cast(doc_id as long) doc", "text"), length)
    joined = _with_ranges(docs, ranges)
    schema, names, text_at = docs.schema, docs.columns, docs.columns.index("text")
    n_at = docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def run(batches):
        for batch in batches:
            for part in slices(batch, _BUFFER):
                cols = [part.column(i) for i in range(len(names))]
                lo, hi = part.column(part.num_columns - 2).to_pylist(), part.column(part.num_columns - 1).to_pylist()
                texts = cols[text_at].to_pylist()
                for i, text in enumerate(texts):
                    if text and lo[i]:
                        raw = text.encode("utf-8", "surrogatepass")
                        gone = []
                        for a, b in spans(np.array(lo[i], np.int64), np.array(hi[i], np.int64), len(raw)):
                            while a < b and raw[a] & 0xC0 == 0x80:
                                a += 1
                            while b > a and b < len(raw) and raw[b] & 0xC0 == 0x80:
                                b -= 1
                            gone.append((a, b))
                        texts[i] = cut(raw, gone).decode("utf-8", "surrogatepass")
                cols[text_at] = pa.array(texts, pa.string())
                if n_at is not None:
                    old = cols[n_at].to_pylist()
                    cols[n_at] = pa.array([len(t) if t is not None and lo[i] else o for i, (t, o) in enumerate(zip(texts, old))], cols[n_at].type)
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return joined.select(*docs.columns, "_lo", "_hi").mapInArrow(run, schema)
