"""Jaccard join of documents on word shingles with count-vector R-trees.

A document is the set of its distinct five-word shingles; two link when
``100 * common >= percent * union``.  The shingles of a document, hashed into groups, give a vector of
group counts; the sum of coordinate minima of two vectors bounds their overlap from above, and an R-tree
keeps for every node the coordinate maxima (and the range of sizes) below it, so a node whose bound is
too small is left with all its pairs.

Trees are built inside groups of cells, for a tree over a whole corpus would neither fit a task nor prune.
Cells lose no link: under one global order of shingles, two linked documents share one of their first
``n - ceil(t n) + 1`` shingles, so every such shingle is a cell.  The order puts shingles that many
documents hold last (a bounded list of heavy shingles, found by counting all texts), so a common
passage makes no cell; being an order only, the list cannot change results.

1. Copies of one set are linked by a fingerprint; a task sends each set on once.
2. Cells that one document alone holds leave.  A linked pair has a tenth of its size in common among slightly
   longer prefixes, so documents with fewer shared cells than that leave.
3. Cells that hold several components are put together by their smallest document, so that a document's
   counts travel once for each such group.  R-trees of each group propose the pairs of different components whose
   bound reaches the threshold, first by some counts and then by many finer ones.  In the first turns a task
   proposes a forest only (a pair whose two sides it has not tied yet, best bounds first), so a large group of
   near copies gives one pair for each member and is dealt without copying a row; at last all pairs of components that
   are still apart are proposed, large groups dealt into blocks, each pair of blocks a task.
4. Proposed pairs are verified, and components of the verified links are what the next turn starts from.

Sets are compared as 64-bit hashes of their shingles, recomputed from the whole texts.  Null and empty texts have no
shingles and link with nothing; rows without an id link with nothing and have no component; of rows that repeat an id
the smallest text counts; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.llm.components import components
from graphsieve.llm.shingles import mix, overlap, shingle_sets
from graphsieve.llm.util import arrow_map, checkpoint, discard, slices, stored, tidy_worker

#: Bytes of text hashed at once; shingles of a counting window; heavy shingles kept (the closure holds 8 bytes each).
_BUFFER, _WINDOW, MAX_HEAVY = 1 << 19, 1 << 20, 1 << 17
#: Cell rows packed at once by a task, and those of one bucket that a task holds; low bits of a shingle in a cell's key.
_PACKED, _HELD, _LOW = 1 << 20, 1 << 22, 40
LEAF, FAN = 32, 16


def _long(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64))


def fingerprint(s: np.ndarray) -> tuple[int, int]:
    """Two 64-bit sums that name a set."""
    a = mix(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64)
    b = mix(s + np.uint64(0x1234567)).sum(dtype=np.uint64)
    return int(a.view(np.int64)), int(b.view(np.int64))


def prefix_length(n: int, percent: int) -> tuple[int, int]:
    """How many first shingles of a set are cells, and how many of them a linked partner has in common.

    Of a linked pair's common shingles, at least ``percent`` of either size, the first ``k`` stand among the first
    ``n - percent * n + k`` of both; ``k`` is a tenth of the size, and the partner's is at least that of the smallest
    size that can link."""
    k = max(1, n // 10)
    least = -(-percent * n // 100)
    return n - least + k, max(1, min(k, least // 10))


def group_counts(s: np.ndarray) -> np.ndarray:
    """Counts of the set's groups; larger sets have more groups, always a power of two."""
    groups = 1 << min(13, max(3, int(len(s)).bit_length()))
    return np.bincount((s & np.uint64(groups - 1)).astype(np.int64), minlength=groups)


def pack_fine(s: np.ndarray) -> bytes:
    """The set's groups when there are 32 to 64 for each element, as steps of a byte (255: the step goes on)."""
    at = np.sort(s & np.uint64((32 << int(len(s)).bit_length()) - 1)).astype(np.int64)
    step = np.diff(at, prepend=0)
    full = step // 255
    out = np.full(int(full.sum()) + len(s), 255, np.uint8)
    out[np.cumsum(full + 1) - 1] = step % 255
    return out.tobytes()


def unpack_fine(b: bytes) -> np.ndarray:
    steps = np.frombuffer(b, np.uint8)
    return np.cumsum(steps, dtype=np.int64)[steps != 255]


def fine_keys(groups: np.ndarray, size_class: int) -> np.ndarray:
    """Sorted distinct keys whose overlap is the sum of minima of the fine counts, as of a set of ``size_class`` bits."""
    g = np.sort(groups & ((32 << size_class) - 1))
    return (g << 24) | (np.arange(len(g)) - np.searchsorted(g, g))


def fold(v: np.ndarray, groups: int) -> np.ndarray:
    """The same set's counts for fewer groups."""
    return v.reshape(-1, groups).sum(axis=0, dtype=np.int32)


def tree_pairs(left: list[int], right: list[int] | None, size: np.ndarray, fine: list[np.ndarray], comp: np.ndarray, percent: int, kept: dict, forest: bool) -> list[tuple[int, int, float]]:
    """Pairs of different components whose overlap bounds reach the threshold, with the finer bound's share of both
    sizes, between positions ``left`` and ``right`` (``None``: within ``left``).  ``kept`` holds fine keys.  ``forest``:
    a proposed pair ties its components in ``comp``, so no later pair lies within what is tied."""
    least = int(min(size[i] for i in left + (right or []))).bit_length()
    groups = 1 << min(13, max(3, least))

    def keys(i: int) -> np.ndarray:
        if (i, least) not in kept:
            kept[i, least] = fine_keys(fine[i], least)
        return kept[i, least]

    def build(items: list[int]):
        items = sorted(items, key=lambda i: (size[i], i))
        points = np.stack([np.bincount(fine[i] & (groups - 1), minlength=groups) for i in items]).astype(np.int32)
        leaves = [(np.array(items[a : a + LEAF]), points[a : a + LEAF]) for a in range(0, len(items), LEAF)]
        level = [(p.max(axis=0), size[i].min(), size[i].max(), [k]) for k, (i, p) in enumerate(leaves)]
        while len(level) > FAN:
            level = [
                (np.max([x[0] for x in part], axis=0), min(x[1] for x in part), max(x[2] for x in part), part)
                for part in (level[a : a + FAN] for a in range(0, len(level), FAN))
            ]
        return leaves, level

    def near(ub, a, b):  # could sizes a and b with at most ub in common link?
        return (100 + percent) * ub >= percent * (a + b)

    def reachable(hi, lo_n, hi_n, level):
        out = []
        for node in level:
            if 100 * hi_n >= percent * node[1] and 100 * node[2] >= percent * lo_n and near(np.minimum(hi, node[0]).sum(), lo_n, node[1]):
                out += reachable(hi, lo_n, hi_n, node[3]) if isinstance(node[3][0], tuple) else node[3]
        return out

    mine, top = build(left)
    other, other_top = (mine, top) if right is None else build(right)
    found = []
    for k, (items, points) in enumerate(mine):
        for j in reachable(points.max(axis=0), size[items].min(), size[items].max(), other_top):
            if right is None and j < k:
                continue
            theirs, at = other[j]
            if not (comp[items][:, None] != comp[theirs][None, :]).any():
                continue
            bound = np.minimum(points[:, None, :], at[None, :, :]).sum(axis=2)
            a, b = size[items][:, None], size[theirs][None, :]
            ok = near(bound, a, b) & (comp[items][:, None] != comp[theirs][None, :]) & (100 * np.minimum(a, b) >= percent * np.maximum(a, b))
            if right is None and j == k:
                ok = np.triu(ok, 1)
            r, c = np.nonzero(ok)
            if forest:
                best = np.argsort(-(bound / (a + b))[r, c], kind="stable")
                r, c = r[best], c[best]
            for x, y in zip(items[r].tolist(), theirs[c].tolist()):
                if forest and comp[x] == comp[y]:
                    continue
                ub = overlap(keys(x), keys(y))
                if near(ub, size[x], size[y]):
                    found.append((x, y, ub / float(size[x] + size[y])))
                    if forest:
                        comp[comp == comp[x]] = comp[y]
    return found


def pairs_by_size(left: list[int], right: list[int] | None, size: np.ndarray, fine: list[np.ndarray], comp: np.ndarray, percent: int, forest: bool = False) -> list[tuple[int, int, float]]:
    """``tree_pairs`` by size classes (the bits of a size), for trees of one class have useful counts; sizes of classes
    that are no neighbours never link at a threshold of half or more, and below it all are one class."""
    def classes(items):
        out: dict[int, list[int]] = {}
        for i in items:
            out.setdefault(int(size[i]).bit_length() if percent >= 50 else 0, []).append(i)
        return out

    kept: dict = {}
    mine, found = classes(left), []
    theirs = mine if right is None else classes(right)
    for c, items in mine.items():
        for other in (c, c + 1) if right is None else (c - 1, c, c + 1):
            if other in theirs and (right is not None or other != c or len(items) > 1):
                found += tree_pairs(items, None if right is None and other == c else theirs[other], size, fine, comp, percent, kept, forest)
    return found


def _first_pass(rows: DataFrame) -> DataFrame:
    """Kind 0: ``(doc, n, f1, f2)`` of each document; kind 1: ``(shingle, documents of a window that hold it)``."""
    names = ["kind", "a", "n", "f1", "f2"]
    schema = T.StructType([T.StructField(c, T.LongType()) for c in names])

    def run(batches):
        tidy_worker()
        window, held, docs = [], 0, 0

        def counted():
            u, n = np.unique(np.concatenate(window), return_counts=True)
            often = n >= max(8, docs // 64)
            u, n = u[often], n[often]
            zero = np.zeros(len(u), np.int64)
            return pa.RecordBatch.from_arrays([pa.array(zero + 1), _long(u), pa.array(n.astype(np.int64)), pa.array(zero), pa.array(zero)], names=names)

        for batch in batches:
            for part in slices(batch, _BUFFER):
                sets = shingle_sets(part.column(1).to_pylist())
                prints = [fingerprint(s) for s in sets]
                k = len(sets)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.zeros(k, np.int64)), part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([p[0] for p in prints], pa.int64()), pa.array([p[1] for p in prints], pa.int64())], names=names
                )
                window += sets
                docs += k
                held += sum(map(len, sets))
                if held >= _WINDOW:
                    yield counted()
                    window, held, docs = [], 0, 0
        if held:
            yield counted()

    return rows.mapInArrow(run, schema)


def _packed_cells(rows: DataFrame, heavy: np.ndarray, percent: int, bits: int) -> DataFrame:
    """The first shingles of each document, heavy ones last in order, packed by the first ``bits`` of the shingle.

    ``free``: heavy shingles, which many documents hold; they need no look for a second document and are dealt evenly."""
    schema = T.StructType([T.StructField("bucket", T.LongType()), T.StructField("free", T.BooleanType()), T.StructField("keys", T.BinaryType()), T.StructField("docs", T.BinaryType())])

    def packed(keys: np.ndarray, docs: np.ndarray) -> tuple[bytes, bytes]:
        low = np.ascontiguousarray(keys & np.uint64((1 << _LOW) - 1)).view(np.uint8).reshape(-1, 8)[:, : _LOW // 8]
        return low.tobytes(), np.diff(docs, prepend=0).view(np.uint8).reshape(-1, 8).T.tobytes()

    def run(batches):
        tidy_worker()
        sent: set[tuple[int, int]] = set()
        held: list[tuple[np.ndarray, np.ndarray]] = []
        loose: list[tuple[np.ndarray, np.ndarray]] = []

        def flush():
            out = []
            for part, free in ((held, False), (loose, True)):
                if not part:
                    continue
                keys, docs = np.concatenate([p[0] for p in part]), np.concatenate([p[1] for p in part])
                bucket = (keys >> np.uint64(64 - bits)).astype(np.uint32)
                order = np.argsort(bucket, kind="stable")
                bucket, keys, docs = bucket[order], keys[order], docs[order]
                cut = np.concatenate([[0], np.nonzero(np.diff(bucket))[0] + 1, [len(bucket)]]).tolist()
                for lo, hi in zip(cut[:-1], cut[1:]):
                    out.append((int(bucket[lo]), free, *packed(keys[lo:hi], docs[lo:hi])))
                part.clear()
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kind) for i, kind in enumerate((pa.int64(), pa.bool_(), pa.binary(), pa.binary()))], names=schema.fieldNames())

        total = 0
        for batch in batches:
            for part in slices(batch, _BUFFER):
                for doc, s in zip(part.column(0).to_pylist(), shingle_sets(part.column(1).to_pylist())):
                    if not len(s):
                        continue
                    name = fingerprint(s)
                    if name in sent:
                        continue
                    if len(sent) < 1 << 18:
                        sent.add(name)
                    length, _ = prefix_length(len(s), percent)
                    if len(heavy):
                        late = heavy[np.minimum(np.searchsorted(heavy, s), len(heavy) - 1)] == s
                        often = s[late][: max(0, length - int((~late).sum()))]
                        s = s[~late]
                        if len(often):
                            loose.append((often, np.full(len(often), doc, np.int64)))
                    held.append((s[:length].copy(), np.full(min(length, len(s)), doc, np.int64)))
                    total += length
                if total >= _PACKED:
                    yield flush()
                    total = 0
        if held or loose:
            yield flush()

    return rows.mapInArrow(run, schema)


def _shared_cells(packed: DataFrame) -> DataFrame:
    """``(key, doc)`` of cells with two documents or more.  A task holds the rows of one bucket; of a bucket that is too
    large it sends all rows, for one that is alone in its cell does no harm."""
    schema = T.StructType([T.StructField("key", T.LongType()), T.StructField("doc", T.LongType())])

    def unpacked(bucket: int, keys: bytes, docs: bytes) -> tuple[np.ndarray, np.ndarray]:
        wide = _LOW // 8
        k = np.zeros((len(keys) // wide, 8), np.uint8)
        k[:, :wide] = np.frombuffer(keys, np.uint8).reshape(-1, wide)
        step = np.ascontiguousarray(np.frombuffer(docs, np.uint8).reshape(8, -1).T)
        return k.view(np.int64).ravel() | (bucket << _LOW), np.cumsum(step.view(np.int64).ravel())

    def batch_of(keys, docs):
        return pa.RecordBatch.from_arrays([pa.array(keys), pa.array(docs)], names=["key", "doc"])

    def joined(held):
        return np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])

    def run(batches):
        tidy_worker()
        held, rows, at, large = [], 0, None, False

        def shared():
            keys, docs = joined(held)
            if not large:
                order = np.argsort(keys, kind="stable")
                keys, docs = keys[order], docs[order]
                same = keys[1:] == keys[:-1]
                keep = np.concatenate([[False], same]) | np.concatenate([same, [False]])
                keys, docs = keys[keep], docs[keep]
            return batch_of(keys, docs)

        for batch in batches:
            for bucket, free, keys, docs in zip(*(batch.column(i).to_pylist() for i in range(4))):
                if bucket != at:
                    if held:
                        yield shared()
                    held, rows, at, large = [], 0, bucket, False
                one = unpacked(bucket, keys, docs)
                if free:
                    yield batch_of(*one)
                    continue
                held.append(one)
                rows += len(one[0])
                if rows > _HELD:
                    large = True
                    yield shared()
                    held, rows = [], 0
        if held:
            yield shared()

    dealt = packed.repartition(F.when(F.col("free"), F.xxhash64("docs")).otherwise(F.xxhash64("bucket")))
    return dealt.sortWithinPartitions("bucket").mapInArrow(run, schema)


def _promising(cells: DataFrame, each: DataFrame, percent: int) -> DataFrame:
    """The rows of documents with enough shared cells for a partner (``prefix_length``)."""
    need = F.expr(f"greatest(1L, least(greatest(1L, n div 10), (({percent} * n + 99) div 100) div 10))")
    enough = cells.groupBy("doc").agg(F.count("*").alias("m")).join(each, "doc").where(F.col("m") >= need).select("doc")
    return cells.join(enough, "doc", "left_semi").select("key", "doc")


def _verified(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """Pairs ``(a, b)`` that link, by their bound first and then by their sets.  ``texts``: ``(doc, text)``."""
    one = texts.select(F.col("doc").alias("a"), F.col("text").alias("ta"))
    two = texts.select(F.col("doc").alias("b"), F.col("text").alias("tb"))
    schema = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])

    def run(batch: pa.RecordBatch) -> dict:
        keep, b = [], batch.column(1).to_pylist()
        new = [i for i in range(len(b)) if not i or b[i] != b[i - 1]]  # rows of one b follow each other
        right = dict(zip(new, shingle_sets(batch.column(3).take(pa.array(new)).to_pylist())))
        t = w = None
        for i, s in enumerate(shingle_sets(batch.column(2).to_pylist())):
            if i in right:
                t = right.pop(i)
                w = group_counts(t)
            n = len(s) + len(t)
            if 100 * min(len(s), len(t)) < percent * max(len(s), len(t)):
                continue
            v = group_counts(s)
            g = min(len(v), len(w))
            if (100 + percent) * int(np.minimum(fold(v, g), fold(w, g)).sum()) < percent * n:
                continue
            if (100 + percent) * overlap(s, t) >= percent * n:
                keep.append(i)
        take = pa.array(keep, pa.int64())
        return {"a": batch.column(0).take(take), "b": batch.column(1).take(take)}

    return arrow_map(pairs.join(one, "a").join(two, "b").select("a", "b", "ta", "tb"), run, schema, _BUFFER)


def _tree_join(cells: DataFrame, links: DataFrame | None, vectors: DataFrame, percent: int, block_rows: int, task_rows: int, forest: bool, spent: list) -> DataFrame:
    """``(x, score, a, b)``: pairs of different components found by the trees of the cells; ``forest``: each task only
    ties what it holds, and names the best pair of each document ``x``.  ``spent`` gets the tables to delete later."""
    named = cells.withColumn("comp", F.col("doc"))
    if links is not None:
        known = components(links).withColumnRenamed("id", "doc")
        named = cells.join(known, "doc", "left").select("key", "doc", F.coalesce("component", "doc").alias("comp"))
    members = stored(named)
    open_cells = members.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min("doc").alias("first")).where("lo <> hi").select("key", "first")
    groups = stored(members.join(open_cells, "key").select("first", "doc", "comp").distinct())
    spent += [members, groups]
    n_tasks = max(1, groups.count() // task_rows)
    sizes = groups.groupBy("first").agg(F.ceil(F.count("*") / block_rows).alias("blocks"))
    inside = groups.join(sizes, "first").join(vectors, "doc").withColumn("x", F.pmod(F.xxhash64("doc"), F.col("blocks")))
    zero = F.lit(0).cast("long")
    small = inside.where("blocks = 1").select(F.pmod(F.xxhash64("first"), F.lit(n_tasks)).alias("task"), zero.alias("i"), zero.alias("j"), "first", F.lit(0).alias("side"), "doc", "comp", "n", "vec")
    big = inside.where("blocks > 1")
    if forest:
        big = big.withColumn("o", F.col("x"))
    else:
        big = big.withColumn("o", F.explode(F.sequence(zero, F.col("blocks") - 1)))
    dealt = big.select(
        (-1 - F.pmod(F.xxhash64("first"), F.lit(1 << 40))).alias("task"), F.least("x", "o").alias("i"), F.greatest("x", "o").alias("j"), "first", F.when(F.col("x") <= F.col("o"), 0).otherwise(1).alias("side"), "doc", "comp", "n", "vec"
    )
    schema = T.StructType([T.StructField("x", T.LongType()), T.StructField("score", T.DoubleType()), T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])

    def join_cells(group: pa.Table) -> pa.Table:
        group = group.combine_chunks().sort_by([("first", "ascending"), ("doc", "ascending")])
        key, doc, comp, n, side = (group[c].to_numpy() for c in ("first", "doc", "comp", "n", "side"))
        comp = comp.copy()
        fine = [unpack_fine(b) for b in group["vec"].to_pylist()]
        across = int(group["i"][0].as_py()) != int(group["j"][0].as_py())
        cut = np.concatenate([[0], np.nonzero(np.diff(key))[0] + 1, [len(key)]])
        found: dict = {}
        for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist()):
            at = range(lo, hi)
            left = [i for i in at if side[i] == 0] if across else list(at)
            right = [i for i in at if side[i] == 1] if across else None
            if not left or (across and not right):
                continue
            for i, j, score in pairs_by_size(left, right, n, fine, comp, percent, forest):
                row = (score, int(max(doc[i], doc[j])), int(min(doc[i], doc[j])))
                if forest:
                    for x in row[1:]:
                        if x not in found or found[x] < row:
                            found[x] = row
                else:
                    found[row[1:]] = row
        rows = [(k if forest else k[0], *v) for k, v in found.items()]
        return pa.table({name: pa.array([r[c] for r in rows], kind) for c, (name, kind) in enumerate((("x", pa.int64()), ("score", pa.float64()), ("a", pa.int64()), ("b", pa.int64())))})

    return small.unionByName(dealt).groupBy("task", "i", "j").applyInArrow(join_cells, schema)


def _one_text_each(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(doc, text)`` with one row for each id that is not null: the smallest text of rows that repeat an id."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text")).where("doc is not null")
    again = rows.groupBy("doc").agg(F.count("*").alias("m")).where("m > 1").select("doc")
    if again.isEmpty():
        return rows
    again = stored(again)
    smallest = rows.join(again, "doc", "left_semi").groupBy("doc").agg(F.min(F.coalesce("text", F.lit(""))).alias("text"))
    return rows.join(again, "doc", "left_anti").unionByName(smallest)


def jaccard_components(docs: DataFrame, percent: int = 75, id_col: str = "doc_id", text_col: str = "text", block_rows: int = 1024, task_rows: int = 1_500, turns: int = 2) -> DataFrame:
    """``(id, n_shingles, component_id)``: a row for each id, and one for each row without an id.  ``turns``: rounds of
    trees that propose forests before the one that proposes every pair left."""
    rows, spent = _one_text_each(docs, id_col, text_col), []
    first = stored(_first_pass(rows))
    each = first.where("kind = 0").select(F.col("a").alias("doc"), "n", "f1", "f2")
    n_docs = each.count()
    often = first.where("kind = 1").groupBy("a").agg(F.sum("n").alias("n")).where(F.col("n") >= max(32, n_docs // 4096)).orderBy(F.desc("n"), "a").limit(MAX_HEAVY)
    heavy = np.sort(np.array([r["a"] for r in often.select("a").collect()], dtype=np.int64).view(np.uint64))
    same = each.groupBy("f1", "f2", "n").agg(F.min("doc").alias("rep"), F.count("*").alias("m")).where("m > 1 and n > 0")
    copies = each.join(same.select("f1", "f2", "n", "rep"), ["f1", "f2", "n"]).where("doc <> rep").select(F.col("doc").alias("a"), F.col("rep").alias("b"))

    whole = each.agg(F.sum("n")).first()[0] or 0
    bits = min(20, max(11, (whole // (3 * (_HELD >> 2))).bit_length()))
    shared = stored(_shared_cells(_packed_cells(rows, heavy, percent, bits)))
    cells = stored(_promising(shared, each, percent))
    discard(shared)
    texts = stored(rows.join(cells.select("doc").distinct(), "doc", "left_semi"))
    sized = T.StructType([T.StructField("doc", T.LongType()), T.StructField("n", T.LongType()), T.StructField("vec", T.BinaryType())])

    def vector(batch: pa.RecordBatch) -> dict:
        sets = shingle_sets(batch.column(1).to_pylist())
        return {"doc": batch.column(0), "n": [len(s) for s in sets], "vec": [pack_fine(s) for s in sets]}

    vectors = stored(arrow_map(texts.select("doc", "text"), vector, sized, _BUFFER))
    links = None
    for turn in range(turns):
        some = cells.where(F.pmod(F.xxhash64("key"), F.lit(8)) == turn)
        found = _tree_join(some, links, vectors, percent, block_rows, task_rows, True, spent)
        best = found.groupBy("x").agg(F.max(F.struct("score", "a", "b")).alias("z")).select("z.a", "z.b").distinct()
        sure = _verified(best, texts, percent)
        links = checkpoint(sure if links is None else links.unionByName(sure))
    candidates = _tree_join(cells, links, vectors, percent, block_rows, task_rows, False, spent).select("a", "b").distinct()
    more = _verified(candidates, texts, percent)
    final = components((more if links is None else links.unionByName(more)).unionByName(copies))
    for done in (*spent, cells, texts, vectors):  # the components stand in a checkpoint
        discard(done)
    out = each.join(final.withColumnRenamed("id", "doc"), "doc", "left").select(F.col("doc").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("component", "doc").alias("component_id"))
    nameless = docs.where(F.col(id_col).cast("long").isNull()).select(F.lit(None).cast("long").alias("doc"), F.col(text_col).alias("text"))
    return out.unionByName(_first_pass(nameless).where("kind = 0").select(F.col("a").alias(id_col), F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id")))


def keep_first(docs: DataFrame, percent: int = 75) -> DataFrame:
    """``docs`` without the rows whose document is not the smallest of its component; columns as they are."""
    drop = jaccard_components(docs, percent).where("component_id <> doc_id").select(F.col("doc_id").alias("_drop"))
    return docs.join(drop, F.col("doc_id").cast("long") == F.col("_drop"), "left_anti")
