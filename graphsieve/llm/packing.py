"""Packing of token streams into windows by multiway number differencing.

Documents are taken in blocks of about ``block_windows`` windows.  Whole windows are cut from long
documents; what is left is cut into pieces of at most ``piece_tokens``, and the pieces of a block are
spread over ``k`` windows by Karmarkar-Karp differencing: every partial partition is a vector of ``k``
loads, the two with the largest imbalance are merged, the largest load of one onto the smallest of the
other, until one partition is left.  ``k`` starts at the smallest count that could hold the block and
rises while any window exceeds the capacity.  Blocks are independent, so nothing is shuffled and memory
is bounded by a block (or one document).

Null and empty texts consist of the closing id alone.  Repeated rows are packed each for itself.  A
window's number holds the partition in its upper bits, so numbers are unique without coordination.
"""

from __future__ import annotations

import heapq
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from graphsieve.llm.bpe import codec
from graphsieve.llm.util import partition_id, slices

#: Bytes of text encoded at once; code points, words and ids take some thirty times as much.
_BUFFER = 2 << 20
SCHEMA = T.StructType([T.StructField(n, T.LongType()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])


def difference(sizes: list[int], k: int) -> list[list[int]]:
    """Items of each of ``k`` windows, near-equal in load, by multiway differencing."""
    if k == 1:
        return [list(range(len(sizes)))]
    kids: list[tuple[int, int]] = [(0, 0)] * (len(sizes) + 1)  # node 0: nothing; 1..n: items; above: unions
    heap: list = []
    for i, s in enumerate(sizes):
        heap.append((-s, i, np.array([s]), np.array([i + 1])))  # loads and nodes, largest first; missing slots are empty
    heapq.heapify(heap)
    tick = len(sizes)
    while len(heap) > 1:
        _, _, la, na = heapq.heappop(heap)
        _, _, lb, nb = heapq.heappop(heap)
        if len(la) + len(lb) <= k:
            loads, nodes = np.concatenate([la, lb]), np.concatenate([na, nb])
        else:
            loads, nodes = np.zeros(k, dtype=np.int64), np.zeros(k, dtype=np.int64)
            loads[: len(la)], nodes[: len(la)] = la, na
            at = slice(k - len(lb), k)
            both = np.nonzero(nodes[at])[0]
            fresh = nb[::-1].copy()
            for j in both:
                kids.append((int(nodes[k - len(lb) + j]), int(fresh[j])))
                fresh[j] = len(kids) - 1
            loads[at] += lb[::-1]
            nodes[at] = fresh
        order = np.argsort(-loads, kind="stable")
        loads, nodes = loads[order], nodes[order]
        spread = loads[0] - (loads[-1] if len(loads) == k else 0)
        if len(loads) == k and loads[-1] > 0:
            loads = loads - loads[-1]  # only differences matter from here on
        tick += 1
        heapq.heappush(heap, (-int(spread), tick, loads, nodes))
    out: list[list[int]] = []
    for node in heap[0][3].tolist() if heap else []:
        stack, items = [node], []
        while stack:
            x = stack.pop()
            if 0 < x <= len(sizes):
                items.append(x - 1)
            elif x:
                stack += kids[x]
        out.append(sorted(items))
    return out + [[] for _ in range(k - len(out))]


def windows(sizes: list[int], capacity: int) -> list[list[int]]:
    """Windows of at most ``capacity``; the count rises until differencing fits."""
    if not sizes:
        return []
    total, k = sum(sizes), max(1, -(-sum(sizes) // capacity))
    while True:
        got = difference(sizes, k)
        worst = max(sum(sizes[i] for i in w) for w in got)
        if worst <= capacity:
            return [w for w in got if w]
        k += max(1, (worst - capacity) * k // (2 * capacity))
        if k > max(len(sizes), total):
            return [[i] for i in range(len(sizes))]


def pack_block(lengths: list[int], capacity: int, piece_tokens: int) -> list[list[tuple[int, int, int]]]:
    """Windows of ``(document, start, length)``; every token lies in exactly one piece."""
    full, pieces = [], []
    for d, n in enumerate(lengths):
        at = 0
        while n - at >= capacity:
            full.append([(d, at, capacity)])
            at += capacity
        while at < n:
            size = min(piece_tokens, n - at)
            pieces.append((d, at, size))
            at += size
    return full + [[pieces[i] for i in w] for w in windows([p[2] for p in pieces], capacity)]


def pack_documents(docs: DataFrame, file: str, capacity: int = 2048, eos: int = 1, block_windows: int = 256, piece_tokens: int = 256) -> DataFrame:
    """One row per piece: where it starts in its document and where it lies in its window."""

    def run(batches):
        own, number, held, tokens = codec(file, "word"), partition_id() << 40, [], 0
        closing = int(eos).to_bytes(4, "little")

        def flush():
            nonlocal number, held, tokens
            out: list[tuple] = []
            for window in pack_block([len(p) // 4 for _, p in held], capacity, piece_tokens):
                offset = 0
                for d, start, size in window:
                    doc, packed = held[d]
                    out.append((doc, start, size, zlib.crc32(packed[4 * start : 4 * (start + size)]), len(packed) // 4, number, offset))
                    offset += size
                number += 1
            held, tokens = [], 0
            return pa.RecordBatch.from_arrays([pa.array(list(c), type=pa.int64()) for c in zip(*out)], names=SCHEMA.fieldNames())

        for batch in batches:
            for part in slices(batch, _BUFFER):
                ids, n = own.encode_flat(part.column(1).to_pylist())
                ends = n.cumsum().tolist()
                for doc, a, b in zip(part.column(0).to_pylist(), [0, *ends], ends):
                    held.append((doc, ids[a:b].tobytes() + closing))
                    tokens += b - a + 1
                    if tokens >= block_windows * capacity:
                        yield flush()
        if held:
            yield flush()

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, SCHEMA)
