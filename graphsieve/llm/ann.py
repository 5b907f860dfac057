"""Approximate nearest neighbours by multiprobe p-stable hashing.

A table projects unit vectors on ``n_hashes`` Gaussian directions and cuts each line in slots of
``width``; the slots together name a bucket.  The number of directions grows with the logarithm of the rows, so
buckets do not grow in proportion to them.  A query visits, in each table, its own bucket and
perturbed ones in the order of their estimated success: the chance that a neighbour at distance
``target_distance`` falls in a slot is a Gaussian integral, the chance of a bucket the product over
the lines.  A heap yields buckets best first, and they are visited until the chances sum to ``success``.
Candidates of all tables are scored exactly and merged.  A query that has met fewer than ``k`` rows (a small table, a
vector far from all others) is scored against all rows of its length, in blocks.

Buckets are joined in blocks: of more than ``block_rows`` rows (or ``block_queries`` queries) a bucket is
dealt into several, each pair of blocks a task of bounded size, so a bucket of a third of all rows splits and
no candidate is dropped.  A block returns one row per query.

Null, zero and non-finite vectors take no part; a query never finds its own id; ties go to the smaller id;
an empty table gives an empty result; of rows that repeat an id one counts; vectors of different lengths
are not compared.  Recall is measured in tests and in the README.
"""

from __future__ import annotations

import heapq
from functools import lru_cache
from math import erf

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.llm.util import checkpoint, slices
from graphsieve.llm.vectors import by_length, cosines, matrix, norms, one_per_id, usable


@lru_cache(maxsize=16)
def hash_family(dim: int, n_tables: int, n_hashes: int, width: float, seed: int) -> list[tuple[np.ndarray, np.ndarray]]:
    rng = np.random.default_rng([seed, dim])
    return [(rng.normal(size=(n_hashes, dim)), rng.uniform(0, width, n_hashes)) for _ in range(n_tables)]


def _key(table: int, dim: int, slots: np.ndarray) -> np.ndarray:
    """One long per bucket, mixed from table and slots; the low bits hold the vectors' length."""
    key = np.full(len(slots), table + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    for column in slots.T:
        key = (key ^ column.astype(np.int64).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        key ^= key >> np.uint64(29)
    return ((key << np.uint64(14)) | np.uint64(dim & 0x3FFF)).view(np.int64)


_PHI = np.vectorize(lambda z: 0.5 * (1 + erf(z / 2**0.5)), otypes=[float])


def probes(projected: np.ndarray, width: float, distance: float, success: float, reach: int = 3) -> np.ndarray:
    """Slots of the buckets to visit for one query and table, likeliest first."""
    home = np.floor(projected / width).astype(np.int64)
    steps = np.arange(-reach, reach + 1)
    left = (home[:, None] + steps) * width - projected[:, None]
    chance = _PHI((left + width) / distance) - _PHI(left / distance)
    order = np.argsort(-chance, axis=1, kind="stable")
    ranked = np.take_along_axis(chance, order, axis=1).tolist()
    # each bucket is reached once: only directions from the last moved one on are moved further
    n, top = len(ranked), tuple([0] * len(ranked))
    heap, out, total = [(-float(np.prod([r[0] for r in ranked])), top, 0)], [], 0.0
    while heap and total < success:
        minus, at, last = heapq.heappop(heap)
        out.append(at)
        total -= minus
        for j in range(last, n):
            i = at[j]
            if i + 1 < len(steps) and ranked[j][i + 1] > 0:
                heapq.heappush(heap, (minus * ranked[j][i + 1] / ranked[j][i], (*at[:j], i + 1, *at[j + 1 :]), j))
    return home + steps[order[np.arange(n), np.array(out)]]


def hashes_for(rows: int) -> int:
    """Directions of a table: three, and one more for every tenfold of rows beyond half a million."""
    return 3 + max(0, int(np.ceil(np.log10(max(1, rows) / 500_000))))


def nearest(
    vectors: DataFrame,
    k: int = 5,
    query_every: int = 50,
    id_col: str = "vec_id",
    vec_col: str = "embedding",
    n_tables: int = 2,
    n_hashes: int | None = None,
    width: float = 1.5,
    target_distance: float = 1.15,
    success: float = 0.85,
    block_rows: int = 2048,
    block_queries: int = 2048,
    seed: int = 17,
) -> DataFrame:
    """``(query_id, rank, vec_id, score)``: the ``k`` nearest found of every row whose id is divisible by ``query_every``."""
    clean = one_per_id(vectors.select(id_col, vec_col), id_col, vec_col).select(F.col(id_col).alias("id"), F.col(vec_col).alias("v")).where(usable(F.col("v")))
    keyed = T.StructType([T.StructField("bucket", T.LongType()), T.StructField("id", T.LongType()), T.StructField("v", T.ArrayType(T.DoubleType()))])
    clean = checkpoint(clean)
    family = (n_tables, n_hashes or hashes_for(clean.count()), width, seed)

    def hashed(as_query: bool):
        def run(batches):
            for batch in batches:
                for part in slices(batch):
                    for dim, at in by_length(part.column(1)).items():
                        own = part.take(pa.array(at))
                        x = matrix(own.column(1))
                        unit = x / norms(x)[:, None]
                        keys, take = [], []
                        for t, (a, b) in enumerate(hash_family(dim, *family)):
                            p = unit @ a.T + b
                            if as_query:
                                found = [probes(row, width, target_distance, success) for row in p]
                                take.append(np.repeat(np.arange(len(p)), [len(f) for f in found]))
                                keys.append(_key(t, dim, np.concatenate(found)))
                            else:
                                take.append(np.arange(len(p)))
                                keys.append(_key(t, dim, np.floor(p / width).astype(np.int64)))
                        got = own.take(pa.array(np.concatenate(take)))
                        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys)), got.column(0), got.column(1)], names=["bucket", "id", "v"])

        return run

    index = clean.mapInArrow(hashed(False), keyed)
    asked = clean.where(F.col("id") % query_every == 0).mapInArrow(hashed(True), keyed)
    pair = T.StructType([T.StructField("score", T.DoubleType()), T.StructField("id", T.LongType())])
    found = T.StructType([T.StructField("query_id", T.LongType()), T.StructField("part", T.IntegerType()), T.StructField("best", T.ArrayType(pair))])

    def score(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        asks = group["asks"].to_numpy()
        ids, x = group["id"].to_numpy(), matrix(group["v"].combine_chunks() if isinstance(group["v"], pa.ChunkedArray) else group["v"])
        qi, ci = np.nonzero(asks)[0], np.nonzero(~asks)[0]
        out_q, out_best = [], []
        part = int(group["i"][0].as_py()) % 64
        if len(qi) and len(ci):
            unit = x / norms(x)[:, None]
            for lo in range(0, len(qi), 256):
                rows = qi[lo : lo + 256]
                s = unit[rows] @ unit[ci].T
                s[ids[rows][:, None] == ids[ci][None, :]] = -np.inf
                m = min(k, len(ci))
                floor = np.partition(s, len(ci) - m, axis=1)[:, len(ci) - m] - 1e-9
                r, c = np.nonzero((s >= floor[:, None]) & (s > -np.inf))
                exact = cosines(x[rows[r]], x[ci[c]])
                order = np.lexsort((ids[ci[c]], -exact, r))
                r, c, exact = r[order], c[order], exact[order]
                first = np.searchsorted(r, np.arange(len(rows)))
                last = np.searchsorted(r, np.arange(len(rows)), side="right")
                for j, row in enumerate(rows):
                    a, b = first[j], min(last[j], first[j] + k)
                    if b > a:
                        out_q.append(int(ids[row]))
                        out_best.append([{"score": float(e), "id": int(i)} for e, i in zip(exact[a:b], ids[ci[c[a:b]]])])
        item = pa.struct([("score", pa.float64()), ("id", pa.int64())])
        return pa.table({"query_id": pa.array(out_q, pa.int64()), "part": pa.array([part] * len(out_q), pa.int32()), "best": pa.array(out_best, pa.list_(item))})

    top = lambda c: F.slice(F.array_sort(F.array_distinct(F.flatten(F.collect_list(F.transform(c, lambda x: F.struct((-x.score).alias("minus"), x.id.alias("id"), x.score.alias("score"))))))), 1, k)

    def best_of(index: DataFrame, asked: DataFrame) -> DataFrame:
        """``(query_id, best)`` from rows and queries ``(bucket, id, v)`` that meet in buckets."""
        n_index = index.groupBy("bucket").agg(F.ceil(F.count("*") / block_rows).alias("n_i"))
        n_asked = asked.groupBy("bucket").agg(F.ceil(F.count("*") / block_queries).alias("n_q"))
        deals = n_index.join(n_asked, "bucket")  # buckets with rows and queries
        row_side = (
            index.join(deals, "bucket")
            .withColumn("i", F.pmod(F.xxhash64("id"), F.col("n_i")))
            .withColumn("q", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n_q") - 1)))
            .select("bucket", "i", "q", F.lit(False).alias("asks"), "id", "v")
        )
        query_side = (
            asked.join(deals, "bucket")
            .withColumn("q", F.pmod(F.xxhash64("id"), F.col("n_q")))
            .withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n_i") - 1)))
            .select("bucket", "i", "q", F.lit(True).alias("asks"), "id", "v")
        )
        merged = row_side.unionByName(query_side).groupBy("bucket", "i", "q").applyInArrow(score, found)
        partial = merged.groupBy("query_id", "part").agg(top(F.col("best")).alias("best"))
        return partial.groupBy("query_id").agg(F.slice(F.array_sort(F.array_distinct(F.flatten(F.collect_list("best")))), 1, k).alias("best"))

    asking = clean.where(F.col("id") % query_every == 0)
    final = checkpoint(best_of(index, asked))
    enough = final.where(F.size("best") >= k).select(F.col("query_id").alias("id"))
    short = checkpoint(asking.join(enough, "id", "left_anti"))
    if not short.isEmpty():
        by_size = lambda df: df.select(F.size("v").cast("long").alias("bucket"), "id", "v")
        final = final.where(F.size("best") >= k).unionByName(best_of(by_size(clean), by_size(short)))
    return final.select("query_id", F.posexplode("best").alias("p", "b")).select("query_id", (F.col("p") + 1).cast("int").alias("rank"), F.col("b.id").alias("vec_id"), F.col("b.score").alias("score"))
