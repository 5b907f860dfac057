"""Vector operators against brute force."""

import numpy as np
import pytest
from pyspark.sql import types as T

from graphsieve.llm import vector_dedup
from graphsieve.llm.ann import nearest
from graphsieve.llm.vector_dedup import near_duplicates

SCHEMA = T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType())), T.StructField("label", T.IntegerType()), T.StructField("n_links", T.StringType())])


def make(n=400, dim=16, seed=1):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, dim)).astype("f4")
    for i in range(n // 2, n):  # copies with noise, chains among them
        x[i] = x[i - n // 2 if i % 3 else i - 1] + rng.normal(size=dim) * rng.choice([0.0, 0.03, 0.08, 0.2])
    return [(i, [float(v) for v in x[i]], int(i % 4 // 2), "x") for i in range(n)]


def brute_links(rows, threshold):
    good = [(i, np.array(v, dtype=float), lab) for i, v, lab, *_ in rows if v is not None and lab is not None and None not in v and np.isfinite(v).all() and np.any(v)]
    links = {}
    for a, (i, v, lab) in enumerate(good):
        for j, w, other in good[:a]:
            if lab == other and len(v) == len(w) and v @ w / (np.linalg.norm(v) * np.linalg.norm(w)) >= threshold:
                links.setdefault(i, set()).add(j)
                links.setdefault(j, set()).add(i)
    return links


def closed(ids, links):
    out = {}
    for i in sorted(ids):
        if i not in out:
            stack = [i]
            while stack:
                x = stack.pop()
                if x not in out:
                    out[x] = i
                    stack += links.get(x, ())
    return out


ODD = [(1000, None, 1, "x"), (1001, [0.0] * 16, 1, "x"), (1002, [float("nan")] * 16, 1, "x"), (1003, [None] + [1.0] * 15, 0, "x"), (1004, [1.0] * 16, None, "x"), (1005, [1.0] * 3, 0, "x"), (1006, [], 0, "x")]


@pytest.mark.parametrize("least,block", [(10**9, 2048), (32, 2048), (32, 25), (10**9, 30)])
def test_range_join(spark, monkeypatch, least, block):
    monkeypatch.setattr(vector_dedup, "LEAST_ROWS", least)
    rows = make() + ODD
    rows.append(rows[5])  # a repeated row
    got = {r["vec_id"]: r for r in near_duplicates(spark.createDataFrame(rows, SCHEMA).repartition(5), block_rows=block).collect()}
    links = brute_links(rows[:-1], 0.98)
    comp = closed({r[0] for r in rows}, links)
    assert set(got) == set(comp)
    for i, c in comp.items():
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (len(links.get(i, ())), c, c == i)
    assert max(map(len, links.values())) > 1


def test_empty(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert near_duplicates(empty).count() == 0
    assert nearest(empty).count() == 0


def test_nearest(spark, data):
    rows = spark.read.parquet(f"{data}/embeddings.parquet")
    held = rows.collect()
    x = np.array([r["embedding"] for r in held], dtype=float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    ids = np.array([r["vec_id"] for r in held])
    for block in (2048, 64):
        got = nearest(rows, block_rows=block, block_queries=4).collect()
        hit = total = 0
        for q in np.nonzero(ids % 50 == 0)[0]:
            s = x @ x[q]
            s[q] = -9
            best = set(ids[np.argsort(-s)[:5]].tolist())
            mine = sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == ids[q])
            assert [m[0] for m in mine] == [1, 2, 3, 4, 5]
            for _, v, score in mine:
                assert abs(score - s[np.nonzero(ids == v)[0][0]]) < 1e-12
            hit += len(best & {m[1] for m in mine})
            total += 5
        assert hit / total >= 0.9


def test_nearest_odd_rows(spark):
    base = [(0, [1.0, 0.0], 0, "x"), (1, [1.0, 0.1], 0, "x"), (3, [1.0, 0.1], 0, "x"), (50, [0.9, 0.0], 0, "x")]
    got = nearest(spark.createDataFrame(base + ODD, SCHEMA), success=0.999999).collect()
    mine = [(r["rank"], r["vec_id"]) for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == 0]
    assert mine == [(1, 50), (2, 1), (3, 3)]
    assert not [r for r in got if r["query_id"] == 1000]


def test_rows_without_id(spark):
    rows = [(None, [1.0, 2.0], 1, "x"), (None, None, None, None), (4, [1.0, 2.0], 1, "x"), (3, [2.0, 4.0], 1, "x")]
    got = sorted((tuple(r) for r in near_duplicates(spark.createDataFrame(rows, SCHEMA)).collect()), key=repr)
    assert got == [(3, 1, 3, True), (4, 1, 3, False), (None, 0, None, None), (None, 0, None, None)]


def test_pivots_prune(spark, data):
    """Pivots are in use on the given tables; on clustered vectors few cells are reached and few pairs compared."""
    rows = spark.read.parquet(f"{data}/embeddings.parquet").selectExpr("label", "cast(embedding as array<double>) v", "vec_id id")
    assert all(len(p) >= 3 for p in vector_dedup.choose_pivots(rows).values()) and vector_dedup.choose_pivots(rows)
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(20, 32))
    x = centres[rng.integers(0, 20, 3000)] + 0.05 * rng.normal(size=(3000, 32))
    x /= np.linalg.norm(x, axis=1)[:, None]
    pivots = x[:14]
    r, cell, home, far = vector_dedup.cells_of(x, pivots, np.sqrt(np.maximum(0, 2 - 2 * pivots @ pivots.T)), 0.2)
    assert len(r) < len(pivots) * len(x) / 2 and home.sum() == len(x)
    compared = 0
    for c in range(len(pivots)):
        at = np.nonzero(cell == c)[0]
        left, right = at[home[at]], at
        compared += sum(s.size for *_, s in vector_dedup.local_compare(x[r[left]], x[r[right]], far[left], far[right], 0.2)) if len(left) else 0
    assert compared < 0.35 * len(x) ** 2


def test_small_tables_are_whole(spark):
    """With the production parameters a query finds all rows where there are fewer than five, however far."""
    rng = np.random.default_rng(3)
    rows = [(i, [float(v) for v in rng.normal(size=48)], 0, "x") for i in (0, 1, 2, 3)] + [(50, [1.0, 2.0], 0, "x"), (100, [-1.0, -2.0], 0, "x"), (150, [3.0], 0, "x")]
    got = {}
    for r in nearest(spark.createDataFrame(rows, SCHEMA)).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"]))
    assert {q: sorted(v for _, v in got[q]) for q in got} == {0: [1, 2, 3], 50: [100], 100: [50]}
    assert all([n for n, _ in sorted(v)] == list(range(1, len(v) + 1)) for v in got.values())


def test_probe_order():
    """Buckets come once each, likeliest first, until their chances reach the wanted sum."""
    from graphsieve.llm import ann

    rng = np.random.default_rng(1)
    for dims in (1, 3, 5):
        p = rng.normal(size=dims) * 2
        got = ann.probes(p, 1.5, 1.15, 0.85)
        left = got * 1.5 - p
        chance = np.prod(ann._PHI((left + 1.5) / 1.15) - ann._PHI(left / 1.15), axis=1)
        assert len({tuple(x) for x in got.tolist()}) == len(got) and (np.diff(chance) < 1e-12).all()
        assert chance.sum() >= 0.85 > chance[:-1].sum()
    assert [ann.hashes_for(n) for n in (0, 10**5, 10**6, 10**9)] == [3, 3, 4, 7]
