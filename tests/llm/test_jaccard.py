"""The shingle join against brute force."""

import random
import re

import pytest
from pyspark.sql import types as T

from graphsieve.llm import jaccard
from graphsieve.llm.jaccard import jaccard_components

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("key", T.StringType()), T.StructField("comp", T.IntegerType())])
LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def shingles(text):
    w = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(LOWER))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    sets = {d: shingles(t) for d, t in rows}
    ids, root = sorted(sets), {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            s, t = sets[ids[a]], sets[ids[b]]
            if s and t and 100 * len(s & t) >= 75 * len(s | t):
                x, y = sorted((find(ids[a]), find(ids[b])))
                root[y] = x
    return {d: (len(sets[d]), find(d)) for d in ids}


def corpus(seed, n=260):
    rng = random.Random(seed)
    words = ["w%d" % i for i in range(400)]
    passage = " ".join(rng.choice(words) for _ in range(40))
    base = [[rng.choice(words) for _ in range(rng.choice([3, 8, 40, 90, 200]))] for _ in range(40)]
    rows = [(1000, None), (1001, ""), (1002, " \t"), (1003, "One"), (1004, "one"), (1005, "a b c d e"), (1006, "A b\tc d\n e")]
    for i in range(n):
        w = list(rng.choice(base))
        for _ in range(rng.choice([0, 0, 1, 2, 3, 5])):
            w[rng.randrange(len(w))] = rng.choice(words)
        if rng.random() < 0.4:
            w.insert(rng.randrange(len(w)), passage)
        if rng.random() < 0.3:
            w = w + [rng.choice(words) for _ in range(len(w) // 6)]
        rows.append((i, " ".join(w)))
    return rows


@pytest.mark.parametrize("seed,block", [(1, 2048), (2, 5), (3, 17)])
def test_against_brute_force(spark, seed, block):
    rows = corpus(seed)
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in rows] + [(rows[9][0], rows[9][1], "y", 2), (None, "q", None, None)], SCHEMA).repartition(5)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(df, block_rows=block, task_rows=50).collect()}
    assert got == brute(rows) | {None: (1, None)}  # a row without an id has a row, but no component


def test_given_documents(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    want = brute([(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()])
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(docs).collect()} == want


def test_empty(spark):
    assert jaccard_components(spark.createDataFrame([], SCHEMA)).count() == 0


def test_large_groups_split(spark):
    text = " ".join(f"t{i}" for i in range(60))
    rows = [(i, text if i % 2 else text + f" e{i}", None, None) for i in range(600)]
    got = jaccard_components(spark.createDataFrame(rows, SCHEMA).repartition(4), block_rows=64)
    assert {r["component_id"] for r in got.collect()} == {0}


def test_kept_row(spark):
    text = " ".join(f"t{i}" for i in range(30))
    df = spark.createDataFrame([(5, text, "a", 1), (3, text, "b", 2), (9, "other words", "c", 3)], SCHEMA)
    kept = jaccard.keep_first(df)
    assert kept.columns == df.columns
    assert sorted(r["doc_id"] for r in kept.collect()) == [3, 9]


def test_repeated_id_with_other_texts(spark):
    rows = [(1, "z y x w v u", None, None), (1, "a b c d e f", None, None), (1, None, None, None), (2, "z y x w v u", None, None), (3, "", None, None), (3, "a b c d e f", None, None)]
    got = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows, SCHEMA).repartition(3)).collect())
    assert got == [(1, 0, 1), (2, 2, 2), (3, 0, 3)]


def test_trees_propose(spark, data):
    """All links between different sets come from the trees' proposals, and the bounds leave most pairs out."""
    docs = spark.read.parquet(f"{data}/documents.parquet")
    made = {}
    real = jaccard._tree_join

    def counted(*args):
        got = real(*args)
        made[args[6]] = made.get(args[6], 0) + got.select("a", "b").distinct().count()
        return got

    jaccard._tree_join = counted
    try:
        got = {r["doc_id"]: r["component_id"] for r in jaccard_components(docs).collect()}
    finally:
        jaccard._tree_join = real
    texts = {r["doc_id"]: shingles(r["text"]) for r in docs.collect()}
    apart = [d for d, c in got.items() if d != c and texts[d] != texts[c]]
    assert made[True] >= len(apart) > 0 and sum(made.values()) < 4 * len(docs.collect())


def test_one_long_text(spark):
    text = " ".join(f"w{i}" for i in range(300_000))
    rows = [(1, text, None, None), (2, text + " more", None, None), (3, "w1 w2 w3 w4 w5", None, None)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == {1: (299_996, 1), 2: (299_997, 1), 3: (1, 3)}
