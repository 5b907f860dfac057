"""Repeated byte strings against brute force, and the merge by itself."""

import hashlib
import random

import pytest
from pyspark.sql import types as T

from graphsieve.llm import suffix_dedup
from graphsieve.llm.suffix_dedup import common, dedup_digest, merge_runs, remove_repeats, write_run

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lo", T.StringType()), T.StructField("n_chars", T.LongType())])


def brute(rows, length=100):
    seen, out = set(), {}
    for d, t in sorted(rows):
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for s in range(len(raw) - length + 1):
            w = raw[s : s + length]
            if w in seen:
                gone[s : s + length] = b"\x01" * length
            seen.add(w)
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        n_spans = sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1]))
        out[d] = (len(raw), sum(gone), n_spans, hashlib.sha256(kept).hexdigest())
    return out


def corpus(seed, n=90):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdé ") for _ in range(rng.randrange(2, 9)))
    passage = [" ".join(word() for _ in range(k)) for k in (17, 20, 24, 60)]
    rows = [(900, None), (901, ""), (902, "x" * 99), (903, "x" * 100), (904, "x" * 350), (905, "ab" * 300)]
    for i in range(n):
        parts = []
        for _ in range(rng.randrange(1, 7)):
            r = rng.random()
            if r < 0.45:
                p = rng.choice(passage)
                a = rng.randrange(0, 20)
                parts.append(p[a : len(p) - rng.randrange(0, 20)])
            elif r < 0.6 and i:
                t = rows[rng.randrange(6, len(rows))][1] if len(rows) > 6 else "q"
                parts.append(t[: rng.randrange(1, 400)])
            else:
                parts.append(" ".join(word() for _ in range(rng.randrange(3, 40))))
        rows.append((i, "".join(parts)))
    return rows


@pytest.mark.parametrize("seed,buffer,group", [(1, 6 << 20, 1024), (2, 700, 1024), (3, 6 << 20, 3), (4, 2000, 8)])
def test_against_brute_force(spark, monkeypatch, seed, buffer, group):
    monkeypatch.setattr(suffix_dedup, "_BUFFER", buffer)
    monkeypatch.setattr(suffix_dedup.removed_ranges, "__defaults__", (100, group, 60))
    rows = corpus(seed)
    df = spark.createDataFrame([(d, t, "x", 0) for d, t in rows] + [(rows[8][0], rows[8][1], "y", 0)], SCHEMA).repartition(5)
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in dedup_digest(df).collect()}
    assert got == brute(rows)


def test_given_documents(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    want = brute([(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()])
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in dedup_digest(docs).collect()} == want


def test_empty_and_null_id(spark):
    assert dedup_digest(spark.createDataFrame([], SCHEMA)).count() == 0
    got = dedup_digest(spark.createDataFrame([(None, "a" * 300, "", 0)], SCHEMA)).collect()
    assert (got[0]["n_bytes"], got[0]["n_removed"]) == (300, 0)


def test_texts_stay_valid(spark):
    text = "é" * 120
    df = spark.createDataFrame([(1, "a" + text + " one", "x", 5), (2, text + "tail", "x", 5), (3, "plain", "x", 5)], SCHEMA)
    got = {r["doc_id"]: r for r in remove_repeats(df).collect()}
    assert got[2]["text"] == "tail" and got[2]["n_chars"] == 4
    assert got[3]["text"] == "plain" and got[3]["n_chars"] == 5


def test_merge_keeps_prefixes():
    rng = random.Random(5)
    for k in (1, 2, 3, 7):
        runs = [sorted((bytes(rng.choice(b"ab") for _ in range(rng.randrange(1, 14))), b"x", rng.randrange(9), i, 0, 3) for i in range(rng.randrange(0, 30))) for _ in range(k)]
        got = list(merge_runs([write_run(r) for r in runs]))
        assert [g[1][0] for g in got] == sorted(r[0] for x in runs for r in x)
        for a, b in zip(got, got[1:]):
            assert b[0] == common(a[1][0], b[1][0], 0)


@pytest.mark.parametrize("seed,group", [(5, 16_384), (6, 3)])
def test_frequent_anchors_are_dealt_apart(spark, monkeypatch, seed, group):
    """With nearly every anchor string counted as frequent the result is the same."""
    monkeypatch.setattr(suffix_dedup._frequent_anchors, "__defaults__", (1, 2))
    monkeypatch.setattr(suffix_dedup.removed_ranges, "__defaults__", (100, group, 60))
    rows = corpus(seed)
    df = spark.createDataFrame([(d, t, "x", 0) for d, t in rows] + [(rows[8][0], rows[8][1], "y", 0)] * 2, SCHEMA).repartition(5)
    plain = df.selectExpr("doc_id doc", "text")
    assert suffix_dedup._frequent_anchors(plain, 100)
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in dedup_digest(df).collect()}
    assert got == brute(rows)


def test_merge_finds_repeats_of_given_documents(spark, data):
    """The merge of suffix runs is what finds the repeats whose whole surroundings differ."""
    rows = spark.read.parquet(f"{data}/documents.parquet").selectExpr("doc_id doc", "text")
    made = []
    real = suffix_dedup._spread

    def kept(texts, length):
        made.append(real(texts, length))
        return made[0]

    suffix_dedup._spread = kept
    try:
        suffix_dedup.removed_ranges(rows)
    finally:
        suffix_dedup._spread = real
    found = 0
    parts = {}
    for r in made[0].where("part >= 0").collect():
        parts.setdefault(r["part"], []).append(bytes(r["blob"]))
    for blobs in parts.values():
        got = list(merge_runs(blobs))
        found += len(suffix_dedup.repeated_windows([row for _, row in got], suffix_dedup.np.array([n for n, _ in got]), 100))
    assert found > 0
