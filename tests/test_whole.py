"""Whole inputs: cases in which a query once left out rows."""

import pytest
from pyspark.sql import functions as F

from graphsieve.functions.sequence import Rarity
from graphsieve.model import EDGE, VERTEX, Graphs
from graphsieve.operators import mine
from graphsieve.plans import experiments as ex
from graphsieve.plans import index as ix
from graphsieve.plans import search
from graphsieve.plans import workloads as w
from graphsieve.queries import QUERIES, customer_sweep
from graphsieve.sources import builders
from graphsieve.streaming import streams


def save(df, folder, name):
    df.coalesce(1).write.parquet(f"{folder}/{name}.parquet")


def test_word_graph_of_whole_texts(spark, tmp_path):
    texts = {1: "Ab cd. ef ab\ncd ab", 2: "\nfirst line\n. second one.", 3: ".lead dot", 4: " ".join(f"w{i % 700}" for i in range(20_000)) + ". tail end", 5: "", 6: None, 7: "same same. same"}
    save(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), tmp_path, "documents")
    save(spark.createDataFrame([(0, "a passage. of it"), (1, "one")], "item_id long, text string"), tmp_path, "benchmark")
    want = {}
    for g, text in {**texts, -1: "a passage. of it", -2: "one"}.items():
        parts = [s.lower().split() for line in (text or "").split("\n") for s in line.split(".")]
        words = {x for p in parts for x in p}
        if words:
            want[g] = (words, {frozenset(x) for p in parts for x in zip(p, p[1:]) if x[0] != x[1]})
    graphs = builders.word_graph(spark, str(tmp_path))
    at, edges = {}, {}
    for r in graphs.vertices.collect():
        at.setdefault(r.graph_id, {})[r.vid] = r.vkey
        assert r.label == ("tiny" if len(r.vkey) <= 2 else "short" if len(r.vkey) <= 4 else "mid" if len(r.vkey) <= 7 else "long")
    for r in graphs.edges.collect():
        assert r.src < r.dst
        edges.setdefault(r.graph_id, []).append(frozenset((at[r.graph_id][r.src], at[r.graph_id][r.dst])))
    assert {g: (set(vs.values()), set(edges.get(g, []))) for g, vs in at.items()} == want
    assert all(len(es) == len(set(es)) for es in edges.values())
    assert {r.graph_id: (r.n, r.m) for r in QUERIES["word_graph_profile"](spark, str(tmp_path)).collect()} == {g: (len(v), len(e)) for g, (v, e) in want.items()}


def test_range_join_counts_every_order(spark, data):
    lines = [int(r[0]) for r in spark.read.parquet(f"{data}/lineitem.parquet").select("l_quantity").collect()]
    keys = [r[0] for r in spark.read.parquet(f"{data}/orders.parquet").select("o_orderkey").collect()]
    at = [sum(lo <= q <= lo + 1 for q in lines) for lo in range(50)]
    assert {r.o_orderkey: r.lines for r in QUERIES["range_join_counts"](spark, data).collect()} == {k: at[k % 50] for k in keys}


def test_query_log_reads_every_row(spark):
    """2 000 later hosts miss the feature of ten guests, 10 000 earlier ones that of one guest."""
    codes = {1: "a,b|0-1", 2: "c,d|0-1"}

    class Small:
        rare = Rarity()

        def local(self):
            return ix.LocalIndex({}, {1: {100}, 2: set(range(10))}, self.rare, codes, codes)

    host = lambda i: F.when(F.col("graph_id") < 10_000, F.lit("cd"[i])).otherwise(F.lit("ab"[i]))
    nbrs = F.expr("array(array(named_struct('to', 1, 'code', 0)), array(named_struct('to', 0, 'code', 0)))")
    log = spark.range(12_000).toDF("graph_id").select("graph_id", F.array(host(0), host(1)).alias("labels"), nbrs.alias("nbrs"))
    assert search.query_log_features(log, Small(), 1) == [2]
    assert search.query_log_features(log, Small()) == [2, 1]


@pytest.mark.parametrize("kind", ["sliding", "session"])
def test_streams_write_the_last_windows(spark, data, kind):
    events = spark.read.parquet(f"{data}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    want = streams.windows(events, kind).collect()
    assert sorted(QUERIES[f"stream_{'sliding_sessions' if kind == 'sliding' else 'session_windows'}"](spark, data).collect()) == sorted(want)


def test_guests_of_more_lines(spark, data):
    ids = {r.graph_id for r in builders.order_shapes(spark, data).vertices.select("graph_id").distinct().collect()}
    assert {r.graph_id for r in QUERIES["growth_sequences"](spark, data).collect()} == ids
    hosts = w.cut(builders.customer_graph(spark, data).packed().where("graph_id <= 3"))
    rows = customer_sweep(spark, data, hosts, (3,), ("layered", "two_phase")).collect()
    assert {(r.lines, r.vertices, r.method) for r in rows} == {(3, 7, "layered"), (3, 7, "two_phase")}
    assert len({r.answers for r in rows}) == 1 and all(r.guests > 0 and r.build_ms > 0 for r in rows)


def test_build_table_builds_the_sampled_forest_from_its_own_closed_features(spark, monkeypatch):
    """In 30 graphs a-b always lies in a-b-c, so a-b and b-c are not closed; six graphs d-e are in no sample."""
    few = {r.graph_id for r in ex.sample_ids(spark.range(1000).toDF("graph_id"), 0.2).collect()}
    out = [g for g in range(1000) if g not in few][:30]
    chains, pairs = [*sorted(few)[:10], *out[:20]], out[20:26]
    v = [(g, i, x) for g in chains for i, x in enumerate("abc")] + [(g, i, x) for g in pairs for i, x in enumerate("de")]
    e = [(g, i, i + 1, 0) for g in chains for i in range(2)] + [(g, 0, 1, 0) for g in pairs]
    guests = Graphs(spark.createDataFrame(v, VERTEX), spark.createDataFrame(e, EDGE))
    built, plain = [], search.forest
    monkeypatch.setattr(search, "forest", lambda graphs, rare: built.append({tuple(h.labels) for h in graphs.values()}) or plain(graphs, rare))
    rows = {r[0]: r for r in ex.build_table(guests)}
    assert {k: r[3] for k, r in rows.items() if "forest" in k} == {"split_forest": 2, "split_forest_sampled": 1}
    assert rows["split_forest"][4] == rows["split_forest_sampled"][4] + 2  # d and e
    assert {("a", "b", "c")} in [{tuple(sorted(x)) for x in own} for own in built]


def test_features_of_a_sample_are_counted_in_all_graphs(spark):
    """Mined in graphs 0 and 1; a-b lies in 2 without c as well, so it is closed in all graphs and not in the sample."""
    v = [(g, i, x) for g in range(3) for i, x in enumerate("abc" if g < 2 else "ab")]
    e = [(g, i, i + 1, 0) for g in range(3) for i in range(2 if g < 2 else 1)]
    packed = Graphs(spark.createDataFrame(v, VERTEX), spark.createDataFrame(e, EDGE)).packed()
    codes = {r.code for r in mine.induced(packed.where("graph_id < 2"), 2, 0.5, 3)[0].collect()}
    names, lists = ex.closed_features(packed, codes, 3, 0.5, 3)
    assert {c: lists[i] for i, c in names.items()} == {"a,b|0-1": {0, 1, 2}, "a,b,c|0-1,1-2": {0, 1}}
