"""The engine on hand fixtures, random graphs and the given tables."""

import random

import pytest
from pyspark.sql import functions as F

from graphsieve.functions.canon import canonical, from_code, induced_code, is_connected
from graphsieve.functions.dom import tag_edges
from graphsieve.functions.kernel import Host, Trie, contains, mappings, search_trie
from graphsieve.functions.sequence import Rarity, decode, encode, order, with_prefix
from graphsieve.model import Graphs, validate
from graphsieve.operators import cover as covers
from graphsieve.operators import mine, prune
from graphsieve.plans import index as ix
from graphsieve.plans import measures, relational, search
from graphsieve.plans import workloads as w

# host 1c 2a 3b 4c 5a 6a (numbers from 0 here)
HOST_EDGES = [(0, 1), (1, 2), (0, 2), (1, 3), (2, 3), (3, 4), (4, 5)]


def graph(labels, edges):
    nbrs = [[] for _ in labels]
    for a, b in edges:
        nbrs[a].append((b, 0))
        nbrs[b].append((a, 0))
    return Host(list(labels), nbrs)


# the parent is the earliest placed neighbour, so b hangs on c with a back edge to a
PREFIX = (("c", -1, 0, ()), ("a", 0, 0, ()), ("b", 0, 0, ((1, 0),)))
GUEST_A = (*PREFIX, ("a", 0, 0, ()), ("a", 3, 0, ()))
GUEST_B = (*PREFIX, ("a", 0, 0, ()), ("b", 0, 0, ()))


def test_backtracking():
    host = graph("cabcaa", HOST_EDGES)
    assert list(mappings(PREFIX, host)) == [(0, 1, 2), (3, 1, 2)]
    assert list(mappings(GUEST_A, host)) == [(3, 1, 2, 4, 5)]
    assert not contains(GUEST_B, host)
    trie = Trie()
    trie.add(GUEST_A, 1)
    trie.add(GUEST_B, 2)
    found: set = set()
    search_trie(trie, host, (), {1, 2}, found)
    assert found == {1}
    assert sum(1 for _ in trie.walk()) == 6  # the fourth entry is shared


def local(groups, lists, codes):
    return ix.LocalIndex(groups, lists, Rarity(), codes, codes)


def test_witness_pruning():
    host = graph("cabcaa", HOST_EDGES)
    guest_c = (("c", -1, 0, ()), ("d", 0, 0, ()), ("e", 1, 0, ()))
    guest_b = (*PREFIX, ("d", 0, 0, ()))
    index = local({1: {1: (3, GUEST_A), 2: (3, guest_b)}, 2: {3: (2, guest_c)}}, {1: {1, 2}, 2: {2, 3}}, {1: "a,b,c|0-1,0-2,1-2", 2: "c,d|0-1"})
    answers, candidates, _ = search.two_phase(index)(host)
    assert answers == {1} and candidates == 1
    answers, candidates, _ = search.two_phase(index, False)(host)
    assert answers == {1} and candidates == 2


def occ(spark, sets):
    return spark.createDataFrame([(f, g) for f, gs in sets.items() for g in sorted(gs)], "feature_id long, graph_id long")


def costs(spark, given):
    return spark.createDataFrame([(f, float(c)) for f, c in given.items()], "feature_id long, cost double")


def groups(cover):
    out: dict = {}
    for r in cover.collect():
        out.setdefault(r["feature_id"], set()).add(r["graph_id"])
    return out


def sequential(sets, cost, rule="average"):
    left, out = set().union(*sets.values()), {}
    while left:
        live = [(f, len(s & left)) for f, s in sets.items() if s & left]
        key = (lambda x: (-(cost[x[0]] * (x[1] - 1) / x[1]), x[0])) if rule == "average" else (lambda x: (-cost[x[0]], -x[1], x[0]))
        f, _ = min(live, key=key)
        out[f] = sets[f] & left
        left -= sets[f]
    return out


EXAMPLE, EXAMPLE_COST = {1: {1, 4, 2}, 2: {2, 3}, 3: {5, 2}, 4: {1, 4, 5}}, {1: 3, 2: 4, 3: 5, 4: 4}


def test_cover_example(spark):
    o, c = occ(spark, EXAMPLE), costs(spark, EXAMPLE_COST)
    for mode in ("rounds", "lazy", "sequential"):
        got = covers.greedy(o, c, mode)
        assert groups(got) == {4: {1, 4, 5}, 2: {2, 3}}
        assert measures.gain_total(got, c) == 12
    assert measures.gain_total(covers.largest_first(o, c), c) == 9
    assert covers.optimum(EXAMPLE, EXAMPLE_COST) == 12


def test_half_is_tight(spark):
    sets, cost = {1: {1, 2}, 2: {2, 3}, 3: {3, 4}, 4: {1}, 5: {4}}, {1: 100, 2: 101, 3: 100, 4: 1, 5: 1}
    got = covers.greedy(occ(spark, sets), costs(spark, cost))
    best = covers.optimum(sets, cost)
    assert (measures.gain_total(got, costs(spark, cost)), best) == (101, 200)
    assert measures.ratio(101, best) >= 0.5


def test_rounds_equal_sequential(spark):
    rng = random.Random(7)
    for _ in range(2):
        sets = {f: set(rng.sample(range(14), rng.randrange(1, 8))) for f in range(9)}
        cost = {f: rng.randrange(1, 5) for f in sets}
        for rule in ("average", "cost"):
            assert groups(covers.greedy(occ(spark, sets), costs(spark, cost), rule=rule)) == sequential(sets, cost, rule)


def random_graph(rng, n, labels="abc"):
    edges = {(rng.randrange(v), v) for v in range(1, n)} | {tuple(sorted(rng.sample(range(n), 2))) for _ in range(n // 2) if n > 1}
    return [rng.choice(labels) for _ in range(n)], sorted(edges)


def test_canonical_is_invariant():
    rng = random.Random(3)
    for _ in range(60):
        labels, edges = random_graph(rng, rng.randrange(1, 6), "ab")
        p = list(range(len(labels)))
        rng.shuffle(p)
        moved = [None] * len(p)
        for v, q in enumerate(p):
            moved[q] = labels[v]
        a = canonical(tuple(labels), tuple((x, y, 0) for x, y in edges))
        assert a == canonical(tuple(moved), tuple((p[x], p[y], 0) for x, y in edges))
        g = from_code(a)
        assert induced_code(g, tuple(range(len(g.labels)))) == a and is_connected(g)


def test_sequences_decode():
    rng = random.Random(4)
    for how in ("rare", "common", "bfs", "id"):
        for _ in range(20):
            labels, edges = random_graph(rng, rng.randrange(1, 7))
            g = graph(labels, edges)
            seq = encode(g, order(g, Rarity({"a": 3}, {("a", "b"): 1}), how))
            back = decode(seq)
            assert induced_code(back, tuple(range(len(labels)))) == induced_code(g, tuple(range(len(labels)))) if len(labels) < 6 else len(back.labels) == len(labels)
            assert contains(seq, g, True)
    part = encode(graph("ab", [(0, 1)]), [0, 1])
    g = graph("cab", [(0, 1), (1, 2)])
    assert with_prefix(part, g, Rarity())[:2] == part
    assert with_prefix(encode(graph("zz", [(0, 1)]), [0, 1]), g, Rarity()) is None


def tables(spark, graphs):
    v = [(i, k, lab) for i, (labels, _) in graphs.items() for k, lab in enumerate(labels)]
    e = [(i, a, b, 0) for i, (_, edges) in graphs.items() for a, b in edges]
    return Graphs(spark.createDataFrame(v, "graph_id long, vid int, label string"), spark.createDataFrame(e, "graph_id long, src int, dst int, elabel int"))


def test_methods_agree_on_random_graphs(spark):
    rng = random.Random(11)
    guests = {i: random_graph(rng, rng.randrange(1, 6)) for i in range(40)}
    guests[40] = guests[39]  # the same graph twice
    hosts = {i: random_graph(rng, rng.randrange(1, 11)) for i in range(30)}
    hosts[30] = (["a", "b", "q"], [])  # no edges
    hosts[31] = guests[3]
    hosts[32] = (["a"] * 4, [(a, b) for a in range(4) for b in range(a + 1, 4)])
    want = {(q, g) for q, h in hosts.items() for g, s in guests.items() if contains(encode(x := graph(*s), order(x, Rarity())), graph(*h))}
    gt, ht = tables(spark, guests), tables(spark, hosts)
    f, o = w.features_of(gt, 0.05)
    index = ix.build(gt, f, o)
    packed = ht.packed()
    cover = groups(index.cover)
    assert sorted(g for s in cover.values() for g in s) == sorted(guests)
    for method in search.METHODS:
        rows = search.run(index, packed, method).collect()
        assert {(r["query_id"], g) for r in rows for g in r["answers"]} == want, method
        assert all(r["candidates"] is None if method.startswith("layered") else len(r["answers"]) <= r["candidates"] for r in rows)
    assert {tuple(r) for r in relational.match(index.sequences, ht).collect()} == want
    for args in ((), (True,), (False, 3, 4), (True, 3, 4)):  # the last two: many blocks and salts
        assert sorted(tuple(r) for r in search.staged(index, packed, *args).collect()) == sorted(want)
    induced = {(q, g) for q, h in hosts.items() for g, s in guests.items() if contains(encode(x := graph(*s), order(x, Rarity())), graph(*h), True)}
    assert {tuple(r) for r in relational.match(index.sequences, ht, induced=True).collect()} == induced
    counts = {(r["query_id"], r["graph_id"]): r["n_mappings"] for r in relational.match(index.sequences, ht, "all").collect()}
    seqs = {g: encode(x := graph(*s), order(x, Rarity())) for g, s in guests.items()}
    assert counts == {(q, g): len(list(mappings(seqs[g], graph(*hosts[q])))) for q, g in want}
    # features are induced parts of their members; witness lists hold the others
    lists = prune.lists(index.occurrences, index.cover).collect()
    members = {(r["feature_id"], r["graph_id"]) for r in index.cover.where("feature_id >= 0").collect()}
    assert {(r["feature_id"], r["graph_id"]) for r in lists if r["is_member"]} == members
    for feature, guest in members:
        x = from_code(index.codes[feature])
        assert contains(encode(x, order(x, Rarity())), graph(*guests[guest]), True)


def test_four_clique_triangle(spark):
    host = tables(spark, {0: (["a"] * 4, [(a, b) for a in range(4) for b in range(a + 1, 4)])})
    tri = graph("aaa", [(0, 1), (0, 2), (1, 2)])
    seqs = spark.createDataFrame([(1, 7, 0, ix.to_rows(encode(tri, [0, 1, 2])))], ix.SEQUENCE)
    assert relational.match(seqs, host, "all").first()["n_mappings"] == 24


def test_mining(spark):
    rng = random.Random(5)
    graphs = {i: random_graph(rng, rng.randrange(2, 7), "ab") for i in range(25)}
    packed = tables(spark, graphs).packed()
    features, occurrences = mine.induced(packed, 25, 0.2, 3)
    from itertools import combinations

    want: dict = {}
    for i, g in graphs.items():
        h = graph(*g)
        for k in (2, 3):
            for s in combinations(range(len(g[0])), k):
                code = induced_code(h, s)
                if is_connected(from_code(code)):
                    want.setdefault(code, set()).add(i)
    want = {c: s for c, s in want.items() if len(s) >= 5}
    assert {r["code"]: r["support"] for r in features.collect()} == {c: len(s) for c, s in want.items()}
    assert {(r["code"], r["graph_id"]) for r in occurrences.collect()} == {(c, i) for c, s in want.items() for i in s}
    support = {c: len(s) for c, s in want.items()}
    lineage = mine.lineage(features).collect()
    assert all(support[r["code"]] <= support.get(r["sub"], 25) for r in lineage)  # anti-monotone
    pool = {r["code"]: r["support"] for r in mine.edge_growth(packed, 25, 0.0, 1.0, 2).collect()}
    assert all(contains_count(graphs, c) == n for c, n in list(pool.items())[:20])
    kept = mine.discriminative(features, occurrences, 1.2)
    assert kept.count() <= features.count()


def contains_count(graphs, code):
    g = from_code(code)
    return sum(contains(encode(g, order(g, Rarity())), graph(*s)) for s in graphs.values())


def test_steps_order_of_methods(spark, data):
    index, hosts = w.shape_index(spark, data), w.packed_hosts(spark, data)
    steps = {m: measures.totals(search.run(index, hosts, m)).first() for m in ("layered", "two_phase", "two_phase_no_witness", "split_forest", "exclusion_filter")}
    assert len({r["answers"] for r in steps.values()}) == 1
    assert steps["layered"]["steps"] < steps["two_phase"]["steps"] < steps["split_forest"]["steps"] < steps["exclusion_filter"]["steps"]
    assert steps["two_phase"]["candidates"] <= steps["two_phase_no_witness"]["candidates"]


def test_model_and_pages(spark):
    bad = tables(spark, {1: (["a", "b"], [(0, 0), (1, 0), (0, 9)]), 2: (["a", "b"], [(0, 1), (0, 1)])})
    assert {(r["graph_id"], r["problem"]) for r in validate(bad).collect()} == {(1, "loop"), (1, "order"), (1, "missing vertex"), (2, "repeated edge")}
    assert tag_edges("<div><p>a<p>b<br><script>'</div>'</script></div><!-- <i> --><b>") == [(0, "div", -1), (1, "p", 0), (2, "p", 0), (3, "br", 2), (4, "script", 2), (5, "b", -1)]
    assert tag_edges(None) == []


def test_entry_without_optional_parts(tmp_path):
    """A copy of the repository without the optional folders and without the pipeline: the entry module imports, names no
    training-data query, and the engine answers."""
    import os
    import shutil
    import subprocess
    import sys

    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    for name in ("graphsieve", "__spark_entry__.py"):
        (shutil.copytree if os.path.isdir(f"{top}/{name}") else shutil.copy)(f"{top}/{name}", tmp_path / name)
    shutil.rmtree(tmp_path / "graphsieve/llm", ignore_errors=True)
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q) and len(q) > 90; print([n for n in q if n.startswith('op') and n[2].isdigit()] + ['pipeline' in q])"
    got = subprocess.run([sys.executable, "-B", "-c", code], cwd=tmp_path, env=os.environ | {"PYTHONPATH": str(tmp_path)}, capture_output=True, text=True, timeout=120)
    assert got.returncode == 0, got.stderr[-800:]
    assert got.stdout.strip() == "[False]"


def test_nothing_else_imports_the_optional_part():
    import pathlib
    import re

    top = pathlib.Path(__file__).resolve().parent.parent / "graphsieve"
    for p in top.rglob("*.py"):
        if p.relative_to(top).parts[0] != "llm":
            assert not re.search(r"graphsieve\.llm|from graphsieve import llm", p.read_text()), p


def test_mining_an_empty_collection(spark):
    none = tables(spark, {0: (["a", "b"], [(0, 1)])})
    none = Graphs(none.vertices.limit(0), none.edges.limit(0))
    features, occurrences = mine.induced(none.packed(), 0)
    assert features.count() == occurrences.count() == mine.edge_growth(none.packed(), 0).count() == 0
    index = ix.build(none, *ix.number_features(features, occurrences))
    hosts = tables(spark, {0: (["a", "b"], [(0, 1)])}).packed()
    for method in ("naive", "layered", "two_phase", "split_forest", "exclusion_filter"):
        assert search.search(index, hosts, method).count() == 0
    assert search.staged(index, hosts).count() == 0


def test_resumed_mappings():
    from graphsieve.functions.kernel import resumed

    rng = random.Random(9)
    for _ in range(20):
        host, guest = graph(*random_graph(rng, 8, "ab")), graph(*random_graph(rng, 3, "ab"))
        seq = encode(guest, order(guest, Rarity()))
        every = list(mappings(seq, host))
        for i, m in enumerate(every):
            assert list(resumed(seq, host, m)) == every[i:]


def test_staged_sends_few_rows(spark, data):
    """Jobs are sent for features that a host holds, not for every host and feature."""
    index, hosts = w.shape_index(spark, data), w.packed_hosts(spark, data)
    sent = {}
    real = search.cut

    def counted(df):
        out = real(df)
        if "mapping" in df.columns:
            sent["jobs"] = out.count()
        return out

    search.cut = counted
    try:
        assert search.staged(index, hosts).count() == search.search(index, hosts, "two_phase", "fused").count()
    finally:
        search.cut = real
    assert 0 < sent["jobs"] < 0.2 * hosts.count() * len(index.codes)


def test_forest_uses_large_parts():
    """Two guests of five vertices that share four are one group with that part as prefix."""
    a = graph("abcde", [(0, 1), (1, 2), (2, 3), (3, 4)])
    b = graph("abcdf", [(0, 1), (1, 2), (2, 3), (3, 4)])
    c = graph("xy", [(0, 1)])
    groups_ = search.forest({1: a, 2: b, 3: c}, Rarity())
    assert [m for _, m in groups_] == [{1, 2}, {3}]
    depth, node = 0, groups_[0][0]
    while len(node.kids) == 1:
        node, depth = next(iter(node.kids.values())), depth + 1
    assert depth == 4


def test_sinks_and_sql_functions(spark, tmp_path):
    from graphsieve.functions import surface
    from graphsieve.sources import tables as tb

    g = tables(spark, {1: (["a", "b", "a"], [(0, 1), (1, 2)])})
    surface.register(spark)
    g.packed().createOrReplaceTempView("packed")
    row = spark.sql("select graph_contains(p.labels, p.nbrs, p.labels, p.nbrs) c, canonical_code(p.labels, p.nbrs) k from packed p").first()
    assert row["c"] is True and row["k"] == "a,a,b|0-2,1-2"
    got = spark.sql("select m.mapping from packed p, lateral enumerate_mappings(p.labels, p.nbrs, p.labels, p.nbrs) m").collect()
    assert sorted(r["mapping"] for r in got) == ["0,1,2", "2,1,0"]
    index = spark.createDataFrame([(i, i * 10) for i in range(40)], "group_id long, node_id long")
    tb.save_index({"trie": index, "features": index.select("node_id")}, str(tmp_path / "index"), buckets=4)
    assert sorted(r["group_id"] for r in tb.load_index(spark, str(tmp_path / "index"), "trie", [1, 3]).collect()) == [i for i in range(40) if i % 4 in (1, 3)]
    assert tb.load_index(spark, str(tmp_path / "index"), "features").count() == 40
    tb.sink_report(index.limit(3), str(tmp_path / "report"))
    assert spark.read.option("header", True).csv(str(tmp_path / "report")).count() == 3


def test_session_graph_of_streamed_events():
    from graphsieve.streaming.streams import session_host

    events = [{"t": 3, "i": 3, "label": "E:a"}, {"t": 1, "i": 1, "label": "E:a"}, {"t": 2, "i": 2, "label": "E:b"}, {"t": 3, "i": 4, "label": "E:a"}]
    host = session_host(events, Host)
    assert host.labels == ["E:a", "E:b", "E:a", "E:a"]
    assert [sorted(row) for row in host.adjacent] == [[1, 2], [0, 2], [0, 1, 3], [2]]


def test_synthetic_density(spark):
    from graphsieve.sources import synth

    for n, density in ((30, 1.3), (6, 2.5), (5, 0.8), (4, 9.0)):
        g = synth.generate(spark.range(40).toDF("graph_id"), n, density)
        want = min(max(n - 1, round(n * density)), n * (n - 1) // 2)
        assert {(r["n"], r["m"]) for r in g.profile().collect()} == {(n, want)}
        assert validate(g).count() == 0


def test_methods_agree_on_directed_graphs(spark):
    from graphsieve.model import GraphSpec

    rng = random.Random(21)

    def one(n):
        labels, edges = random_graph(rng, n, "ab")
        return labels, [e if rng.random() < 0.5 else e[::-1] for e in edges]

    def host(labels, edges):
        nbrs = [[] for _ in labels]
        for a, b in edges:
            nbrs[a].append((b, 0))
            nbrs[b].append((a, 1))
        return Host(list(labels), nbrs, True)

    guests, hosts = {i: one(rng.randrange(1, 5)) for i in range(30)}, {i: one(rng.randrange(2, 9)) for i in range(25)}
    want = {(q, g) for q, h in hosts.items() for g, s in guests.items() if contains(encode(x := host(*s), order(x, Rarity())), host(*h))}
    plain = {(q, g) for q, h in hosts.items() for g, s in guests.items() if contains(encode(x := graph(*s), order(x, Rarity())), graph(*h))}
    assert want < plain  # direction matters
    directed = lambda t: Graphs(t.vertices, t.edges, GraphSpec(directed=True))
    gt, packed = directed(tables(spark, guests)), directed(tables(spark, hosts)).packed()
    index = ix.build(gt, *w.features_of(gt, 0.05))
    for method in search.METHODS:
        assert {tuple(r) for r in search.search(index, packed, method, "fused").collect()} == want, method
    for layered in (False, True):
        assert {tuple(r) for r in search.staged(index, packed, layered).collect()} == want


def test_measured_cost(spark):
    """Mean steps over the hosts are those of single searches, and the cover takes them as its cost."""
    from graphsieve.plans import experiments as ex

    rng = random.Random(31)
    hosts = {i: random_graph(rng, 7, "ab") for i in range(9)}
    gt = tables(spark, {i: random_graph(rng, 4, "ab") for i in range(8)})
    f, o = w.features_of(gt, 0.2)
    measured = w.cut(ex.with_mean_steps(f, tables(spark, hosts).packed(), Rarity()))
    got = measured.collect()
    assert len(got) == f.count() > 0
    for r in got:
        total = 0
        for h in hosts.values():
            host, g = graph(*h), from_code(r["code"])
            contains(encode(g, order(g, Rarity())), host)
            total += host.steps
        assert abs(r["mean_steps"] - total / len(hosts)) < 2.0  # neighbours may stand in another order
    costs_ = covers.cost(measured, "measured")
    assert covers.greedy(o, costs_).select("graph_id").distinct().count() == o.select("graph_id").distinct().count()


def test_similarity_blocks(spark, data):
    from graphsieve.sources import builders

    got = {tuple(r) for r in builders.similarity_edges(spark, data).collect()}
    assert got == {tuple(r) for r in builders.similarity_edges(spark, data, block_rows=70).collect()} and all(a < b for a, b in got)
