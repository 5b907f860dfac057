"""Searches that leave out what must fail take the steps of the searches that they leave out."""

import random

import pytest
from pyspark.sql import functions as F

from graphsieve.functions.canon import from_code
from graphsieve.functions.kernel import Host, Trie, contains, mappings, search_trie
from graphsieve.functions.sequence import Rarity, encode, order
from graphsieve.operators import cover as covers
from graphsieve.plans import search
from graphsieve.plans import workloads as w
from graphsieve.sources import synth


def _local(spark, data):
    return w.kept(spark, data, "local-index", lambda: w.shape_index(spark, data).local())


def _hosts(spark, data, n=40):
    return [(r.labels, r.nbrs) for r in w.packed_hosts(spark, data).orderBy("graph_id").limit(n).collect()]


def test_filter_takes_the_steps_of_single_searches(spark, data):
    local = _local(spark, data)
    seqs, run = local.sequences(), search.exclusion_filter(local)
    own = {f: encode(g := from_code(c), order(g, local.rare)) for f, c in local.mined.items()}
    for labels, nbrs in _hosts(spark, data):
        host, plain, left, there = Host(labels, nbrs), Host(labels, nbrs), set(seqs), []
        for f, s in own.items():
            if next(mappings(s, plain), None) is None:
                left -= local.lists[f]
            else:
                there.append(f)
        want = {g for g in left if next(mappings(seqs[g], plain), None) is not None}
        assert run(host) == (want, len(left), sum(len(local.lists[f] & left) for f in there))
        assert host.steps == plain.steps


def test_groups_take_the_steps_of_their_tries(spark, data):
    local = _local(spark, data)
    groups = search.forest(search.guest_hosts(local), local.rare)
    run, bits = search.group_tests(groups)
    rng = random.Random(5)
    for labels, nbrs in _hosts(spark, data):
        wanted = {g for g in bits.names if rng.random() < 0.3}
        host, plain, found = Host(labels, nbrs), Host(labels, nbrs), set()
        for trie, members in groups:
            if open_ := members & wanted:
                search_trie(trie, plain, (), open_, found)
        assert run(host, bits.of(wanted)) == found and host.steps == plain.steps


def test_naive_finds_what_single_searches_find(spark, data):
    local = _local(spark, data)
    run, seqs = search.naive(local), local.sequences()
    for labels, nbrs in _hosts(spark, data):
        host, plain = Host(labels, nbrs), Host(labels, nbrs)
        assert run(host)[0] == {g for g, s in seqs.items() if next(mappings(s, plain), None) is not None}
        # guests without all their labels cost a step and are not searched
        assert host.steps < sum(1 + sum(1 for _ in mappings(s[:1], plain)) for s in seqs.values()) + plain.steps
        for s in list(seqs.values())[:20]:
            a, b = Host(labels, nbrs), Host(labels, nbrs)
            assert contains(s, a) == (next(mappings(s, b), None) is not None) and a.steps == b.steps


def test_bins_hold_every_group():
    sizes = {0: 3, 1: 2500, 2: 400, 3: 700, 4: 1000, 5: 1}
    at, n = search._bins(sizes, 1000)
    load = [0] * n
    for g, (start, parts) in at.items():
        assert parts == -(-sizes[g] // 1000)
        for b in range(start, start + parts):
            load[b] += sizes[g] / parts
    assert set(at) == set(sizes) and max(load) <= 1000 and all(load)


def test_staged_sends_a_host_once_to_a_bin(spark, data):
    index, hosts, sent = w.shape_index(spark, data), w.packed_hosts(spark, data), {}
    real = search.cut

    def counted(df):
        out = real(df)
        if "mapping" in df.columns:
            sent["rows"] = out.count()
        return out

    search.cut = counted
    try:
        pairs = search.staged(index, hosts)
        small = search.staged(index, hosts, block=20)  # groups of more guests than a bin
        want = search.search(index, hosts, "two_phase", "fused")
        assert sent["rows"] > 0 and {tuple(r) for r in pairs.collect()} == {tuple(r) for r in want.collect()} == {tuple(r) for r in small.collect()}
        search.staged(index, hosts)
        assert sent["rows"] <= hosts.count() * -(-index.sequences.count() // 500)
    finally:
        search.cut = real


@pytest.mark.parametrize("rule", ["average", "cost"])
def test_cover_in_one_task_equals_rounds(spark, rule):
    rng = random.Random(9)
    rows = [(f, g) for f in range(12) for g in range(40) if rng.random() < 0.3]
    occ, costs = spark.createDataFrame(rows, "feature_id long, graph_id long"), spark.createDataFrame([(f, float(rng.randint(1, 3))) for f in range(12)], "feature_id long, cost double")
    pairs = lambda df: {(r.feature_id, r.graph_id) for r in df.collect()}
    got, kept = pairs(covers.greedy(occ, costs, rule=rule)), covers.MAX_IN_TASK
    covers.MAX_IN_TASK = 0
    try:
        assert got == pairs(covers.greedy(occ, costs, rule=rule)) == pairs(covers.greedy(occ, costs, "sequential", rule))
    finally:
        covers.MAX_IN_TASK = kept


def test_totals_and_synthetic_edges_need_no_join_by_graph(spark):
    g = synth.generate(spark.range(50).toDF("graph_id"), 30, 1.3)
    plan = g.edges._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Join" not in plan
    assert g.totals().first() == (50, 1500, 50 * 39)
    assert g.edges.select("graph_id", "src", "dst").distinct().count() == 50 * 39 and not g.edges.where("src >= dst").count()
    assert g.totals().first() == g.profile().agg(F.count("*"), F.sum("n"), F.sum("m")).first()


def test_runs_are_searched_once_when_compared(spark):
    """Steps are set against the cheapest run without a second search."""
    from pyspark.sql import functions as F

    from graphsieve.plans import measures

    seen = spark.sparkContext.accumulator(0)

    def run(batches):
        for batch in batches:
            seen.add(batch.num_rows)
            yield batch

    rows = spark.range(50).select(F.col("id").alias("query_id"), F.array("id").alias("answers"), F.lit(1).cast("long").alias("candidates"), F.col("id").alias("steps"), F.lit(1).cast("long").alias("ns"), F.lit(0).cast("long").alias("retests"))
    made = {name: rows.where(F.col("query_id") % k == 0).mapInArrow(run, rows.schema) for name, k in (("all", 1), ("half", 2))}
    got = {r.method: (r.hosts, r.steps, r.step_ratio) for r in measures.compare(made).collect()}
    assert got == {"all": (50, 1225, 1225 / 600), "half": (25, 600, 1.0)} and seen.value == 75


def test_missing_second_labels_cost_the_steps_of_a_search():
    """The filter without started searches has the answers, candidates, retests and steps of one that starts all."""
    from graphsieve.functions.canon import from_code
    from graphsieve.functions.kernel import Host, contains
    from graphsieve.functions.sequence import Rarity, encode, order
    from graphsieve.plans import index as ix
    from graphsieve.plans import search

    codes = {1: "A,B|0-1", 2: "A,C|0-1", 3: "A,B,C|0-1,1-2", 4: "A|"}
    seqs = {g: encode(h := from_code(c), order(h, Rarity())) for g, c in {10: "A,B|0-1", 11: "A,B,C|0-1,0-2,1-2", 12: "C,D|0-1", 13: "A|", 14: "A,D|0-1", 15: "A,A|"}.items()}
    lists = {1: {10, 11}, 2: {11}, 3: set(), 4: {10, 11, 13, 14, 15}}
    index = ix.LocalIndex({-1: {g: (0, s) for g, s in seqs.items()}}, lists, Rarity(), {}, codes)
    run = search.exclusion_filter(index)
    for labels, links in (("AB", [(0, 1)]), ("AAB", [(0, 1), (0, 2), (1, 2)]), ("AE", [(0, 1)]), ("CE", [(0, 1)]), ("ABC", [(0, 1), (0, 2), (1, 2)]), ("AA", [])):
        nbrs = [[(b if a == v else a, 0) for a, b in links if v in (a, b)] for v in range(len(labels))]
        plain, gone, there = Host(list(labels), nbrs), set(), []
        for f, c in codes.items():
            if contains(encode(g := from_code(c), order(g, Rarity())), plain):
                there.append(f)
            else:
                gone |= lists[f]
        left = set(seqs) - gone
        want = ({g for g in left if contains(seqs[g], plain)}, len(left), sum(len(lists[f] & left) for f in there))
        host = Host(list(labels), nbrs)
        assert run(host) == want and host.steps == plain.steps


def test_sequences_searched_in_one_walk_take_their_own_steps():
    from graphsieve.functions.kernel import alone

    rng = random.Random(3)
    for _ in range(30):
        labels = [rng.choice("abc") for _ in range(9)]
        links = {(a, b) for a in range(9) for b in range(a) if rng.random() < 0.3}
        nbrs = [[(b if a == v else a, 0) for a, b in links if v in (a, b)] for v in range(9)]
        trie, seqs = Trie(), {}
        for g, c in enumerate(("a,b|0-1", "a,b,c|0-1,0-2", "a,b,c|0-1,0-2,1-2", "a,a,b|0-1,0-2,1-2", "a|", "d,e|0-1", "a,b,b,c|0-1,0-2,1-3,2-3", "b,c|")):
            h = from_code(c)
            seqs[g] = encode(h, order(h, Rarity()))
            trie.add(seqs[g], g)
        flat = trie.flat()
        for open_ in (None, flat.mask({1, 3, 5, 6})):
            for _ in range(2):  # a walk leaves the trie as it was
                host, plain = Host(labels, nbrs), Host(labels, nbrs)
                want = {g for g, s in seqs.items() if (open_ is None or g in {1, 3, 5, 6}) and next(mappings(s, plain), None) is not None}
                assert {flat.names[at] for at in alone(flat, host, open_)} == want and host.steps == plain.steps


def test_methods_are_small_where_they_are_sent():
    """A number of bits for each guest of 20 000 took 27 MB in every task."""
    from pyspark import cloudpickle

    bits = search.Bits(range(20_000))
    mask = bits.of({3, 19_999, 50_000})
    sent = cloudpickle.dumps(bits)
    assert len(sent) < 300_000 and cloudpickle.loads(sent).set(mask) == {3, 19_999}
