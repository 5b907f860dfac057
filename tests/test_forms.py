"""Order graphs packed in one row, and searches that equal hosts share."""

import os

from graphsieve import queries
from graphsieve.model import GraphSpec
from graphsieve.plans import search
from graphsieve.plans import workloads as w
from graphsieve.sources import builders
from graphsieve.functions.kernel import Host, contains
from graphsieve.plans import measures
from pyspark.sql import functions as F


def _rows(packed):
    return {r.graph_id: (r.labels, [[tuple(x) for x in n] for n in r.nbrs]) for r in packed.select("graph_id", "labels", "nbrs").collect()}


def test_packed_stars_equal_the_graphs_of_vertex_and_edge_tables(spark, data):
    for spec in (GraphSpec(), GraphSpec(directed=True, edge_labelled=True)):
        assert _rows(builders.packed_stars(spark, data, spec=spec)) == _rows(builders.order_graph(spark, data, spec=spec).packed())
    assert _rows(builders.packed_stars(spark, data, "cust")) == _rows(builders.customer_graph(spark, data).packed())


def test_hosts_are_stored_in_fewer_bytes_than_their_rows(spark, data):
    files = w.packed_hosts(spark, data).inputFiles()
    assert files and all(f.endswith(".parquet") for f in files)
    assert sum(os.path.getsize(f.removeprefix("file://")) for f in files) < 400 * w.packed_hosts(spark, data).count()


def test_equal_hosts_share_a_search_and_all_have_answers(spark, data):
    hosts, index = w.packed_hosts(spark, data), w.shape_index(spark, data)
    few = hosts.where("graph_id % 7 = 0")
    copies = w.stored(few.unionAll(few.withColumn("graph_id", few.graph_id + 10**9)).unionAll(few.withColumn("graph_id", few.graph_id + 2 * 10**9)))
    own, members = search.forms(copies)
    assert own.count() <= few.count() and members.count() == copies.count()
    assert search.forms(few) is None  # few equal hosts: nothing to share
    for method in ("layered", "naive"):
        alone = {(r.query_id, tuple(r.answers), r.steps) for r in search.run(index, few, method).collect()}
        got = search.run(index, copies, method).collect()
        assert len(got) == copies.count() and {(r.query_id % 10**9, tuple(r.answers), r.steps) for r in got} == alone
    pairs = {(r.query_id, r.graph_id) for r in search.search(index, copies, "layered", "fused").collect()}
    assert pairs == {(q + k * 10**9, g) for q, answers, _ in alone for g in answers for k in range(3)}
    assert pairs == {(r.query_id, r.graph_id) for r in search.staged(index, copies).collect()}


def test_worked_examples_read_their_table(spark, data, tmp_path):
    """Covers of a table that holds customers of two nations alone."""
    for name in ("nation", "region"):
        os.symlink(f"{data}/{name}.parquet", tmp_path / f"{name}.parquet")
    spark.read.parquet(f"{data}/customer.parquet").where("c_nationkey in (3, 8)").write.parquet(str(tmp_path / "customer.parquet"))
    assert {r.graph_id for r in queries.cover_example(spark, str(tmp_path)).collect()} <= {3, 8}
    assert queries.cover_example_gains(spark, str(tmp_path)).count() in (1, 2)
    assert all(r.at_least_half for r in queries.QUERIES["cover_optimum_small"](spark, str(tmp_path)).collect())


def test_search_examples_read_their_table(spark, data):
    """Mappings name the parts of an order, and every order is counted with witness lists and without."""
    orders, parts = spark.read.parquet(f"{data}/orders.parquet").count(), {str(r.l_partkey) for r in spark.read.parquet(f"{data}/lineitem.parquet").select("l_partkey").collect()}
    found = queries.QUERIES["example_backtracking"](spark, data).where("part = 'prefix'").collect()
    assert len(found) > 1 and {r.mapping.split(",")[1][1:] for r in found} <= parts
    rows = queries.QUERIES["example_witness"](spark, data).collect()
    assert [sum(r.hosts for r in rows if r.witness == use) for use in (True, False)] == [orders, orders]
    assert sum(r.candidates * r.hosts for r in rows if r.witness) < sum(r.candidates * r.hosts for r in rows if not r.witness)


def test_common_parts_from_the_largest_down():
    """Parts sought from the largest down give the groups that parts grown from small ones give."""
    import random

    from graphsieve.functions.canon import induced_code, induced_form
    from graphsieve.functions.kernel import Host
    from graphsieve.functions.sequence import Rarity
    from graphsieve.plans import search

    rng, graphs = random.Random(8), {}
    for g in range(25):
        n = rng.randint(3, 6)
        links = {(v, rng.randrange(v)) for v in range(1, n) if rng.random() < 0.9} | {(v, u) for v in range(n) for u in range(v) if rng.random() < 0.2}
        graphs[g] = Host([rng.choice("ab") for _ in range(n)], [[(b if a == v else a, 0) for a, b in links if v in (a, b)] for v in range(n)])
    up, down = {c: own for level in search.parts_up(graphs) for c, own in level.items()}, {c: own for level in search.parts_down(graphs, set(graphs)) for c, own in level.items()}
    assert up == down and len({len(c.split("|")[0]) for c in up}) > 3
    parts = [(h, s) for h in graphs.values() for s in search.sets_of(h, 3)]
    assert all((induced_code(*a) == induced_code(*b)) == (induced_form(*a) == induced_form(*b)) for a in parts for b in parts[:30])
    whole, search.MAX_WHOLE = search.MAX_WHOLE, 0
    try:
        grown = [m for _, m in search.forest(graphs, Rarity())]
    finally:
        search.MAX_WHOLE = whole
    assert [m for _, m in search.forest(graphs, Rarity())] == grown


def test_forest_of_wide_guests_seeks_few_parts():
    """Stars of five lines have 1 034 connected parts each; those that share ten vertices need eleven or twelve."""
    from graphsieve.functions import canon
    from graphsieve.functions.kernel import Host
    from graphsieve.functions.sequence import Rarity
    from graphsieve.plans import search

    def star(last):
        links = [x for i in range(5) for x in ((0, 2 * i + 1), (0, 2 * i + 2), (2 * i + 1, 2 * i + 2))]
        labels = ["O", *(f"{kind}{i}" for i in range(5) for kind in "PS")]
        labels[10] = last
        return Host(labels, [[(b if a == v else a, 0) for a, b in links if v in (a, b)] for v in range(11)])

    seen, real = [0], search.induced_code

    def counted(*args):
        seen[0] += 1
        return real(*args)

    search.induced_code = counted
    try:
        groups = search.forest({g: star(f"S{g}x") for g in range(6)}, Rarity())
    finally:
        search.induced_code = real
    assert [m for _, m in groups] == [set(range(6))] and seen[0] < 20 and canon.from_code("a|").labels == ["a"]


def test_common_parts_in_tasks(spark):
    """Many graphs are searched in tasks, with the parts that the driver finds."""
    from graphsieve.functions.kernel import Host
    from graphsieve.plans import search

    graphs = {g: Host(["a", f"b{g % 7}", f"c{g % 300}"], [[(1, 0), (2, 0)], [(0, 0)], [(0, 0)]]) for g in range(1100)}
    want = {c: own for level in search.parts_up(graphs) for c, own in level.items()}
    assert {c: own for level in search.parts_down(graphs, set(graphs)) for c, own in level.items()} == want


def test_sums_over_forms_are_sums_over_hosts(spark, data):
    """Every order twice: half the rows are searched and summed."""
    one = w.stored(builders.packed_stars(spark, data))
    twice = w.stored(one.unionByName(one.withColumn("graph_id", F.col("graph_id") + 1_000_000)))
    index = w.shape_index(spark, data)
    for method in ("two_phase", "layered"):
        each, summed = search.run(index, twice, method).drop("ns").withColumn("ns", F.lit(1)), search.run(index, twice, method, summed=True).drop("ns").withColumn("ns", F.lit(1))
        assert summed.count() <= one.count() and each.count() == twice.count()
        assert measures.totals(summed).collect() == measures.totals(each).collect()
        assert sorted(measures.by_bucket(summed, 2).collect()) == sorted(measures.by_bucket(each, 2).collect())


def test_directed_hosts_are_the_plain_ones_with_directions(spark, data):
    rows = lambda hosts: hosts.orderBy("graph_id").select("graph_id", "labels", "nbrs").collect()
    assert rows(w.directed_hosts(spark, data)) == rows(builders.packed_stars(spark, data, spec=GraphSpec(directed=True)))


def test_lines_are_dealt_by_order_once(spark, data):
    plan = builders.packed_stars(spark, data)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(g#" not in plan


def test_searches_keep_how_sequences_start():
    host = Host(["a", "b"], [[(1, 0)], [(0, 0)]])
    assert contains((("a", -1, 0, ()), ("b", 0, 0, ())), host) and host._starts and host.steps == 2


def test_pages_are_sent_on_before_a_batch_is_read(spark, data, monkeypatch):
    """With a bound of one element each page is sent on its own, and all are there."""
    whole = _rows(builders.packed_doms(spark, data))
    monkeypatch.setattr(builders, "MAX_HELD", 1)
    assert _rows(builders.packed_doms(spark, data)) == whole == _rows(builders.dom_graph(spark, data).packed())
