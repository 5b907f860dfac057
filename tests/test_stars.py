"""Packing of stars by the batch, and shapes from one host of each form."""

import pyarrow as pa

from graphsieve.model import GraphSpec
from graphsieve.plans import search
from graphsieve.plans import workloads as w
from graphsieve.sources import builders
from graphsieve.sources.stars import star_packer

NAMES = ["g", "o", "hub", "part", "part_label", "supp", "supp_label", "code"]


def _lines(*rows):
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int32()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=NAMES)


def _packed(batches, spec=GraphSpec()):
    return [r for b in star_packer(spec)(iter(batches)) for r in b.to_pylist()]


def test_graphs_that_cross_batches_are_packed_whole():
    rows = [(None, 9, "H", 5, "X", 1, "E", 1), (1, 1, "U", 5, "X", 2, None, 2), (1, 1, "U", 4, None, 2, None, 2), (1, 1, "U", 5, "X", 2, None, 1), (1, 1, "U", 7, "Y", None, None, 1), (2, 2, "U", None, None, None, None, 3), (3, 3, None, 6, "Y", 1, "E", 3)]
    whole = _lines(*rows)
    for spec in (GraphSpec(), GraphSpec(directed=True, edge_labelled=True)):
        want = _packed([whole], spec)
        assert want == _packed([whole.slice(i, 1) for i in range(len(rows))], spec) == _packed([whole.slice(0, 3), whole.slice(3, 0), whole.slice(3)], spec)
    assert [r["graph_id"] for r in want] == [None, 1, 2, 3] and [r["lines"] for r in want] == [1, 4, 0, 1]
    assert [r["labels"] for r in want] == [["O:H", "P:X", "S:E"], ["O:U", None, "P:X", None], ["O:U"], [None, "P:Y", "S:E"]]
    assert [[(x["to"], x["code"]) for x in v] for v in want[1]["nbrs"]] == [[(1, 0), (2, 0), (3, 0)], [(0, 1), (3, 4)], [(0, 1), (3, 2)], [(0, 1), (1, 5), (2, 3)]]
    assert want[2]["nbrs"] == [[]]


def _tables(spark, folder, lines, types):
    for name in ("nation", "region"):
        spark.read.parquet(f"/root/testdata/sf0.001/{name}.parquet").write.parquet(f"{folder}/{name}.parquet")
    spark.createDataFrame([(o, 1, "1-URGENT") for o in sorted({x[0] for x in lines})], "o_orderkey long, o_custkey long, o_orderpriority string").write.parquet(f"{folder}/orders.parquet")
    spark.createDataFrame([(*x, "A") for x in lines], "l_orderkey long, l_partkey long, l_suppkey long, l_returnflag string").write.parquet(f"{folder}/lineitem.parquet")
    spark.createDataFrame(types, "p_partkey long, p_type string").write.parquet(f"{folder}/part.parquet")
    spark.createDataFrame([(s, s) for s in range(1, 5)], "s_suppkey long, s_nationkey long").write.parquet(f"{folder}/supplier.parquet")


def test_hosts_without_a_label_share_a_form_only_if_equal(spark, tmp_path):
    """Two orders whose unlabelled part stands in another place."""
    _tables(spark, tmp_path, [(1, 1, 1), (1, 2, 2), (2, 3, 1), (2, 4, 2), (3, 1, 1), (3, 2, 2)], [(1, None), (2, "X"), (3, "X"), (4, None)])
    rows = {r.graph_id: r for r in builders.packed_stars(spark, str(tmp_path)).collect()}
    assert rows[1].labels != rows[2].labels and rows[1].form != rows[2].form
    assert rows[1].labels == rows[3].labels and rows[1].form == rows[3].form


def test_shapes_need_one_host_of_each_form(spark, tmp_path):
    lines = [(o, p + 10 * (o % 4), s) for o in range(40) for p, s in (((1, 1),) if o % 3 else ((1, 1), (2, 2)))]
    _tables(spark, tmp_path, lines, [(p + 10 * k, f"T{p}") for p in (1, 2) for k in range(4)])
    d = str(tmp_path)
    hosts = w.packed_hosts(spark, d)
    few = search.one_each(hosts)
    assert few.count() < hosts.count() / 2
    at = lambda packed: {r.graph_id for r in builders.order_shapes(spark, d, packed=packed).vertices.collect()}
    assert at(few) == at(hosts) == {0, 1}
    assert {r.graph_id for r in w.shapes(spark, d).vertices.collect()} == {0, 1}


def test_equal_page_trees_are_mined_and_searched_once(spark, tmp_path):
    """Packed page trees are those of the vertex and edge tables; equal ones count all in the mining."""
    from pyspark.sql import functions as F

    from graphsieve.operators import mine
    from graphsieve.queries import QUERIES

    kinds = ["<html><body><p>a<p>b<ul><li>x<li>y</ul></body></html>", "<html><body><div><p>a</p><div>b</div></div></body></html>", "<div><br><ul><li><p>z</ul></div>", "no tags", "", None]
    rows = [(i, f"u{i}", None if (h := kinds[i % 7 % 6]) is None else h.replace("a", f"text {i}")) for i in range(70)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    d = str(tmp_path)
    packed, want = w.stored(builders.packed_doms(spark, d)), w.cut(builders.dom_graph(spark, d).packed())
    at = lambda t: {r.graph_id: (r.labels, [[tuple(x) for x in v] for v in r.nbrs]) for r in t.collect()}
    assert at(packed) == at(want) and packed.count() == 40
    each = search.counted(packed)
    assert each.count() == 3 and each.agg(F.sum("n")).first()[0] == 40
    grown = lambda t: {tuple(r) for r in mine.edge_growth(w.cut(t), 40, 0.005, 1.0, 3).collect()}
    assert grown(each) == grown(want)
    index, _ = w.family_index(spark, d, "dom", packed, hi=1.0)
    alone = {tuple(r) for r in search.search(index, want, "layered", "fused").collect()}
    assert {tuple(r) for r in QUERIES["dom_contain"](spark, d).collect()} == alone
