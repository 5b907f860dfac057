"""Graph families from the given tables.

Vertex numbers are dense ranks of stable vertex keys inside a graph, so every family is a few equi-joins and one
window over the graph's own rows.  Loops and repeated edges never arise: keys and pairs are made distinct.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from graphsieve.model import Graphs, GraphSpec, unpacked
from graphsieve.plans.lineage import cut
from graphsieve.sources.stars import star_packer
from graphsieve.sources.tables import scan


def from_keys(vertices: DataFrame, edges: DataFrame, spec: GraphSpec = GraphSpec()) -> Graphs:
    """Graphs from ``(graph_id, vkey, label)`` and ``(graph_id, a, b[, elabel])`` with keys as ends."""
    v = vertices.select("graph_id", "vkey", "label").distinct()
    v = v.withColumn("vid", (F.row_number().over(W.partitionBy("graph_id").orderBy("vkey")) - 1).cast("int"))
    at = lambda end, name: v.select("graph_id", F.col("vkey").alias(end), F.col("vid").alias(name))
    e = edges if "elabel" in edges.columns else edges.withColumn("elabel", F.lit(0))
    e = e.join(at("a", "x"), ["graph_id", "a"]).join(at("b", "y"), ["graph_id", "b"]).where("x <> y")
    if not spec.directed:
        e = e.select("graph_id", F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"), F.col("elabel").cast("int").alias("elabel"))
        if not spec.edge_labelled:
            e = e.distinct()
        else:
            e = e.groupBy("graph_id", "src", "dst").agg(F.min("elabel").alias("elabel"))
    else:
        e = e.groupBy("graph_id", F.col("x").alias("src"), F.col("y").alias("dst")).agg(F.min("elabel").cast("int").alias("elabel"))
    return Graphs(v.select("graph_id", "vid", "vkey", "label"), e.select("graph_id", "src", "dst", "elabel"), spec)


#: Elements of pages that a task holds as objects before it sends them on.
MAX_HELD = 20_000
#: Suppliers that are sent to every task.
MAX_SENT = 500_000


def order_lines(spark: SparkSession, sf_dir: str, brand: bool = False, together: bool = False) -> DataFrame:
    """``(graph_id, cust, hub, part, supp, part_label, supp_label, flag)`` of every line.  ``together``: the lines of an order lie in
    one partition; both sides are dealt by name before they meet, so no join moves or splits what is dealt."""
    part = scan(spark, sf_dir, "part", ["p_partkey", "p_brand" if brand else "p_type"]).toDF("part", "part_label")
    supp = (
        scan(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
        .join(scan(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"]), F.col("s_nationkey") == F.col("n_nationkey"))
        .join(scan(spark, sf_dir, "region", ["r_regionkey", "r_name"]), F.col("n_regionkey") == F.col("r_regionkey"))
        .select(F.col("s_suppkey").alias("supp"), F.col("r_name").alias("supp_label"))
    )
    if scan(spark, sf_dir, "supplier", ["s_suppkey"]).count() <= MAX_SENT:  # a key and a region each; else lines would be dealt by supplier
        supp = F.broadcast(supp)
    line = scan(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_returnflag"]).toDF("graph_id", "part", "supp", "flag")
    orders = scan(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderpriority"]).toDF("graph_id", "cust", "hub")
    lines = line.join(part, "part", "left").join(supp, "supp", "left")
    if not together:
        return orders.join(lines, "graph_id", "left")
    if dict(orders.dtypes)["graph_id"] != dict(lines.dtypes)["graph_id"]:  # keys of two types meet in a third
        return orders.join(lines, "graph_id", "left").repartition("graph_id")
    return orders.repartition("graph_id").join(lines.repartition("graph_id"), "graph_id", "left")


def _star(lines: DataFrame, graph: str, spec: GraphSpec) -> Graphs:
    g = F.col(graph).alias("graph_id")
    hub = F.concat(F.lit("a"), F.lpad(F.col("graph_id").cast("string"), 12, "0"))
    p, s = F.concat(F.lit("p"), F.lpad(F.col("part").cast("string"), 12, "0")), F.concat(F.lit("s"), F.lpad(F.col("supp").cast("string"), 12, "0"))
    have = F.col("part").isNotNull() & F.col("supp").isNotNull()
    vertices = lines.select(
        g,
        F.explode(
            F.array_compact(
                F.array(
                    F.struct(hub.alias("vkey"), F.concat(F.lit("O:"), "hub").alias("label")),
                    F.when(have, F.struct(p.alias("vkey"), F.concat(F.lit("P:"), "part_label").alias("label"))),
                    F.when(have, F.struct(s.alias("vkey"), F.concat(F.lit("S:"), "supp_label").alias("label"))),
                )
            )
        ).alias("v"),
    ).select("graph_id", "v.*")
    code = F.when(F.col("flag") == "A", 1).when(F.col("flag") == "N", 2).otherwise(3)
    edges = lines.where(have).select(
        g,
        F.explode(
            F.array(
                F.struct(hub.alias("a"), p.alias("b"), F.lit(0).alias("elabel")),
                F.struct(hub.alias("a"), s.alias("b"), F.lit(0).alias("elabel")),
                F.struct(p.alias("a"), s.alias("b"), code.alias("elabel")),
            )
        ).alias("e"),
    ).select("graph_id", "e.*")
    return from_keys(vertices, edges if spec.edge_labelled else edges.drop("elabel"), spec)


def order_graph(spark: SparkSession, sf_dir: str, brand: bool = False, spec: GraphSpec = GraphSpec()) -> Graphs:
    """An order, its distinct parts and suppliers; every line is a triangle."""
    return _star(order_lines(spark, sf_dir, brand), "graph_id", spec)


def customer_graph(spark: SparkSession, sf_dir: str) -> Graphs:
    """All orders of a customer, parts and suppliers merged."""
    return _star(order_lines(spark, sf_dir), "cust", GraphSpec())


def packed_stars(spark: SparkSession, sf_dir: str, graph: str = "graph_id", spec: GraphSpec = GraphSpec()) -> DataFrame:
    """``(graph_id, labels, nbrs, lines, form)``: the graphs of ``order_graph``, or of ``customer_graph`` with ``graph`` as
    ``cust``, packed from a graph's lines where they lie together; ``lines`` counts lines with a part.  Graphs of one ``form``,
    a pair of hashes of the labels and the numbered lines, have equal labels and neighbours."""
    flag = F.when(F.col("flag") == "A", 1).when(F.col("flag") == "N", 2).otherwise(3) if spec.edge_labelled else F.lit(0)
    own = graph == "graph_id"
    rows = order_lines(spark, sf_dir, together=own).select(F.col(graph).alias("g"), *([] if own else [F.col("graph_id").alias("o")]), "hub", "part", "part_label", "supp", "supp_label", *([flag.alias("code")] if spec.edge_labelled else []))
    kind = dict(rows.dtypes)["g"]
    schema = f"graph_id {kind}, labels array<string>, nbrs array<array<struct<to:int,code:int>>>, lines long, at array<int>"
    each = (rows if own else rows.repartition("g")).sortWithinPartitions("g").mapInArrow(star_packer(spec), schema)
    return each.select("graph_id", "labels", "nbrs", "lines", F.struct(F.xxhash64("labels", "at").alias("a"), F.xxhash64(F.lit(1), "at", "labels").alias("b")).alias("form"))


def order_shapes(spark: SparkSession, sf_dir: str, max_lines: int = 2, min_lines: int = 1, packed: DataFrame | None = None) -> Graphs:
    """One order for each (priority, multiset of (part type, region)) of its lines, among orders whose parts and suppliers
    are all distinct; the smallest key stands for its shape.  ``packed``: rows of ``packed_stars``; the smallest
    key of each form is enough, for equal orders have one shape."""
    packed = packed_stars(spark, sf_dir) if packed is None else packed
    few = packed.where(F.col("lines").between(min_lines, max_lines) & (F.size("labels") == 2 * F.col("lines") + 1) & F.expr("size(filter(labels, x -> x like 'P:%')) = lines"))
    # every part has one line, so its second neighbour after the hub is that line's supplier
    shape = F.expr("array_join(array_sort(transform(sequence(1, cast(lines as int)), i -> concat_ws('~', substr(labels[i], 3), substr(labels[nbrs[i][1].to], 3)))), '^')")
    return unpacked(cut(few.groupBy(F.expr("labels[0]").alias("hub"), shape.alias("shape")).agg(F.min_by(F.struct("graph_id", "labels", "nbrs"), "graph_id").alias("x")).select("x.*")))


def session_graph(spark: SparkSession, sf_dir: str, days: int = 7, spec: GraphSpec = GraphSpec()) -> Graphs:
    """Events of a user in a window of ``days``; edges to the previous event and to the previous one of its type."""
    e = scan(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    slot = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / (86400 * days))
    e = e.withColumn("graph_id", (F.col("user_id") * 100_000 + slot).cast("long"))
    w = W.partitionBy("graph_id").orderBy("ts", "event_id")
    e = e.withColumn("p", F.lag("event_id").over(w)).withColumn("q", F.lag("event_id").over(W.partitionBy("graph_id", "event_type").orderBy("ts", "event_id")))
    key = lambda c: F.lpad(F.col(c).cast("string"), 12, "0")
    edges = e.select("graph_id", key("event_id").alias("b"), F.explode(F.array_compact(F.array(F.col("p"), F.col("q")))).alias("x")).select("graph_id", key("x").alias("a"), "b").distinct()
    return from_keys(e.select("graph_id", key("event_id").alias("vkey"), F.concat(F.lit("E:"), "event_type").alias("label")), edges, spec)


def dialogue_graph(spark: SparkSession, sf_dir: str) -> Graphs:
    """Turns of a conversation; edges to the turn before and to the previous turn of the same role."""
    c = scan(spark, sf_dir, "conversations", ["conv_id", "turn", "role"]).toDF("graph_id", "turn", "role")
    w, r = W.partitionBy("graph_id").orderBy("turn"), W.partitionBy("graph_id", "role").orderBy("turn")
    c = c.withColumn("p", F.lag("turn").over(w)).withColumn("q", F.lag("turn").over(r))
    key = lambda col: F.lpad(F.col(col).cast("string"), 8, "0")
    edges = c.select("graph_id", key("turn").alias("b"), F.explode(F.array_compact(F.array("p", "q"))).alias("x")).select("graph_id", key("x").alias("a"), "b").distinct()
    return from_keys(c.select(F.col("graph_id").cast("long").alias("graph_id"), key("turn").alias("vkey"), F.concat(F.lit("R:"), "role").alias("label")), edges.withColumn("graph_id", F.col("graph_id").cast("long")))


def similarity_edges(spark: SparkSession, sf_dir: str, threshold: float = 0.377, block_rows: int = 2048) -> DataFrame:
    """``(a, b)`` of vectors whose cosine reaches the threshold.  At so low a threshold no bound rules out pairs, so it is a theta
    join in blocks: as many blocks as keep ``block_rows`` rows each, every pair of blocks a task of bounded size with one
    matrix product.  Null, zero and non-finite vectors have no edges; vectors of different lengths are not compared."""
    import numpy as np
    import pyarrow as pa

    bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    v = scan(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("v"))
    v = v.where(F.col("id").isNotNull() & F.col("v").isNotNull()).where(~F.coalesce(bad, F.lit(True)) & F.exists("v", lambda x: x != 0)).select("id", "v", F.size("v").alias("dim"))
    blocks = max(1, -(-v.count() // block_rows))
    v = v.withColumn("h", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    left = v.select("dim", F.col("h").alias("i"), F.explode(F.sequence(F.col("h"), F.lit(blocks - 1))).alias("j"), F.lit(True).alias("is_left"), "id", "v")
    right = v.where("h > 0").select("dim", F.explode(F.sequence(F.lit(0), F.col("h") - 1)).alias("i"), F.col("h").alias("j"), F.lit(False).alias("is_left"), "id", "v")

    def pairs(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        ids, own = group["id"].to_numpy(), group["is_left"].to_numpy()
        x = np.stack([np.asarray(u, float) for u in group["v"].to_pylist()])
        x /= np.sqrt((x * x).sum(axis=1))[:, None]
        l, r = np.nonzero(own)[0], np.nonzero(~own)[0] if group["i"][0].as_py() != group["j"][0].as_py() else np.nonzero(own)[0]
        a, b = [], []
        for lo in range(0, len(l), 512):
            at, to = np.nonzero(x[l[lo : lo + 512]] @ x[r].T >= threshold)
            p, q = ids[l[lo + at]], ids[r[to]]
            keep = p != q if l is not r and len(r) and not own[r[0]] else p < q
            a.append(np.minimum(p, q)[keep])
            b.append(np.maximum(p, q)[keep])
        none = np.zeros(0, np.int64)
        return pa.table({"a": np.concatenate([none, *a]), "b": np.concatenate([none, *b])})

    return left.unionByName(right).groupBy("dim", "i", "j").applyInArrow(pairs, "a long, b long")


WORD_CLASS = "case when length(w) <= 2 then 'tiny' when length(w) <= 4 then 'short' when length(w) <= 7 then 'mid' else 'long' end"


def word_graph(spark: SparkSession, sf_dir: str) -> Graphs:
    """Distinct words of a whole text, labelled by length; edges between words that follow each other in a sentence, which ends
    at a full stop or line feed.  Benchmark passages are graphs with the negative ids ``-1 - item_id``.  A text is read in
    its own row, so a task holds the words of one text at a time."""
    import pyarrow as pa

    from graphsieve.functions.words import follow_pairs, words_of

    def reader(rows_of, fields):
        """One row of ``fields`` for each item that ``rows_of(text)`` gives, in batches of some 50 000."""

        def run(batches):
            pack = lambda ids, cols: pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *(pa.array(c, k) for c, (_, k) in zip(cols, fields))], names=["graph_id", *(n for n, _ in fields)])
            for batch in batches:
                ids, cols = [], [[] for _ in fields]
                for i in range(batch.num_rows):
                    got = rows_of(batch.column(1)[i].as_py())
                    ids += [batch.column(0)[i].as_py()] * len(got[0])
                    for c, x in zip(cols, got):
                        c += x
                    if len(ids) >= 50_000:
                        yield pack(ids, cols)
                        ids, cols = [], [[] for _ in fields]
                if ids:
                    yield pack(ids, cols)

        return run

    texts = scan(spark, sf_dir, "documents", ["doc_id", "text"]).toDF("graph_id", "text").unionByName(scan(spark, sf_dir, "benchmark", ["item_id", "text"]).select((-1 - F.col("item_id")).alias("graph_id"), "text"))
    texts = texts.where("text is not null").select(F.col("graph_id").cast("long").alias("graph_id"), "text")
    v = texts.mapInArrow(reader(words_of, [("vid", pa.int32()), ("vkey", pa.string())]), "graph_id long, vid int, vkey string").withColumn("w", F.col("vkey"))
    e = texts.mapInArrow(reader(follow_pairs, [("src", pa.int32()), ("dst", pa.int32())]), "graph_id long, src int, dst int")
    return Graphs(v.select("graph_id", "vid", "vkey", F.expr(WORD_CLASS).alias("label")), e.select("graph_id", "src", "dst", F.lit(0).alias("elabel")))


def dom_graph(spark: SparkSession, sf_dir: str) -> Graphs:
    """Elements of a page labelled by tag; edges from parent to child."""
    import pyarrow as pa

    from graphsieve.functions.dom import tag_edges

    def run(batches):
        for batch in batches:
            rows = [(p, *e) for p, h in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for e in tag_edges(h)]
            cols = list(zip(*rows)) if rows else [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(cols, (pa.int64(), pa.int32(), pa.string(), pa.int32()))], names=["graph_id", "vid", "label", "parent"])

    rows = scan(spark, sf_dir, "pages", ["page_id", "html"]).mapInArrow(run, "graph_id long, vid int, label string, parent int")
    return Graphs(rows.select("graph_id", "vid", F.concat(F.lit("T:"), "label").alias("label")), rows.where("parent >= 0").select("graph_id", F.col("parent").alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("elabel")))


def packed_doms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(graph_id, labels, nbrs, form)``: the graphs of ``dom_graph``, each page parsed once and packed in its row.  Pages of one
    ``form``, a pair of hashes of tags and parents, have equal labels and neighbours."""
    import pyarrow as pa

    from graphsieve.functions.dom import tag_edges

    link = pa.struct([pa.field("to", pa.int32()), pa.field("code", pa.int32())])
    kinds = (pa.int64(), pa.list_(pa.string()), pa.list_(pa.list_(link)), pa.list_(pa.int32()))
    pack = lambda *cols: pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["graph_id", "labels", "nbrs", "above"])

    def run(batches):
        for batch in batches:
            ids, labels, above, nbrs, held = [], [], [], [], 0
            for i in range(batch.num_rows):
                tree = tag_edges(batch.column(1)[i].as_py())
                if not tree:
                    continue
                rows = [[] for _ in tree]
                for v, _, parent in tree:  # a parent comes before its children, so rows are in order
                    if parent >= 0:
                        rows[v].append({"to": parent, "code": 0})
                        rows[parent].append({"to": v, "code": 0})
                ids.append(batch.column(0)[i].as_py())
                labels.append([f"T:{tag}" for _, tag, _ in tree])
                above.append([parent for *_, parent in tree])
                nbrs.append(rows)
                held += len(tree)
                if held >= MAX_HELD:
                    yield pack(ids, labels, nbrs, above)
                    ids, labels, above, nbrs, held = [], [], [], [], 0
            yield pack(ids, labels, nbrs, above)

    pages, least = scan(spark, sf_dir, "pages", ["page_id", "html"]), spark.sparkContext.defaultParallelism
    pages = pages.repartition(least * 4) if pages.rdd.getNumPartitions() < least else pages
    rows = pages.mapInArrow(run, "graph_id long, labels array<string>, nbrs array<array<struct<to:int,code:int>>>, above array<int>")
    return rows.select("graph_id", "labels", "nbrs", F.struct(F.xxhash64("labels", "above").alias("a"), F.xxhash64(F.lit(1), "above", "labels").alias("b")).alias("form"))
