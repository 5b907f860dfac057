"""Search as joins: one step per depth over a frontier of partial mappings.

The frontier is keyed on the host; a step joins it with the entries of the trie below (broadcast behind a size check) and
with the host's adjacency, keeps injective mappings whose back edges hold, and appends the new vertex.  Positions that no
later entry refers to, and whose label no later entry has, could be dropped; injectivity keeps them here, so counts of
mappings are exact.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.model import Graphs
from graphsieve.plans.lineage import cut

#: Entries sent to all tasks at most; larger tries are joined by shuffle.
BROADCAST_ENTRIES = 500_000


def adjacency(hosts: Graphs) -> DataFrame:
    """``(query_id, v, to, label, code)`` in both directions."""
    code = F.col("elabel") if hosts.spec.edge_labelled else F.lit(0)
    e = hosts.edges.select("graph_id", "src", "dst", code.cast("int").alias("code"))
    ends = hosts.vertices.select(F.col("graph_id"), F.col("vid").alias("to"), "label")
    both = e.selectExpr("graph_id", "src as v", "dst as to", "code").unionByName(e.selectExpr("graph_id", "dst as v", "src as to", "code"))
    return both.join(ends, ["graph_id", "to"]).select(F.col("graph_id").alias("query_id"), "v", "to", "label", "code")


def entries(sequences: DataFrame) -> DataFrame:
    """``(node, parent, depth, label, pos, code, back, ends)`` of the tree of all sequences, shared across groups."""
    text = lambda e: F.concat_ws("/", e.label, e.parent.cast("string"), e.code.cast("string"), F.array_join(F.transform(e.back, lambda b: F.concat_ws("+", b.at.cast("string"), b.code.cast("string"))), ","))
    rows = sequences.select("graph_id", F.size("seq").alias("n"), F.transform("seq", text).alias("t"), "seq").select("graph_id", "n", "t", F.posexplode("seq").alias("p", "e"))
    path = lambda k: F.xxhash64(F.array_join(F.slice("t", F.lit(1), k), ";"))
    rows = rows.withColumn("node", path(F.col("p") + 1)).withColumn("parent", F.when(F.col("p") > 0, path(F.col("p"))).otherwise(F.lit(0)))
    return rows.groupBy("node", "parent", (F.col("p") + 1).alias("depth"), F.col("e.label").alias("label"), F.col("e.parent").alias("pos"), F.col("e.code").alias("code"), F.col("e.back").alias("back")).agg(
        F.collect_set(F.when(F.col("n") == F.col("p") + 1, F.col("graph_id"))).alias("ends")
    )


def match(sequences: DataFrame, hosts: Graphs, mode: str = "exists", induced: bool = False) -> DataFrame:
    """``(query_id, graph_id)``, or with ``mode='all'`` also ``n_mappings``."""
    tree = cut(entries(sequences))
    small = tree.count() <= BROADCAST_ENTRIES
    hint = F.broadcast if small else (lambda df: df)
    adj = cut(adjacency(hosts))
    rows = adj.groupBy("query_id", F.col("v").alias("u")).agg(F.map_from_entries(F.collect_set(F.struct("to", "code"))).alias("row"))
    depth = tree.agg(F.max("depth")).first()[0] or 0
    start = hosts.vertices.select(F.col("graph_id").alias("query_id"), "vid", "label").join(hint(tree.where("depth = 1").select("node", "label", "ends")), "label")
    frontier = start.select("query_id", "node", F.array("vid").alias("m"), "ends")
    found = frontier.where(F.size("ends") > 0).select("query_id", F.explode("ends").alias("graph_id"))
    for d in range(2, depth + 1):
        kids = tree.where(F.col("depth") == d).select(F.col("parent").alias("node"), F.col("node").alias("kid"), F.col("label").alias("want"), "pos", F.col("code").alias("link"), "back", F.col("ends").alias("kid_ends"))
        step = frontier.join(hint(kids), "node").withColumn("v", F.col("m")[F.col("pos")])
        step = step.join(adj, ["query_id", "v"]).where((F.col("label") == F.col("want")) & (F.col("code") == F.col("link")) & ~F.array_contains("m", F.col("to")))
        step = step.withColumnRenamed("to", "u")
        if induced or d > 2:
            step = step.join(rows, ["query_id", "u"]).where(F.forall("back", lambda b: F.coalesce(F.try_element_at("row", F.col("m")[b.at]) == b.code, F.lit(False))))
            if induced:
                linked = F.array_append(F.transform("back", lambda b: b.at), F.col("pos"))
                free = F.forall(F.sequence(F.lit(0), F.size("m") - 1), lambda p: F.array_contains(linked, p) | ~F.map_contains_key("row", F.col("m")[p]))
                step = step.where(free)
        frontier = cut(step.select("query_id", F.col("kid").alias("node"), F.array_append("m", F.col("u")).alias("m"), F.col("kid_ends").alias("ends")))
        found = found.unionByName(frontier.where(F.size("ends") > 0).select("query_id", F.explode("ends").alias("graph_id")))
    if mode == "all":
        return found.groupBy("query_id", "graph_id").agg(F.count("*").alias("n_mappings"))
    return found.distinct()
