"""Data model: vertex and edge tables, and one packed row per graph.

An undirected edge is kept once, with the smaller end first.  In packed form every vertex lists its neighbours
with a code: the edge label, and for directed graphs also the direction, so one equality test covers plain,
directed and edge-labelled graphs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

VERTEX = T.StructType([T.StructField("graph_id", T.LongType()), T.StructField("vid", T.IntegerType()), T.StructField("label", T.StringType())])
EDGE = T.StructType([T.StructField("graph_id", T.LongType()), T.StructField("src", T.IntegerType()), T.StructField("dst", T.IntegerType()), T.StructField("elabel", T.IntegerType())])
NEIGHBOUR = T.StructType([T.StructField("to", T.IntegerType()), T.StructField("code", T.IntegerType())])
PACKED = T.StructType([T.StructField("graph_id", T.LongType()), T.StructField("labels", T.ArrayType(T.StringType())), T.StructField("nbrs", T.ArrayType(T.ArrayType(NEIGHBOUR)))])


@dataclass(frozen=True)
class GraphSpec:
    directed: bool = False
    edge_labelled: bool = False


@dataclass
class Graphs:
    """A collection of graphs; ``vertices(graph_id, vid, label)`` and ``edges(graph_id, src, dst, elabel)``."""

    vertices: DataFrame
    edges: DataFrame
    spec: GraphSpec = GraphSpec()

    def packed(self) -> DataFrame:
        """``(graph_id, labels, nbrs)``; one row per graph.  Rows are dealt by graph once; vertices and then graphs are gathered
        where they are."""
        code = F.col("elabel") if self.spec.edge_labelled else F.lit(0)
        e = self.edges.where("src <> dst")
        if self.spec.directed:
            out, back = (code * 2).cast("int"), (code * 2 + 1).cast("int")
        else:
            out = back = code.cast("int")
        both = e.select("graph_id", F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("to"), out.alias("code")), F.struct(F.col("dst").alias("v"), F.col("src").alias("to"), back.alias("code")))).alias("x"))
        rows = self.vertices.select("graph_id", F.col("vid").alias("v"), "label", F.lit(None).cast(NEIGHBOUR).alias("x")).unionByName(both.select("graph_id", "x.v", F.lit(None).cast("string").alias("label"), F.struct("x.to", "x.code").alias("x")))
        each = rows.repartition("graph_id").groupBy("graph_id", "v").agg(F.max("label").alias("label"), F.array_sort(F.collect_set("x")).alias("row")).where("label is not null")
        got = each.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("v", "label", "row"))).alias("vs"))
        return got.select("graph_id", F.transform("vs", lambda s: s.label).alias("labels"), F.transform("vs", lambda s: s.row).alias("nbrs"))

    def keep(self, ids: DataFrame) -> "Graphs":
        """The graphs whose ``graph_id`` is in ``ids``."""
        return Graphs(self.vertices.join(ids, "graph_id", "left_semi"), self.edges.join(ids, "graph_id", "left_semi"), self.spec)

    def profile(self) -> DataFrame:
        """``(graph_id, n, m)``; graphs without edges have ``m = 0``."""
        n = self.vertices.groupBy("graph_id").agg(F.count("*").alias("n"))
        m = self.edges.groupBy("graph_id").agg(F.count("*").alias("m"))
        return n.join(m, "graph_id", "left").select("graph_id", "n", F.coalesce("m", F.lit(0)).cast("long").alias("m"))

    def totals(self) -> DataFrame:
        """``(graphs, n, m)`` of the whole collection in one row; nothing is joined by graph."""
        n = self.vertices.agg(F.count_distinct("graph_id").alias("graphs"), F.count("*").alias("n"))
        return n.join(self.edges.agg(F.count("*").alias("m")), how="cross")  # one row each


def unpacked(packed: DataFrame, spec: GraphSpec = GraphSpec()) -> Graphs:
    """Vertices and edges of packed undirected graphs without edge labels, each read from its own row."""
    v = packed.select("graph_id", F.posexplode("labels").alias("vid", "label"))
    e = packed.select("graph_id", F.posexplode("nbrs").alias("src", "row")).select("graph_id", "src", F.explode("row").alias("x"))
    return Graphs(v, e.where("src < x.to").select("graph_id", "src", F.col("x.to").alias("dst"), F.col("x.code").alias("elabel")), spec)


def validate(graphs: Graphs) -> DataFrame:
    """Rows that break the model: ``(graph_id, problem)``."""
    v, e = graphs.vertices, graphs.edges
    loops = e.where("src = dst").select("graph_id", F.lit("loop").alias("problem"))
    order = e.where("src > dst").select("graph_id", F.lit("order").alias("problem")) if not graphs.spec.directed else loops.limit(0)
    twice = e.groupBy("graph_id", "src", "dst", *(["elabel"] if graphs.spec.edge_labelled else [])).count().where("count > 1").select("graph_id", F.lit("repeated edge").alias("problem"))
    ends = e.select("graph_id", F.explode(F.array("src", "dst")).alias("vid"))
    loose = ends.join(v, ["graph_id", "vid"], "left_anti").select("graph_id", F.lit("missing vertex").alias("problem"))
    return loops.unionByName(order).unionByName(twice).unionByName(loose).distinct()
