"""Experiment workloads on the given tables.  Indexes are built once per session and data set and kept by name."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsieve.functions.canon import from_code
from graphsieve.model import Graphs, GraphSpec, unpacked
from graphsieve.operators import mine
from graphsieve.plans import index as ix
from graphsieve.plans.lineage import cut, stored
from graphsieve.plans.search import counted, one_each, share_forms
from graphsieve.sources import builders, synth

_KEPT: dict[tuple, object] = {}


def kept(spark: SparkSession, sf_dir: str, name: str, make):
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def fixed(graphs: Graphs) -> Graphs:
    return Graphs(cut(graphs.vertices), cut(graphs.edges), graphs.spec)


def hosts(spark: SparkSession, sf_dir: str) -> Graphs:
    return kept(spark, sf_dir, "hosts", lambda: unpacked(packed_hosts(spark, sf_dir)))


def packed_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kept(spark, sf_dir, "packed", lambda: stored(builders.packed_stars(spark, sf_dir)))


def directed_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The order graphs with directions, from the packed ones: every edge leaves the vertex of the smaller number, for hubs come
    before parts and parts before suppliers.  Equal plain graphs are equal with directions."""
    codes = "transform(nbrs, (row, v) -> transform(row, x -> named_struct('to', x.to, 'code', if(x.to < v, 1, 0))))"
    return kept(spark, sf_dir, "packed-directed", lambda: share_forms(packed_hosts(spark, sf_dir), lambda hosts: hosts.withColumn("nbrs", F.expr(codes))))


def shapes(spark: SparkSession, sf_dir: str, lines: int = 2) -> Graphs:
    return kept(spark, sf_dir, f"shapes{lines}", lambda: fixed(builders.order_shapes(spark, sf_dir, lines, packed=one_each(packed_hosts(spark, sf_dir)))))


def features_of(guests: Graphs, min_support: float = 0.01, max_vertices: int = 3, gamma: float = 1.0):
    packed = cut(guests.packed())
    return ix.number_features(*mine.induced(packed, packed.count(), min_support, max_vertices, gamma=gamma, directed=guests.spec.directed))


def shape_index(spark: SparkSession, sf_dir: str, lines: int = 2, rule: str = "average", how: str = "rare") -> ix.Index:
    """The default database: order shapes of up to ``lines`` lines, features of at least 1 %."""

    def make():
        guests = shapes(spark, sf_dir, lines)
        f, o = kept(spark, sf_dir, f"features{lines}", lambda: features_of(guests))
        return ix.build(guests, f, o, rule=rule, how=how)

    return kept(spark, sf_dir, f"index{lines}{rule}{how}", make)


def pattern_guests(spark: SparkSession, codes: DataFrame, spec: GraphSpec = GraphSpec()) -> Graphs:
    """Mined patterns as guests; ``codes(code)``, ids by hash of the code.  Edge labels are not carried over."""
    schema = "graph_id long, vid int, label string, dst int"

    def run(batches):
        import pandas as pd

        for batch in batches:
            rows = []
            for i, code in zip(batch["graph_id"], batch["code"]):
                g = from_code(code)
                for v, lab in enumerate(g.labels):
                    rows.append((i, v, lab, -1))
                    rows += [(i, v, None, u) for u, c in g.adjacent[v].items() if (c % 2 == 0 if g.directed else v < u)]
            yield pd.DataFrame(rows, columns=["graph_id", "vid", "label", "dst"])

    rows = cut(codes.select(F.abs(F.xxhash64("code")).alias("graph_id"), "code").mapInPandas(run, schema))
    return Graphs(rows.where("label is not null").select("graph_id", "vid", "label"), rows.where("label is null").select("graph_id", F.col("vid").alias("src"), "dst", F.lit(0).alias("elabel")), spec)


def pattern_vertices(index: ix.Index) -> DataFrame:
    """``(graph_id, source, target)`` of the directed guests with one edge."""
    two = index.sequences.where(F.size("seq") == 2)
    first, second = F.expr("seq[0].label"), F.expr("seq[1].label")
    inward = F.expr("seq[1].code % 2 = 1")  # the second vertex has the edge coming in
    return two.select("graph_id", F.when(inward, first).otherwise(second).alias("source"), F.when(inward, second).otherwise(first).alias("target"))


def family_index(spark: SparkSession, sf_dir: str, name: str, family: Graphs | DataFrame, lo: float = 0.005, hi: float = 0.9, max_edges: int = 3, min_support: float = 0.01) -> tuple[ix.Index, DataFrame]:
    """Guests mined from a family's own graphs, those of a share in ``[lo, hi]``, and the family packed as hosts.
    ``family`` may be packed rows of plain graphs with their ``form``; equal ones are mined once, and count all."""

    def make():
        plain = isinstance(family, DataFrame)
        packed, spec = (family, GraphSpec()) if plain else (cut(family.packed()), family.spec)
        pool = mine.edge_growth(cut(counted(packed)) if plain else packed, packed.count(), lo, hi, max_edges, directed=spec.directed)
        guests = pattern_guests(spark, pool, spec)
        f, o = features_of(guests, min_support)
        return ix.build(guests, f, o), packed

    return kept(spark, sf_dir, f"family-{name}", make)


def synthetic(spark: SparkSession, sf_dir: str, n: int = 30, density: float = 1.3, labels: int = 10) -> Graphs:
    ids = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("graph_id"))
    return synth.generate(ids, n, density, labels)


def components(spark: SparkSession, edges: DataFrame, max_rounds: int = 200) -> DataFrame:
    """``(id, component)`` of an undirected link table ``(a, b)``, by least-label propagation with pointer jumps."""
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    lab = cut(both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("component")))
    for _ in range(max_rounds):
        near = both.join(lab, both.b == lab.id).groupBy(F.col("a").alias("id")).agg(F.min("component").alias("c"))
        jump = lab.select(F.col("id").alias("c0"), F.col("component").alias("up"))
        fresh = lab.join(near, "id").select("id", F.col("component").alias("old"), F.least("component", "c").alias("c1")).join(jump, F.col("c1") == F.col("c0"), "left").select("id", "old", F.least("c1", F.coalesce("up", "c1")).alias("component"))
        fresh = cut(fresh)
        done = fresh.where("old <> component").isEmpty()
        lab = fresh.select("id", "component")
        if done:
            return lab
    raise RuntimeError("components did not settle")


def similarity_graph(spark: SparkSession, sf_dir: str, threshold: float = 0.377) -> Graphs:
    """Vectors as vertices labelled by their class, linked at the threshold; one graph per component."""
    e = cut(builders.similarity_edges(spark, sf_dir, threshold))
    comp = components(spark, e)
    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").alias("id"), F.concat(F.lit("C:"), F.coalesce(F.col("label").cast("string"), F.lit("none"))).alias("label"))
    vertices = v.join(comp, "id").select(F.col("component").alias("graph_id"), F.lpad(F.col("id").cast("string"), 12, "0").alias("vkey"), "label")
    edges = e.join(comp, e.a == comp.id).select(F.col("component").alias("graph_id"), F.lpad(F.col("a").cast("string"), 12, "0").alias("a"), F.lpad(F.col("b").cast("string"), 12, "0").alias("b"))
    return builders.from_keys(vertices, edges)
