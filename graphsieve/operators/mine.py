"""Mining of frequent connected patterns: induced (vertex growth) and general (edge growth).

Each graph is packed in its row, so growth needs no shuffle; one aggregation per level counts supports.  Only the
codes that survive a level are sent to the next one (their number is checked against ``max_codes``).
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.functions.canon import canonical, connected_subsets, induced_code, sub_codes
from graphsieve.functions.kernel import Host
from graphsieve.plans.lineage import cut

CODES = T.StructType([T.StructField("code", T.StringType()), T.StructField("graph_id", T.LongType())])


def graph_codes(packed: DataFrame, codes_of, directed: bool = False) -> DataFrame:
    """``(code, graph_id)``: the distinct codes that ``codes_of(host)`` finds in each graph."""

    def run(batches):
        for batch in batches:
            code, graph = [], []
            for g, labels, nbrs in zip(*(batch.column(i).to_pylist() for i in range(3))):
                found = codes_of(Host(labels, nbrs, directed))
                code += found
                graph += [g] * len(found)
            yield pa.RecordBatch.from_arrays([pa.array(code, pa.string()), pa.array(graph, pa.int64())], names=["code", "graph_id"])

    return packed.select("graph_id", "labels", "nbrs").mapInArrow(run, CODES)


def support(occurrences: DataFrame) -> DataFrame:
    """``(code, support)``; occurrences are distinct, so a count is exact."""
    return occurrences.groupBy("code").agg(F.count("*").alias("support"))


def induced(packed: DataFrame, n_graphs: int, min_support: float = 0.01, max_vertices: int = 3, min_owners: int = 1, gamma: float = 1.0, max_codes: int = 100_000, directed: bool = False) -> tuple[DataFrame, DataFrame]:
    """``feature(code, size, edges, support)`` and ``occurrence(code, graph_id)`` of frequent connected induced parts
    of at least two vertices.  ``gamma`` above 1 keeps a part only if the parts inside it leave that many times its
    own graphs."""
    least = max(min_owners, min_support * n_graphs)
    frequent: set | None = None
    occurrences = None
    for size in range(1, max_vertices + 1):
        below = frequent

        def codes_of(host, size=size, below=below):
            return sorted({induced_code(host, s) for s in connected_subsets(host, size, below)})

        found = graph_codes(packed, codes_of, directed)
        kept = support(found).where(F.col("support") >= least).select("code")
        survivors = [r["code"] for r in kept.limit(max_codes + 1).collect()]
        if len(survivors) > max_codes:
            raise ValueError("more frequent patterns than max_codes; raise min_support")
        frequent = set(survivors) | (frequent or set())
        if size >= 2:
            own = set(survivors)
            level = graph_codes(packed, lambda host, codes_of=codes_of, own=own: [c for c in codes_of(host) if c in own], directed).withColumn("size", F.lit(size))
            occurrences = level if occurrences is None else occurrences.unionByName(level)
        if not survivors:
            break
    if occurrences is None:
        occurrences = graph_codes(packed.limit(0), lambda host: []).withColumn("size", F.lit(2))
    occurrences = cut(occurrences)
    features = occurrences.groupBy("code", "size").agg(F.count("*").alias("support")).withColumn("edges", F.when(F.col("code").endswith("|"), 0).otherwise(F.size(F.split(F.split("code", r"\|")[1], ","))))
    if gamma > 1:
        features = discriminative(features, occurrences, gamma)
        occurrences = occurrences.join(features.select("code"), "code", "left_semi")
    return features.select("code", "size", "edges", "support"), occurrences.select("code", "graph_id")


def holders(packed: DataFrame, codes: set, directed: bool = False) -> DataFrame:
    """``(code, graph_id)`` of the graphs that hold one of ``codes``, looked for in every graph."""
    sizes = sorted({c.partition("|")[0].count(",") + 1 for c in codes})
    return graph_codes(packed, lambda host: sorted(codes.intersection(induced_code(host, s) for n in sizes for s in connected_subsets(host, n))), directed)


def lineage(features: DataFrame) -> DataFrame:
    """``(code, sub)``: each pattern with its connected induced parts of one vertex less."""
    schema = T.StructType([T.StructField("code", T.StringType()), T.StructField("sub", T.StringType())])

    def run(batches):
        for batch in batches:
            pairs = [(c, s) for c in batch.column(0).to_pylist() for s in sorted(sub_codes(c))]
            yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in pairs], pa.string()), pa.array([p[1] for p in pairs], pa.string())], names=["code", "sub"])

    return features.select("code").mapInArrow(run, schema)


def discriminative(features: DataFrame, occurrences: DataFrame, gamma: float) -> DataFrame:
    """Features whose mined parts of one vertex less are held together by at least ``gamma`` times as many graphs;
    patterns without mined parts always stay."""
    subs = lineage(features).join(features.select(F.col("code").alias("sub")), "sub", "left_semi")
    need = subs.groupBy("code").agg(F.count("*").alias("need"))
    together = subs.join(occurrences.select(F.col("code").alias("sub"), "graph_id"), "sub").groupBy("code", "graph_id").agg(F.count("*").alias("got"))
    wide = together.join(need, "code").where("got = need").groupBy("code").agg(F.count("*").alias("wide"))
    return features.join(wide, "code", "left").where(F.col("wide").isNull() | (F.col("wide") >= gamma * F.col("support"))).drop("wide")


def edge_subsets(host: Host, n_edges: int, below: set | None = None) -> set[tuple]:
    """Connected edge sets of ``n_edges`` edges; ``below``: only through sets whose codes are in it."""
    edges = sorted({(min(u, v), max(u, v)) for u in range(len(host.labels)) for v in host.adjacent[u]})
    touch: dict = {}
    for e in edges:
        for v in e:
            touch.setdefault(v, []).append(e)
    level = {(e,) for e in edges}
    for _ in range(n_edges - 1):
        if below is not None:
            level = {s for s in level if edge_code(host, s) in below}
        level = {tuple(sorted((*s, e))) for s in level for f in s for v in f for e in touch[v] if e not in s}
    return level


def edge_code(host: Host, subset: tuple) -> str:
    ids = sorted({v for e in subset for v in e})
    at = {v: i for i, v in enumerate(ids)}
    return canonical(tuple(host.labels[v] for v in ids), tuple((at[u], at[v], host.adjacent[u][v]) for u, v in subset), host.directed)


def edge_growth(packed: DataFrame, n_graphs: int, lo: float = 0.005, hi: float = 0.10, max_edges: int | None = 2, max_codes: int = 100_000, directed: bool = False) -> DataFrame:
    """``(code, edges, support)`` of connected patterns, not induced, whose share of graphs lies in ``[lo, hi]``, level by
    level: a pattern grows only from frequent ones, until no pattern is frequent or ``max_edges`` is reached (``None``: no
    limit).  A column ``n`` of ``packed`` says how many graphs a row stands for."""

    def supports(found: DataFrame) -> DataFrame:
        if "n" not in packed.columns:
            return support(found)
        return found.join(packed.select("graph_id", "n"), "graph_id").groupBy("code").agg(F.sum("n").alias("support"))

    out, frequent, n_edges = None, None, 0
    while max_edges is None or n_edges < max_edges:
        n_edges += 1

        def codes_of(host, n_edges=n_edges, below=frequent):
            return sorted({edge_code(host, s) for s in edge_subsets(host, n_edges, below)})

        level = cut(supports(graph_codes(packed, codes_of, directed)).where(F.col("support") >= lo * n_graphs).withColumn("edges", F.lit(n_edges)))
        out = level if out is None else out.unionByName(level)
        survivors = [r["code"] for r in level.select("code").limit(max_codes + 1).collect()]
        if len(survivors) > max_codes:
            raise ValueError("more frequent patterns than max_codes; raise lo")
        frequent = set(survivors) | (frequent or set())
        if not survivors:
            break
    return out.where(F.col("support") <= hi * n_graphs).select("code", "edges", "support")


def closed(features: DataFrame, max_size: int) -> DataFrame:
    """``(code, closed)``: no mined pattern of one vertex more has the same support; null at the size cap."""
    same = lineage(features).join(features.select("code", F.col("support").alias("own")), "code").join(features.select(F.col("code").alias("sub"), F.col("support").alias("below")), "sub").where("own = below").select(F.col("sub").alias("code")).distinct().withColumn("open", F.lit(True))
    return features.join(same, "code", "left").select("code", F.when(F.col("size") >= max_size, F.lit(None).cast("boolean")).otherwise(F.col("open").isNull()).alias("closed"))
