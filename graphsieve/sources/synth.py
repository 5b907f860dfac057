"""Synthetic graphs by integer arithmetic alone, so that any SQL engine can make the same ones."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.model import Graphs


def _lcg(seed, k: int):
    return F.pmod(seed * F.lit(1103515245) + F.lit(12345 + 7919 * k), F.lit(2147483648))


def generate(ids: DataFrame, n: int = 30, density: float = 1.3, labels: int = 10) -> Graphs:
    """One graph for each ``graph_id``: ``n`` vertices with uniform labels, a random spanning tree, and extra edges up to
    exactly ``density * n``.  All pairs of vertices are walked in an order that repeats none; the first that are no tree
    edges become the extra ones."""
    step = F.sequence(F.lit(0), F.lit(n - 1))
    base = ids.select("graph_id", F.explode(step).alias("vid")).withColumn("r", _lcg(F.col("graph_id") * 64 + F.col("vid"), 1)).withColumn("q", _lcg(F.col("r"), 2))
    vertices = base.select("graph_id", F.col("vid").cast("int").alias("vid"), F.concat(F.lit("L"), F.floor(F.col("r") / 65536) % labels).alias("label"))
    tree = base.where("vid > 0").select("graph_id", (F.floor(F.col("q") / 65536) % F.col("vid")).cast("int").alias("src"), F.col("vid").cast("int").alias("dst"))
    pairs = n * (n - 1) // 2
    extra = min(max(0, round(n * density) - (n - 1)), pairs - (n - 1))
    step = next(k for k in range(pairs // 2 + 1, 2 * pairs) if math.gcd(k, pairs) == 1)
    code = lambda src, dst: F.floor(dst * (dst - 1) / 2) + src  # noqa: E731  pairs by their larger vertex
    if extra:
        # a graph's tree and walk lie in its own row; the walk repeats no pair, so what is left of it keeps its order
        src = lambda vid: F.floor(_lcg(_lcg(F.col("graph_id") * 64 + vid, 1), 2) / 65536) % vid
        taken = F.transform(F.sequence(F.lit(1), F.lit(n - 1)), lambda vid: code(src(vid), vid).cast("long")) if n > 1 else F.array().cast("array<bigint>")
        walk = F.transform(F.sequence(F.lit(0), F.lit(min(pairs, extra + n - 1) - 1)), lambda k: F.pmod(F.floor(_lcg(F.col("graph_id") * 64, 3) / 65536) + k * step, F.lit(pairs)).cast("long"))
        chosen = ids.select("graph_id", F.explode(F.slice(F.array_except(walk, taken), 1, extra)).alias("p"))
    else:
        chosen = ids.select("graph_id", F.lit(0).cast("long").alias("p")).limit(0)
    dst = F.floor((F.lit(1) + F.sqrt(F.lit(1) + 8 * F.col("p"))) / 2)
    more = chosen.select("graph_id", (F.col("p") - F.floor(dst * (dst - 1) / 2)).cast("int").alias("src"), dst.cast("int").alias("dst"))
    edges = tree.unionByName(more).withColumn("elabel", F.lit(0))
    return Graphs(vertices, edges)
