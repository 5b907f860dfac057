"""Connected components of a link table, by alternating hooking and pointer jumping.

Links come as ``(child, parent)`` with ``parent < child``.  Each round keeps for every child its smallest
parent, turns its other links into links between those parents, and then jumps every pointer to its
grandparent.  Rows per round never exceed the links at the start; a hub is only ever on the parent side, so
grouping by child is even, and the jump joins a hot parent against one unique row.  Rounds are cut by a
reliable checkpoint in the shared folder; only two counts come back to the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.llm.util import checkpoint


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``(id, component)`` of every id in ``links(a, b)``, ``component`` the smallest id reachable.  Null
    ends, loops and repeated links are ignored."""
    edges = links.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("p")).distinct()
    edges = checkpoint(edges)
    for _ in range(max_rounds):
        least = edges.groupBy("v").agg(F.min("p").alias("m"))
        hooked = edges.join(least, "v").select(
            F.explode(
                F.array(
                    F.struct(F.col("v").alias("v"), F.col("m").alias("p"), F.lit(False).alias("new")),
                    F.struct(F.greatest("p", "m").alias("v"), F.least("p", "m").alias("p"), (F.col("p") != F.col("m")).alias("new")),
                )
            ).alias("e")
        ).select("e.*").where("v <> p").groupBy("v", "p").agg(F.max("new").alias("new"))
        up = hooked.groupBy("v").agg(F.min("p").alias("g")).withColumnRenamed("v", "w")
        jumped = hooked.join(up, hooked.p == up.w, "left").select("v", F.coalesce("g", "p").alias("p"), (F.col("new") | F.col("g").isNotNull()).alias("moved"))
        fresh = checkpoint(jumped.groupBy("v", "p").agg(F.max("moved").alias("moved")))
        left = fresh.where("moved").limit(1).count()
        edges = fresh.select("v", "p")
        if not left:
            break
    else:
        raise RuntimeError("components did not settle")
    # a settled table has one parent for each child and no child among the parents
    roots = edges.select(F.col("p").alias("id"), F.col("p").alias("component")).distinct()
    return edges.select(F.col("v").alias("id"), F.col("p").alias("component")).unionByName(roots)
