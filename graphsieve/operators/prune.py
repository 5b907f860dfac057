"""Member and witness lists, and what they exclude."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def lists(occurrences: DataFrame, cover: DataFrame) -> DataFrame:
    """``(feature_id, graph_id, is_member)``: rows, not arrays, so that a common feature is no single cell."""
    own = cover.select("feature_id", "graph_id", F.lit(True).alias("m"))
    used = cover.select("feature_id").distinct()
    return occurrences.join(used, "feature_id", "left_semi").join(own, ["feature_id", "graph_id"], "left").select("feature_id", "graph_id", F.coalesce("m", F.lit(False)).alias("is_member"))


def excluded(failures: DataFrame, lists_: DataFrame) -> DataFrame:
    """``(query_id, graph_id)`` that a failed feature rules out by its witness list."""
    return failures.join(lists_.where(~F.col("is_member")), "feature_id").select("query_id", "graph_id").distinct()


def necessary(guest_edges: DataFrame, host_edges: DataFrame) -> DataFrame:
    """``(query_id, graph_id)`` of guests all of whose label pairs occur in the host: relational division.  Inputs hold
    distinct ``(graph_id|query_id, pair)`` rows."""
    need = guest_edges.groupBy("graph_id").agg(F.count("*").alias("need"))
    got = host_edges.join(guest_edges, "pair").groupBy("query_id", "graph_id").agg(F.count("*").alias("got"))
    return got.join(need, "graph_id").where("got = need").select("query_id", "graph_id")
