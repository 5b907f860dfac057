"""Relational operators around the searches: range, interval and as-of joins, division, triangles, ranks, sessions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def theta_size_pairs(guests: DataFrame, hosts: DataFrame, band: int = 4) -> DataFrame:
    """Counts, for each guest size ``(n, m)``, of hosts with at least as many vertices and edges.  Sizes are few, so both
    sides shrink to one row per size before they meet; ``band`` turns the rest of the theta join into equi-joins."""
    g = guests.groupBy("n", "m").agg(F.count("*").alias("guests"))
    h = hosts.groupBy(F.col("n").alias("hn"), F.col("m").alias("hm")).agg(F.count("*").alias("hosts"))
    top = F.floor(F.col("hn") / band)
    h = h.withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), top)))
    pairs = g.withColumn("b", F.floor(F.col("n") / band)).join(h, "b").where("n <= hn and m <= hm")
    return pairs.groupBy("n", "m").agg(F.max("guests").alias("guests"), F.sum("hosts").alias("hosts"))


def range_join(left: DataFrame, right: DataFrame, value: str, lo: str, hi: str, width: int) -> DataFrame:
    """Rows of ``left`` with the intervals ``[lo, hi]`` of ``right`` that hold their value: equal bands, then the exact test."""
    bands = right.withColumn("_band", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return left.withColumn("_band", F.floor(F.col(value) / width)).join(bands, "_band").where(F.col(value).between(F.col(lo), F.col(hi))).drop("_band")


def asof_previous(events: DataFrame, by: str, ts: str, value: str, tie: str) -> DataFrame:
    """Adds the previous value of the same key."""
    return events.withColumn("previous", F.lag(value).over(W.partitionBy(by).orderBy(ts, tie)))


def interval_join(a: DataFrame, b: DataFrame, by: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of the same key whose times differ by at most ``seconds``, later row on the right; banded by time."""
    x = a.select(F.col(by), F.col(ts).alias("ts_a"), F.col("event_id").alias("a")).withColumn("s", F.unix_micros(F.col("ts_a").cast("timestamp")))
    y = b.select(F.col(by), F.col(ts).alias("ts_b"), F.col("event_id").alias("b")).withColumn("t", F.unix_micros(F.col("ts_b").cast("timestamp")))
    width = seconds * 1_000_000
    x = x.withColumn("band", F.explode(F.array(F.floor(F.col("s") / width), F.floor(F.col("s") / width) + 1)))
    y = y.withColumn("band", F.floor(F.col("t") / width))
    return x.join(y, [by, "band"]).where((F.col("t") > F.col("s")) & (F.col("t") - F.col("s") <= width)).select(by, "a", "b")


def division(pairs: DataFrame, need: DataFrame, key: str, item: str) -> DataFrame:
    """Keys of ``pairs`` that have every item of ``need``."""
    wanted = need.select(item).distinct()
    n = wanted.agg(F.count("*").alias("need"))
    got = pairs.select(key, item).distinct().join(wanted, item, "left_semi").groupBy(key).agg(F.count("*").alias("got"))
    return got.join(F.broadcast(n)).where("got = need").select(key)


def triangles(edges: DataFrame) -> DataFrame:
    """``(graph_id, triangles)``: two joins of edges ordered by vertex, and the closing edge."""
    e = edges.select("graph_id", "src", "dst").distinct()
    x, y, z = e.toDF("graph_id", "a", "b"), e.toDF("graph_id", "b", "c"), e.toDF("graph_id", "a", "c")
    return x.join(y, ["graph_id", "b"]).join(z, ["graph_id", "a", "c"]).groupBy("graph_id").agg(F.count("*").alias("triangles"))


def label_histogram(vertices: DataFrame) -> DataFrame:
    """``(graph_id, histogram)``: a map from label to the number of vertices."""
    each = vertices.groupBy("graph_id", "label").agg(F.count("*").alias("n"))
    return each.groupBy("graph_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("label", "n")))).alias("histogram"))


def semi_by_label(vertices: DataFrame, label: str) -> DataFrame:
    """Graphs that hold a label."""
    return vertices.select("graph_id").distinct().join(vertices.where(F.col("label") == label).select("graph_id").distinct(), "graph_id", "left_semi")


def anti_by_label(vertices: DataFrame, label: str) -> DataFrame:
    """Graphs that do not."""
    return vertices.select("graph_id").distinct().join(vertices.where(F.col("label") == label).select("graph_id"), "graph_id", "left_anti")


def top_k(df: DataFrame, k: int, *order, per: str | None = None) -> DataFrame:
    if per is None:
        return df.orderBy(*order).limit(k)
    return df.withColumn("_n", F.row_number().over(W.partitionBy(per).orderBy(*order))).where(F.col("_n") <= k).drop("_n")


def rank_features(features: DataFrame) -> DataFrame:
    """Ranks of features by support; a table of patterns, few by their minimum support."""
    w = W.orderBy(F.desc("support"), "code")
    return features.select("code", "support", F.row_number().over(w).alias("row_no"), F.dense_rank().over(W.orderBy(F.desc("support"))).alias("dense"), F.ntile(4).over(w).alias("quartile"))


def running_gain(gains: DataFrame) -> DataFrame:
    """Running sum of gain over groups in order of their ids."""
    return gains.withColumn("running", F.sum("gain").over(W.orderBy("feature_id").rowsBetween(W.unboundedPreceding, W.currentRow)))


def gap_sessions(events: DataFrame, gap_seconds: int) -> DataFrame:
    """``(user_id, session, events)``: a session ends when the next event is more than the gap away."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    e = events.withColumn("new", F.when(t - F.lag(t).over(w) <= gap_seconds * 1_000_000, 0).otherwise(1)).withColumn("session", F.sum("new").over(w.rowsBetween(W.unboundedPreceding, W.currentRow)))
    return e.groupBy("user_id", "session").agg(F.count("*").alias("events"))
