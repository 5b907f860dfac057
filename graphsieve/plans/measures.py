"""Measures of searches and indexes, as aggregations over the per-host rows of a run."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsieve.operators import cover as covers
from graphsieve.plans.lineage import cut


def buckets(run: DataFrame, width: int = 20, n: int = 5) -> DataFrame:
    """Adds ``answer_size`` and its half-open bucket; the last is open, hosts without answers are in the first."""
    size = F.size("answers")
    return run.withColumn("answer_size", size).withColumn("bucket", F.least(F.floor(size / width), F.lit(n - 1)).cast("int"))


def _hosts(run: DataFrame):
    """How many hosts a row counts for: a column ``n`` says it where hosts share a row."""
    return F.col("n") if "n" in run.columns else F.lit(1).cast("long")


def by_bucket(run: DataFrame, width: int = 20) -> DataFrame:
    """Response, pruning power and steps of each answer-size bucket; its position is the mean answer size.  Methods without
    candidates between two phases have null there."""
    n = _hosts(run)
    mean = lambda c: F.sum(F.col(c) * n) / F.sum(F.when(F.col(c).isNotNull(), n))
    return buckets(run, width).groupBy("bucket").agg(
        F.sum(n).alias("hosts"), mean("answer_size").alias("mean_answers"), mean("candidates").alias("mean_candidates"), mean("steps").alias("mean_steps"), (mean("ns") / 1e6).alias("mean_ms")
    )


def totals(run: DataFrame) -> DataFrame:
    n = _hosts(run)
    total = lambda c: F.sum(c * n)
    return run.agg(F.coalesce(F.sum(n), F.lit(0)).alias("hosts"), total(F.size("answers")).alias("answers"), total(F.col("candidates")).alias("candidates"), total(F.col("steps")).alias("steps"), total(F.col("retests")).alias("retests"), (total(F.col("ns")) / 1e6).alias("ms"))


def compare(runs: dict[str, DataFrame]) -> DataFrame:
    """``totals`` of each method, with its step ratio to the cheapest; every run is searched once, here."""
    out = None
    for name, run in runs.items():
        row = totals(run).withColumn("method", F.lit(name))
        out = row if out is None else out.unionByName(row)
    out = cut(out)
    least = out.agg(F.min("steps").alias("least"))
    return out.join(F.broadcast(least)).withColumn("step_ratio", F.col("steps") / F.col("least")).drop("least")


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Answers of one side only, counted: ``(only_a, only_b)``."""
    left, right = a.exceptAll(b).agg(F.count("*").alias("only_a")), b.exceptAll(a).agg(F.count("*").alias("only_b"))
    return left.join(right)


def ratio(greedy_gain: float, optimum: float) -> float:
    return 1.0 if not optimum else greedy_gain / optimum


def gain_total(cover: DataFrame, costs: DataFrame) -> float:
    return covers.gain(cover, costs).agg(F.coalesce(F.sum("gain"), F.lit(0.0))).first()[0]


def trie_stats(nodes: DataFrame) -> DataFrame:
    """Nodes and ended guests by depth."""
    return nodes.groupBy("depth").agg(F.count("*").alias("nodes"), F.sum("ends").alias("ends"))


def entries_saved(nodes: DataFrame, sequences: DataFrame) -> DataFrame:
    """Entries of all sequences, of the trie, and their difference."""
    return sequences.agg(F.sum(F.size("seq")).alias("entries")).join(nodes.agg(F.count("*").alias("nodes"))).withColumn("saved", F.col("entries") - F.col("nodes"))


class Stopwatch:
    """Wall time of build stages, each ended by an action."""

    def __init__(self):
        self.rows: list[tuple[str, float]] = []

    def time(self, stage: str, action):
        began = time.time()
        out = action()
        self.rows.append((stage, (time.time() - began) * 1000))
        return out

    def table(self, spark: SparkSession) -> DataFrame:
        total = sum(ms for _, ms in self.rows) or 1.0
        return spark.createDataFrame([(s, ms, ms / total) for s, ms in self.rows], "stage string, ms double, share double")
