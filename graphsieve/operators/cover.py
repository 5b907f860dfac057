"""Disjoint covers: one feature for each guest, so that a feature is searched once for its whole group.

The greedy rule picks the feature of highest average gain ``cost * (r - 1) / r`` over its ``r`` uncovered guests, ties to
the smaller id.  A pick only lowers the gains of features that share guests with it.  ``rounds`` therefore picks in one
round every feature that is best for all its uncovered guests; groups equal those of the sequential rule, in a few
aggregations instead of one driver round trip per pick.
"""

from __future__ import annotations

import heapq
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.plans.lineage import cut


def cost(features: DataFrame, model: str = "vertices") -> DataFrame:
    """``(feature_id, cost)``; ``vertices``, ``edges``, or ``measured`` from a column ``mean_steps``."""
    column = {"vertices": "size", "edges": "edges", "measured": "mean_steps"}[model]
    return features.select("feature_id", F.col(column).cast("double").alias("cost"))


def _score(rule: str):
    r, c = F.col("r"), F.col("cost")
    # one division after the product, so that equal averages are equal numbers
    return F.struct((c * (r - 1) / r).alias("s"), (-F.col("feature_id")).alias("o")) if rule == "average" else F.struct(c.alias("s"), r.cast("double").alias("t"), (-F.col("feature_id")).alias("o"))


def greedy(occurrences: DataFrame, costs: DataFrame, mode: str = "rounds", rule: str = "average") -> DataFrame:
    """``(feature_id, graph_id, round)`` from ``occurrences(feature_id, graph_id)`` and ``costs(feature_id, cost)``."""
    if mode == "rounds":
        return _rounds(occurrences, costs, rule)
    if mode == "lazy":
        return _lazy(occurrences, costs)
    return _sequential(occurrences, costs, rule)


def largest_first(occurrences: DataFrame, costs: DataFrame, mode: str = "rounds") -> DataFrame:
    """The other rule: largest cost first, then most uncovered guests."""
    return greedy(occurrences, costs, mode, "cost")


def _rounds(occurrences: DataFrame, costs: DataFrame, rule: str) -> DataFrame:
    left = cut(occurrences.select("feature_id", "graph_id").distinct().join(costs, "feature_id"))
    if left.count() <= MAX_IN_TASK:
        return cut(_in_task(left, rule))
    done, number = None, 0
    while True:
        number += 1
        scored = left.groupBy("feature_id", "cost").agg(F.count("*").alias("r")).withColumn("score", _score(rule))
        ranked = left.join(scored.select("feature_id", "r", "score"), "feature_id")
        best = ranked.groupBy("graph_id").agg(F.max_by("feature_id", "score").alias("feature_id"))
        wins = best.groupBy("feature_id").agg(F.count("*").alias("w")).join(scored, "feature_id").where("w = r").select("feature_id")
        picked = cut(left.join(wins, "feature_id", "left_semi").select("feature_id", "graph_id", F.lit(number).alias("round")))
        done = picked if done is None else done.unionByName(picked)
        left = cut(left.join(picked.select("graph_id"), "graph_id", "left_anti").select("feature_id", "graph_id", "cost"))
        if left.isEmpty():
            return done


#: Occurrences up to which a cover is picked in one task, in arrays of a few dozen bytes each; more are covered in rounds.
MAX_IN_TASK = 4_000_000


def _in_task(left: DataFrame, rule: str) -> DataFrame:
    """The sequential rule in one task.  Scores only fall, so a score that still holds when it comes up is the best."""

    def run(batches):
        held = list(batches)
        if not sum(map(len, held)):
            return
        rows = pa.Table.from_batches(held)
        f, g = (rows[c].to_numpy() for c in ("feature_id", "graph_id"))
        names, first, f = np.unique(f, return_index=True, return_inverse=True)
        graphs, g = np.unique(g, return_inverse=True)
        costs = rows["cost"].to_numpy()[first]
        by_f, by_g = np.argsort(f, kind="stable"), np.argsort(g, kind="stable")
        f_at, g_at = np.searchsorted(f[by_f], np.arange(len(names) + 1)), np.searchsorted(g[by_g], np.arange(len(graphs) + 1))
        holds, held = g[by_f], f[by_g]
        r, open_ = np.diff(f_at), np.ones(len(graphs), bool)

        def entry(i):
            c, n = float(costs[i]), int(r[i])
            return (-(c * (n - 1) / n), i) if rule == "average" else (-c, -n, i)  # names are in order, so ties go to the smaller id

        heap, number = [entry(i) for i in range(len(names))], 0
        heapq.heapify(heap)
        while heap:
            top = heapq.heappop(heap)
            i = top[-1]
            if not r[i]:
                continue
            if (now := entry(i)) != top:
                heapq.heappush(heap, now)
                continue
            number += 1
            own = holds[f_at[i] : f_at[i + 1]]
            own = own[open_[own]]
            open_[own] = False
            for x in own:
                r[held[g_at[x] : g_at[x + 1]]] -= 1  # a guest's features are distinct
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), names[i])), pa.array(graphs[own]), pa.array(np.full(len(own), number, np.int32))], names=["feature_id", "graph_id", "round"])

    return left.select("feature_id", "graph_id", "cost").coalesce(1).mapInArrow(run, "feature_id long, graph_id long, round int")


def _sequential(occurrences: DataFrame, costs: DataFrame, rule: str) -> DataFrame:
    left = cut(occurrences.select("feature_id", "graph_id").distinct().join(costs, "feature_id"))
    done, number = None, 0
    while not left.isEmpty():
        number += 1
        top = left.groupBy("feature_id", "cost").agg(F.count("*").alias("r")).orderBy(_score(rule).desc()).first()
        picked = cut(left.where(F.col("feature_id") == top["feature_id"]).select("feature_id", "graph_id", F.lit(number).alias("round")))
        done = picked if done is None else done.unionByName(picked)
        left = cut(left.join(picked.select("graph_id"), "graph_id", "left_anti").select("feature_id", "graph_id", "cost"))
    return done if done is not None else occurrences.select("feature_id", "graph_id", F.lit(0).alias("round")).limit(0)


def _lazy(occurrences: DataFrame, costs: DataFrame) -> DataFrame:
    """Sequential picks with stale bounds: gains only fall, so a feature whose fresh gain still beats the next bound is the
    pick.  One bound per feature is held in the driver; features are few by their minimum support."""
    left = cut(occurrences.select("feature_id", "graph_id").distinct().join(costs, "feature_id"))
    heap = [(-(r["cost"] * (r["r"] - 1) / r["r"]), r["feature_id"], r["cost"], 0) for r in left.groupBy("feature_id", "cost").agg(F.count("*").alias("r")).collect()]
    heapq.heapify(heap)
    done, picks = None, 0
    while heap and not left.isEmpty():
        _, f, c, seen = heapq.heappop(heap)
        if seen != picks:
            r = left.where(F.col("feature_id") == f).count()
            if r:
                heapq.heappush(heap, (-(c * (r - 1) / r), f, c, picks))
            continue
        picks += 1
        picked = cut(left.where(F.col("feature_id") == f).select("feature_id", "graph_id", F.lit(picks).alias("round")))
        done = picked if done is None else done.unionByName(picked)
        left = cut(left.join(picked.select("graph_id"), "graph_id", "left_anti").select("feature_id", "graph_id", "cost"))
    return done if done is not None else left.select("feature_id", "graph_id", F.lit(0).alias("round"))


def solo(cover: DataFrame, guests: DataFrame) -> DataFrame:
    """Guests without a feature, each a group of its own with gain 0: ``feature_id`` is ``-1 - graph_id``."""
    rest = guests.select("graph_id").join(cover, "graph_id", "left_anti")
    return cover.unionByName(rest.select((-1 - F.col("graph_id")).alias("feature_id"), "graph_id", F.lit(0).alias("round")))


def gain(cover: DataFrame, costs: DataFrame) -> DataFrame:
    """``(feature_id, members, gain)`` of each group; a group of one gains nothing."""
    return cover.groupBy("feature_id").agg(F.count("*").alias("members")).join(costs, "feature_id", "left").select("feature_id", "members", ((F.col("members") - 1) * F.coalesce("cost", F.lit(0.0))).alias("gain"))


def optimum(occurrences: dict[int, set], costs: dict[int, float]) -> float:
    """Largest gain of any disjoint cover, by trying all (at most ten guests)."""
    guests = sorted(set().union(*occurrences.values()))
    if len(guests) > 10:
        raise ValueError("the exact optimum is for small inputs")
    best = 0.0
    for pick in product(*[[f for f in occurrences if g in occurrences[f]] for g in guests]):
        best = max(best, sum(costs[f] * (pick.count(f) - 1) for f in set(pick)))
    return best
