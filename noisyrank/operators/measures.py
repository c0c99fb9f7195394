"""Accuracy and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.plans.reduction import Reduction


def pairwise_f1(found: DataFrame, reference: DataFrame) -> DataFrame:
    """One row: precision, recall, f1 of pairs of one group, from counts of groups' intersections, never from pairs."""
    met = found.select("record_id", F.col("group_id").alias("f")).join(reference.select("record_id", F.col("group_id").alias("g")), "record_id")
    pairs = lambda df: df.agg(F.coalesce(F.sum(F.col("count") * (F.col("count") - 1) / 2), F.lit(0.0)).alias("n"))
    both, mine, theirs = (pairs(met.groupBy(*c).count()) for c in (("f", "g"), ("f",), ("g",)))
    all_ = both.select(F.col("n").alias("tp")).crossJoin(mine.select(F.col("n").alias("fp"))).crossJoin(theirs.select(F.col("n").alias("fn")))
    p, r = F.when(F.col("fp") > 0, F.col("tp") / F.col("fp")).otherwise(1.0), F.when(F.col("fn") > 0, F.col("tp") / F.col("fn")).otherwise(1.0)
    return all_.select(p.alias("precision"), r.alias("recall"), F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0).alias("f1"))


def group_count(grouping: DataFrame) -> int:
    return grouping.select("group_id").distinct().count()


def score_gap(ours: float, best: float) -> float:
    return (best - ours) / abs(best) if best else 0.0


def answer_overlap(answer: DataFrame, membership: DataFrame, truth: DataFrame, weights: DataFrame, k: int) -> float:
    """Share of the k heaviest entities that the answer's groups stand for (each group by its heaviest entity)."""
    by = truth.join(weights, "record_id").groupBy("entity").agg(F.sum("weight").alias("w")).orderBy(F.col("w").desc(), "entity").limit(k)
    of = membership.join(answer.select("group_id"), "group_id", "left_semi").join(truth, "record_id").join(weights, "record_id").groupBy("group_id", "entity").agg(F.sum("weight").alias("w"))
    named = of.groupBy("group_id").agg(F.max_by("entity", "w").alias("entity"))
    return by.join(named.select("entity").distinct(), "entity", "left_semi").count() / k


def bounds_hold(reduction: Reduction, truth: DataFrame, weights: DataFrame, k: int) -> dict:
    """Whether the floor is at most the true K-th weight, and all records of the K heaviest entities survive (ties aside).

    A column ``n`` of the weights says for how many records a row stands.
    """
    totals = truth.join(weights, "record_id").groupBy("entity").agg(F.sum("weight").alias("w"))
    heads = totals.orderBy(F.col("w").desc(), "entity").limit(k).collect()
    kth = heads[-1].w if len(heads) == k else 0.0
    strictly = totals.where(F.col("w") > kth).select("entity")
    lost = truth.join(strictly, "entity", "left_semi").join(reduction.membership(), "record_id", "left_anti")
    lost = lost.join(weights, "record_id").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] if "n" in weights.columns else lost.count()
    return {"floor": reduction.floor.M, "kth": kth, "floor_holds": reduction.floor.M <= kth + 1e-6 * abs(kth), "lost": lost}


def timed(action) -> tuple[float, object]:
    """Seconds that an action takes, and its value."""
    began = time.time()
    value = action()
    return time.time() - began, value
