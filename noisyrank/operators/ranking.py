"""Rank-only and threshold queries: which groups' places are settled although their weights are not."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from noisyrank.operators.components import connected_components


def _both(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("group_id"), F.col("dst").alias("peer")).unionByName(edges.select(F.col("dst").alias("group_id"), F.col("src").alias("peer")))


def _count_below(points: DataFrame, values: DataFrame, column: str, strict: bool, buckets: int) -> DataFrame:
    """(v, n): for each point, how many rows have a value below it (strict) or up to it.

    Points and counted values are merged in buckets of the value range: totals of the buckets before, plus a running
    sum inside the bucket.
    """
    counted = values.groupBy(F.col(column).alias("v")).agg(F.count("*").alias("n")).withColumn("asked", F.lit(False))
    merged = points.select("v", F.lit(0).cast("long").alias("n"), F.lit(True).alias("asked")).unionByName(counted)
    cuts = sorted(set(counted.stat.approxQuantile("v", [i / buckets for i in range(1, buckets)], 0.001))) if buckets > 1 else []
    merged = merged.withColumn("bucket", F.size(F.filter(F.array(*[F.lit(float(c)) for c in cuts]), lambda c: c < F.col("v"))) if cuts else F.lit(0))
    totals = merged.groupBy("bucket").agg(F.sum("n").alias("t"))
    before = totals.select("bucket", (F.sum("t").over(W.orderBy("bucket").rowsBetween(W.unboundedPreceding, 0)) - F.col("t")).alias("before"))
    # Values equal to a point come after the question if strict, before it if not.
    order = W.partitionBy("bucket").orderBy("v", F.col("asked").desc() if strict else F.col("asked")).rowsBetween(W.unboundedPreceding, 0)
    return merged.withColumn("run", F.sum("n").over(order)).join(F.broadcast(before), "bucket").where("asked").select("v", (F.col("before") + F.col("run")).alias("n"))


def conflicts(groups: DataFrame, edges: DataFrame, buckets: int = 32) -> DataFrame:
    """(group_id, conflicts): non-neighbours whose interval from weight to ceiling overlaps this group's.

    Overlaps are counted by two ranks instead of pairs: rows that begin under this end, less rows that end by this
    beginning; neighbours are then taken off. groups: group_id, size, ceiling.
    """
    points = groups.select(F.col("size").alias("v")).unionByName(groups.select(F.col("ceiling").alias("v"))).distinct()
    size_under = _count_below(points, groups, "size", True, buckets).withColumnRenamed("n", "begun")
    end_upto = _count_below(points, groups, "ceiling", False, buckets).withColumnRenamed("n", "ended")
    flat = groups.where("size = ceiling").groupBy(F.col("size").alias("v")).agg(F.count("*").alias("flat"))
    met = groups.join(size_under.withColumnRenamed("v", "ceiling"), "ceiling").join(end_upto.withColumnRenamed("v", "size"), "size")
    met = met.join(flat.withColumnRenamed("v", "size"), "size", "left")
    # A group of no width at a point begins under no end there but has ended: add those back. Others overlap themselves.
    own = F.when(F.col("size") < F.col("ceiling"), 1).otherwise(0)
    extra = F.when(F.col("size") == F.col("ceiling"), F.coalesce("flat", F.lit(0))).otherwise(0)
    overlaps = met.select("group_id", (F.col("begun") - F.col("ended") - own + extra).alias("overlaps"))
    a = groups.select("group_id", "size", "ceiling")
    b = groups.select(F.col("group_id").alias("peer"), F.col("size").alias("ps"), F.col("ceiling").alias("pc"))
    near = _both(edges).join(a, "group_id").join(b, "peer").where("size < pc and ps < ceiling").groupBy("group_id").agg(F.count("*").alias("near"))
    return overlaps.join(near, "group_id", "left").select("group_id", (F.col("overlaps") - F.coalesce("near", F.lit(0))).alias("conflicts"))


def resolved_groups(groups: DataFrame, edges: DataFrame, floor: float) -> DataFrame:
    """groups (group_id, size, ceiling) with resolved.

    A group is resolved if its order to every group that it can't join is settled by weights and ceilings, and each
    group that may join it couldn't reach the floor without it.
    """
    c = conflicts(groups, edges)
    a = groups.select("group_id", "size")
    b = groups.select(F.col("group_id").alias("peer"), F.col("ceiling").alias("pc"))
    near = _both(edges).join(a, "group_id").join(b, "peer").groupBy("group_id").agg(F.bool_and(F.col("pc") - F.col("size") < floor).alias("weak_peers"))
    out = groups.join(c, "group_id").join(near, "group_id", "left")
    return out.withColumn("resolved", (F.col("conflicts") == 0) & F.coalesce("weak_peers", F.lit(True))).drop("conflicts", "weak_peers")


def drop_around_resolved(groups: DataFrame, edges: DataFrame, floor: float, hops: str = "component") -> DataFrame:
    """groups with resolved, without those that no longer matter.

    Ceilings are taken again without resolved groups; a group is live if it is unresolved and still reaches the floor.
    Unresolved groups stay if they are connected to a live one (hops='component') or next to one ('1').
    """
    open_ = groups.where(~F.col("resolved"))
    ids = open_.select("group_id")
    kept = edges.join(ids.withColumnRenamed("group_id", "src"), "src", "left_semi").join(ids.withColumnRenamed("group_id", "dst"), "dst", "left_semi")
    b = open_.select(F.col("group_id").alias("peer"), F.col("size").alias("ps"))
    again = open_.join(_both(kept).join(b, "peer").groupBy("group_id").agg(F.sum("ps").alias("others")), "group_id", "left")
    live = again.where(F.col("size") + F.coalesce("others", F.lit(0.0)) >= floor).select("group_id")
    if hops == "component":
        parts = connected_components(kept)
        named = ids.join(parts.withColumnRenamed("node", "group_id"), "group_id", "left").withColumn("root", F.coalesce("root", "group_id"))
        needed = named.join(named.join(live, "group_id", "left_semi").select("root").distinct(), "root", "left_semi").select("group_id")
    else:
        needed = live.unionByName(_both(kept).join(live.withColumnRenamed("group_id", "peer"), "peer", "left_semi").select("group_id")).distinct()
    stay = groups.where("resolved").select("group_id").unionByName(needed)
    return groups.join(stay, "group_id", "left_semi")


def rank_answer(groups: DataFrame, k: int) -> DataFrame:
    """rank, group_id, size, ceiling, resolved of the k heaviest groups."""
    heads = groups.orderBy(F.col("size").desc(), "group_id").limit(k)
    return heads.withColumn("rank", F.row_number().over(W.orderBy(F.col("size").desc(), "group_id"))).select("rank", "group_id", "size", "ceiling", "resolved")


def is_rank_answer(groups: DataFrame, k: int) -> bool:
    """Whether each of the k heaviest weighs at least the ceiling of every group after it."""
    heads = rank_answer(groups.withColumn("resolved", F.lit(True)), k).collect()
    if len(heads) < k:
        return False
    ids = [r.group_id for r in heads]
    rest = groups.where(~F.col("group_id").isin(ids)).agg(F.max("ceiling")).first()[0]
    later = [r.ceiling for r in heads[1:]] + [rest if rest is not None else 0.0]
    return all(heads[i]["size"] >= max(later[i:]) for i in range(k))


def threshold_done(groups: DataFrame, edges: DataFrame, threshold: float) -> bool:
    """Whether the groups that weigh the threshold or more are the answer of a threshold query.

    They must be ranked among themselves, each no lighter than the ceiling of every one after it, and every later group
    has a neighbour among them without which it couldn't get above the threshold, or can't reach it at all. Nothing is
    collected: the largest ceiling after each comes from a running maximum over parts of the weight order.
    """
    heads = groups.where(F.col("size") >= threshold).select("group_id", "size", "ceiling")
    if _out_of_order(heads):
        return False
    later = groups.where((F.col("size") < threshold) & (F.col("ceiling") >= threshold)).select("group_id", "ceiling")
    a = heads.select(F.col("group_id").alias("peer"), F.col("size").alias("ps"))
    covered = _both(edges).join(later, "group_id").join(a, "peer").where(F.col("ceiling") - F.col("ps") <= threshold).select("group_id")
    return not later.join(covered, "group_id", "left_anti").limit(1).count()


def _out_of_order(heads: DataFrame, parts: int = 64) -> bool:
    """Whether some row's ceiling exceeds the weight of a row before it, by weight falling and id."""
    cuts = heads.stat.approxQuantile("size", [i / parts for i in range(1, parts)], 0.001) if heads.limit(1).count() else []
    part = F.size(F.filter(F.array(*[F.lit(float(c)) for c in sorted(set(cuts))]), lambda c: c >= F.col("size"))) if cuts else F.lit(0)
    marked = heads.withColumn("part", part)
    # Parts stand by weight falling: what comes later has less weight, and the lightest before it is the last part's.
    lightest = marked.groupBy("part").agg(F.min("size").alias("low"))
    before = lightest.withColumn("before", F.min("low").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1))).select("part", "before")
    own = F.lag("size").over(W.partitionBy("part").orderBy(F.col("size").desc(), "group_id"))
    met = marked.join(F.broadcast(before), "part").withColumn("last", F.coalesce(own, "before"))
    return bool(met.where(F.col("ceiling") > F.col("last")).limit(1).count())
