"""Ceilings on the weight of the entity that a group may belong to, and the drop that they justify."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.operators.blocks import neighbour_sums
from noisyrank.operators.rules import Rule
from noisyrank.plans.scratch import Stored

#: Sums of the same weights in another order differ by less than this share; what reaches a floor but for that stays.
SLACK = 1e-9


def _reaches(column: str, floor: float):
    return F.col(column) >= floor - abs(floor) * SLACK


def ceilings_by_key(groups: DataFrame, maybe: Rule, cliques: bool = False) -> DataFrame:
    """(group_id, size, ceiling) from key totals: never under the true ceiling, and no pair is formed.

    A neighbour shares a key, so own weight plus what else weighs in each of the keys bounds it. For prefix-filtered
    rules the totals are those of the full keys, divided by the number of them that a neighbour shares at least.
    cliques adds the largest total of a key, own weight included: if the keys alone decide, all rows of a key are
    neighbours of each other.
    """
    keys, of = maybe.build_keys or maybe.keys, lambda f: F.col("rep").getField(f)
    need = maybe.need if maybe.build_keys and maybe.need else lambda rank: F.lit(1)
    keyed = groups.select("group_id", "size", maybe._rank(of).alias("rank"), F.explode(keys(of)).alias("key"))
    totals = keyed.groupBy("key").agg(F.sum("size").alias("total"), F.min("rank").alias("low"))
    share = (F.col("total") - F.col("size")) / need(F.least("rank", "low"))
    summed = keyed.join(totals, "key").groupBy("group_id").agg(F.sum(share).alias("others"), F.max("total").alias("clique"))
    out = groups.select("group_id", "size").join(summed, "group_id", "left")
    more = [F.coalesce("clique", "size").alias("clique")] if cliques else []
    return out.select("group_id", "size", (F.col("size") + F.coalesce("others", F.lit(0.0))).alias("ceiling"), *more)


def ceilings_from_edges(groups: DataFrame, edges: DataFrame, floor: float = 0.0, passes: int = 1) -> DataFrame:
    """(group_id, size, ceiling) from an edge table; from the second pass on only neighbours whose last ceiling reaches the floor count."""
    both = edges.select(F.col("src").alias("group_id"), F.col("dst").alias("peer")).unionByName(edges.select(F.col("dst").alias("group_id"), F.col("src").alias("peer")))
    live = groups.select(F.col("group_id").alias("peer"), F.col("size").alias("peer_size"))
    out = None
    for _ in range(passes):
        near = both.join(live, "peer").groupBy("group_id").agg(F.sum("peer_size").alias("others"))
        out = groups.select("group_id", "size").join(near, "group_id", "left").select("group_id", "size", (F.col("size") + F.coalesce("others", F.lit(0.0))).alias("ceiling"))
        live = out.where(_reaches("ceiling", floor) | _reaches("size", floor)).select(F.col("group_id").alias("peer"), F.col("size").alias("peer_size"))
    return out


def ceilings_by_block(groups: DataFrame, maybe: Rule, floor: float = 0.0, passes: int = 1) -> DataFrame:
    """The same as from the rule's edges, for rules that are counted block by block: neighbours are summed and no pair is made."""
    out, live = None, groups.select("group_id", "rep", F.col("size").alias("weight"))
    for n in range(passes):
        near = neighbour_sums(live, maybe.block, "group_id", "weight")
        out = groups.select("group_id", "size").join(near, "group_id", "left").select("group_id", "size", (F.col("size") + F.coalesce("others", F.lit(0.0))).alias("ceiling"))
        if n + 1 < passes:
            out = Stored(out, "ceiled").df
            counts = out.where(_reaches("ceiling", floor) | _reaches("size", floor)).select("group_id", F.col("size").alias("weight"))
            live = groups.select("group_id", "rep").join(counts, "group_id", "left").withColumn("weight", F.coalesce("weight", F.lit(0.0)))
    return out


def ceilings(groups: DataFrame, maybe: Rule, floor: float = 0.0, passes: int = 1, key_first: bool = False) -> DataFrame:
    """Ceilings by ``passes`` over the rule's pairs; with key_first no pair is formed that can't change what reaches the floor.

    Key totals rule groups out: they keep that ceiling, and still count as neighbours in the first pass. Groups next to
    one that weighs the floor by itself are in, whatever else is near them, and found by joining those few with the
    rest; if keys alone decide, so are the groups of a key that weighs the floor. They keep their key total too. Only
    what is left is paired with all its neighbours.
    """
    if maybe.block is not None:
        return ceilings_by_block(groups, maybe, floor, passes)
    if not key_first:
        return ceilings_from_edges(groups, maybe.pairs(groups), floor, passes)
    by_keys = maybe.verify is None and not maybe.build_keys
    rough = Stored(ceilings_by_key(groups, maybe, True).withColumnRenamed("ceiling", "rough"), "rough").df
    # Sums that a hair could turn are left to the pairs.
    sure = F.col("clique") > floor + abs(floor) * SLACK if by_keys else F.lit(False)
    open_ = rough.where(_reaches("rough", floor) & ~_reaches("size", floor) & ~sure).select("group_id")
    big = groups.where(_reaches("size", floor))
    beside = maybe.pairs(groups.join(open_, "group_id", "left_semi"), probe=big).select(F.col("peer_id").alias("group_id")).distinct()
    left = Stored(open_.join(beside, "group_id", "left_anti"), "open").df
    near = Stored(maybe.pairs(groups, probe=groups.join(left, "group_id", "left_semi")), "near").df
    live = groups.select(F.col("group_id").alias("peer_id"), F.col("size").alias("peer_size"))
    own = left.withColumn("open", F.lit(True))
    out = None
    for _ in range(passes):
        summed = near.join(live, "peer_id").groupBy(F.col("probe_id").alias("group_id")).agg(F.sum("peer_size").alias("others"))
        exact = F.least("rough", F.col("size") + F.coalesce("others", F.lit(0.0)))
        out = rough.join(own, "group_id", "left").join(summed, "group_id", "left").select("group_id", "size", F.when(F.col("open"), exact).otherwise(F.col("rough")).alias("ceiling"))
        live = out.where(_reaches("ceiling", floor) | _reaches("size", floor)).select(F.col("group_id").alias("peer_id"), F.col("size").alias("peer_size"))
    return out


def drop_small(ceiled: DataFrame, floor: float, tie: str = "keep") -> DataFrame:
    """Rows that may still reach the floor. Ties stay with 'keep'; a group of the floor's weight always stays."""
    return ceiled.where(_reaches("size", floor) | (_reaches("ceiling", floor) if tie == "keep" else F.col("ceiling") > floor))
