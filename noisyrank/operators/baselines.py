"""What the reduction is measured against: grouping everything, then taking the K heaviest."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.operators.answers import group_components
from noisyrank.operators.blocks import Block, block_balls
from noisyrank.operators.components import connected_components
from noisyrank.operators.merge import as_groups, merge_sure, rank_groups, spanning_edges
from noisyrank.operators.rules import Rule
from noisyrank.operators.scoring import PairScorer, WeightedScorer
from noisyrank.plans.scratch import stored


def closure_grouping(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(record_id, group_id): transitive closure of the positive pairs."""
    edges = pairs.where("score > 0 and a is not null and b is not null").select(F.col("a").cast("long").alias("src"), F.col("b").cast("long").alias("dst"))
    return _named(connected_components(edges.mapInArrow(spanning_edges, "src long, dst long")), nodes)


def closure_by_block(rule: Rule, nodes: DataFrame, scorer: WeightedScorer, feature: str, places: int) -> DataFrame:
    """The same for the pairs of a rule that is counted block by block, scored by the share of the smaller row's tokens: no pair is made."""
    return _named(connected_components(replace(rule, block=_positive(rule, scorer, feature, places)).links(nodes)), nodes)


def _positive(rule: Rule, scorer: WeightedScorer, feature: str, places: int) -> Block:
    score, holds = scorer.by_share(feature, places), rule.block.holds
    return replace(rule.block, holds=lambda shared, least: holds(shared, least) & (score(shared, least) > 0))


def _named(of: DataFrame, nodes: DataFrame) -> DataFrame:
    return nodes.select(F.col("group_id").alias("record_id")).join(of.withColumnRenamed("node", "record_id"), "record_id", "left").select("record_id", F.coalesce("root", "record_id").alias("group_id"))


def pivot_grouping(pairs: DataFrame, nodes: DataFrame, seed: int = 1) -> DataFrame:
    """(record_id, group_id): balls of positive pairs around random items, per positive component."""
    return group_components(nodes, pairs, "pivot", seed=seed)


def pivot_by_block(rule: Rule, nodes: DataFrame, scorer: WeightedScorer, feature: str, places: int, seed: int = 1) -> DataFrame:
    """The same balls for the pairs of a rule that is counted block by block, scored by the share of the smaller row's tokens: neither pairs nor matrices of components are made."""
    order = lambda component, n: np.random.default_rng([seed, component & 0xFFFFFFFF]).permutation(n)
    return _named(block_balls(nodes, _positive(rule, scorer, feature, places), "group_id", order), nodes)


def exact_grouping(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(record_id, group_id, component, exact, integral, objective) of most agreement. No best grouping joins two components of positive pairs, so each is solved alone."""
    return group_components(nodes, pairs, "exact")


def segment_grouping(pairs: DataFrame, nodes: DataFrame, absent: float = 0.0) -> DataFrame:
    """(record_id, group_id): the best cut of each component's greedy order."""
    return group_components(nodes, pairs, "segments", absent)


def summed_groups(nodes: DataFrame, grouping: DataFrame) -> DataFrame:
    """group_id, size, n_members of all groups of a grouping of nodes."""
    met = nodes.join(grouping.select(F.col("record_id"), F.col("group_id").alias("to")), F.col("record_id") == nodes["group_id"])
    return met.groupBy("to").agg(F.sum("size").alias("size"), F.sum("n_members").alias("n_members")).withColumnRenamed("to", "group_id")


def heaviest(nodes: DataFrame, grouping: DataFrame, k: int) -> DataFrame:
    """rank, group_id, size, n_members of the k heaviest groups of a grouping of nodes."""
    return rank_groups(summed_groups(nodes, grouping), k).select("rank", "group_id", "size", "n_members")


def cluster(pairs: DataFrame, nodes: DataFrame, method: str) -> DataFrame:
    """(record_id, group_id) by 'closure' or a method of group_components."""
    return closure_grouping(pairs, nodes) if method == "closure" else group_components(nodes, pairs, method)


def canopy_topk(mentions: DataFrame, maybe: Rule, scorer: PairScorer, k: int, method: str = "closure") -> DataFrame:
    """The necessary rule as a canopy: its pairs are scored and clustered, then the k heaviest are taken."""
    nodes = as_groups(mentions)
    if method == "closure":
        return heaviest(*closed_copies(nodes, maybe, scorer), k)
    return heaviest(nodes, cluster(scorer.of_rule(maybe, nodes), nodes, method), k)


def closed_copies(nodes: DataFrame, maybe: Rule, scorer: PairScorer) -> tuple[DataFrame, DataFrame]:
    """Nodes and their closure by the rule's positive pairs, where a pair of two reps is made and scored once, whatever their copies.

    Copies of a rep that is linked to another one are linked by it; those of any other are, if two of them are a positive
    pair of the rule. If they are not, each stays a node.
    """
    summed = nodes.groupBy("rep").agg(F.min("group_id").alias("group_id"), F.max("group_id").alias("last"), F.sum("size").alias("size"), F.sum("n_members").alias("n_members"))
    one = stored(summed, "copies")
    grouping = stored(closure_grouping(scorer.of_rule(maybe, one), one), "grouping")
    alone = grouping.groupBy("group_id").count().where("count = 1")
    twins = stored(one.where("last <> group_id").join(alone, "group_id", "left_semi"), "twins")
    both = twins.select("group_id", "rep").unionByName(twins.select(F.col("last").alias("group_id"), "rep"))
    own = scorer.of_rule(_of_itself(maybe), both).where("score > 0").select(F.col("a").alias("group_id"), F.col("b").alias("last"))
    apart = stored(twins.join(own, ["group_id", "last"], "left_anti"), "apart")
    kept = one.join(apart, "group_id", "left_anti").select("group_id", "size", "n_members")
    again = apart.select(F.col("rep").alias("copied"))
    spread = nodes.join(again, F.col("rep").eqNullSafe(F.col("copied")), "left_semi").select("group_id", "size", "n_members")
    left = grouping.join(apart.select(F.col("group_id").alias("record_id")), "record_id", "left_anti")
    return kept.unionByName(spread), left.unionByName(spread.select(F.col("group_id").alias("record_id"), "group_id"))


def _of_itself(rule: Rule) -> Rule:
    """The rule on rows of equal reps; only if it is counted block by block, else as it is."""
    if rule.block is None:
        return rule
    return replace(rule, block=replace(rule.block, of=lambda g: F.concat(rule.block.of(g), F.lit("\x02"), F.xxhash64("rep").cast("string"))))


def canopy_merged_topk(mentions: DataFrame, sure: Rule, maybe: Rule, scorer: PairScorer, k: int, method: str = "closure") -> DataFrame:
    """The same after merging by the sufficient rule."""
    nodes, _ = merge_sure(as_groups(mentions), sure)
    return heaviest(nodes, cluster(scorer.of_rule(maybe, nodes), nodes, method), k)


def cartesian_topk(mentions: DataFrame, scorer: PairScorer, k: int, method: str = "closure", most_rows: int = 10_000) -> DataFrame:
    """No rules at all: every pair is scored. A baseline for small tables; it refuses more than ``most_rows`` rows."""
    if mentions.count() > most_rows:
        raise ValueError(f"all pairs of more than {most_rows} rows")
    nodes = as_groups(mentions)
    a, b = nodes.select(F.col("group_id").alias("src")), nodes.select(F.col("group_id").alias("dst"))
    return heaviest(nodes, cluster(scorer.of(a.join(b, F.col("src") < F.col("dst")), nodes), nodes, method), k)
