"""The library's entry points: top-K answers, rank-only and threshold queries, and batch grouping, from mentions to rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.operators import answers, baselines, ceiling, measures, merge, ranking
from noisyrank.operators.rules import Level
from noisyrank.operators.scoring import PairScorer
from noisyrank.plans.records import TopKQuery
from noisyrank.plans.reduction import Reduction, reduce_for_topk
from noisyrank.plans.scratch import stored

_NODE = ("group_id", "size", "n_members", "rep")


def _survivors(red: Reduction) -> DataFrame:
    return stored(red.groups.select(*_NODE), "survivors")


def _scored(nodes: DataFrame, query: TopKQuery) -> DataFrame:
    """Scores of the pairs that the last level's necessary rule leaves open."""
    if not isinstance(query.scorer, PairScorer):
        raise ValueError("the survivors' identity is open and the query has no scorer")
    rule = query.levels[-1].maybe
    by_block = getattr(rule, "block", None) is not None  # a rule may be any object with pairs
    return stored(query.scorer.of_rule(rule, nodes) if by_block else query.scorer.of(rule.pairs(nodes), nodes), "pairs")


def topk(mentions: DataFrame, query: TopKQuery, merged: tuple[DataFrame, DataFrame] | None = None) -> tuple[Reduction, DataFrame]:
    """K groups by one answer: reduce, score what the last necessary rule leaves open, close, take the heaviest."""
    red = reduce_for_topk(mentions, query, merged=merged)
    nodes = _survivors(red)
    if red.finished:
        return red, merge.rank_groups(nodes, query.k).select("rank", "group_id", "size", "n_members")
    return red, baselines.heaviest(nodes, baselines.closure_grouping(_scored(nodes, query), nodes), query.k)


def topk_answers(mentions: DataFrame, query: TopKQuery, merged: tuple[DataFrame, DataFrame] | None = None, **options) -> tuple[Reduction, DataFrame]:
    """query.r answers of query.k groups: answer_rank, answer_score, group_rank, members, size. options go to best_answers."""
    red = reduce_for_topk(mentions, query, merged=merged)
    nodes = _survivors(red)
    if red.finished:
        one = merge.rank_groups(nodes, query.k)
        return red, one.select(F.lit(1).alias("answer_rank"), F.lit(0.0).alias("answer_score"), F.col("rank").alias("group_rank"), F.array("group_id").alias("members"), "size")
    return red, answers.best_answers(nodes, _scored(nodes, query), query.k, query.r, red.floor.M, tie=query.tie, **options)


def ranked_groups(mentions: DataFrame, query: TopKQuery, floor_at: float | None = None, hops: str = "component") -> tuple[Reduction, DataFrame, DataFrame, DataFrame]:
    """The reduction, the groups that still matter to a rank-only query, the rule's edges, and all survivors with ceiling and resolved."""
    red = reduce_for_topk(mentions, query, floor_at=floor_at)
    groups = _survivors(red)
    edges = stored(query.levels[-1].maybe.pairs(groups), "edges")
    ceiled = stored(ceiling.ceilings_from_edges(groups, edges, red.floor.M, query.passes), "ceiled")
    marked = stored(ranking.resolved_groups(ceiled, edges, red.floor.M), "resolved")
    return red, ranking.drop_around_resolved(marked, edges, red.floor.M, hops), edges, marked


def topk_rank(mentions: DataFrame, query: TopKQuery, hops: str = "component") -> DataFrame:
    """rank, group_id, size, ceiling, resolved of the K heaviest groups, and settled: whether the order is certain."""
    _, kept, _, _ = ranked_groups(mentions, query, hops=hops)
    kept = stored(kept, "kept")
    return ranking.rank_answer(kept, query.k).withColumn("settled", F.lit(ranking.is_rank_answer(kept, query.k)))


def threshold_rank(mentions: DataFrame, levels: list[Level], scorer: PairScorer, t: float, inclusive: bool = True) -> DataFrame:
    """group_id, size, settled: all groups of weight t or more (more, unless inclusive).

    Where the ranked groups don't settle the query, the survivors are scored and grouped.
    """
    query = TopKQuery(1, levels, scorer=scorer)
    red, _, edges, marked = ranked_groups(mentions, query, floor_at=t)
    settled = ranking.threshold_done(marked, edges, t)
    over = F.col("size") >= t if inclusive else F.col("size") > t
    if settled:
        found = marked.where(over).select("group_id", "size")
    else:
        nodes = _survivors(red)
        found = baselines.summed_groups(nodes, baselines.closure_grouping(_scored(nodes, query), nodes)).where(over).select("group_id", "size")
    return found.withColumn("settled", F.lit(settled))


def batch_topk(mentions: DataFrame, query: TopKQuery, method: str = "closure") -> DataFrame:
    """Grouping everything first: all levels merge, nothing is dropped, all open pairs are scored and grouped, then the K heaviest are taken."""
    groups = merge.as_groups(mentions)
    for level in query.levels:
        groups = stored(merge.merge_sure(groups, level.sure, query.rep)[0], "groups")
    return baselines.heaviest(groups, baselines.cluster(_scored(groups, query), groups, method), query.k)


def pairs_compared(mentions: DataFrame, query: TopKQuery) -> dict[str, int]:
    """How many pairs the necessary rule finds and the scorer sees: without reduction, after merging, and after it."""
    rule = query.levels[-1].maybe
    raw = rule.pairs(merge.as_groups(mentions)).count()
    groups = merge.as_groups(mentions)
    for level in query.levels:
        groups = stored(merge.merge_sure(groups, level.sure, query.rep)[0], "groups")
    return {"all": raw, "merged": rule.pairs(groups).count(), "reduced": rule.pairs(_survivors(reduce_for_topk(mentions, query))).count()}


def methods_timed(mentions: DataFrame, query: TopKQuery, ks: tuple[int, ...]) -> list[tuple[str, int, float, float]]:
    """(method, k, seconds, weight of the answer) of reduction, canopy with merging, and canopy. The two last group once for all K."""
    sure, rule = query.levels[0].sure, query.levels[-1].maybe
    out = []
    for k in ks:
        q = TopKQuery(k, query.levels, scorer=query.scorer)
        seconds, rows = measures.timed(lambda q=q: topk(mentions, q)[1].collect())
        out.append(("reduction", k, seconds, sum(r["size"] for r in rows)))
    for name, merged in (("canopy and merge", True), ("canopy", False)):

        def grouped(merged=merged):
            nodes = stored(merge.merge_sure(merge.as_groups(mentions), sure)[0] if merged else merge.as_groups(mentions), "nodes")
            return stored(baselines.summed_groups(nodes, baselines.closure_grouping(query.scorer.of_rule(rule, nodes), nodes)), "grouped")

        whole, groups = measures.timed(grouped)
        for k in ks:
            seconds, rows = measures.timed(lambda g=groups, k=k: g.orderBy(F.col("size").desc(), "group_id").limit(k).collect())
            out.append((name, k, whole + seconds, sum(r["size"] for r in rows)))
    return out
