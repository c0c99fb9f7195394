"""R best answers over all components, and groupings of components, as DataFrames.

Each component's matrix stays in one Python worker, in Arrow; what leaves it is its table of best answers per range of
cuts. Tables are combined in rounds of a bounded number per task, hence never all in one place. Ranges are bounded and
split until no other cut can give a better answer, so the r best are exact without a table for each weight there is.
"""

from __future__ import annotations

import json
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.operators import exact, hierarchy, layout, segments
from noisyrank.operators.components import connected_components
from noisyrank.plans.scratch import stored

#: Items of a component that a worker takes on: its matrices are squares of that number of doubles.
MOST_ITEMS = 4000
#: Ranges of cuts that one job looks at, and tasks that a component's ranges are dealt to.
RANGES, SHARES = 24, 4
_TABLE = "bucket long, span int, k int, mark int, value double, answer string"


def with_components(pairs: DataFrame, nodes: DataFrame, positive_only: bool = False) -> tuple[DataFrame, DataFrame]:
    """nodes (group_id, size, ...) with component, and pairs with component; nodes without pairs are alone."""
    links = pairs.where("score > 0") if positive_only else pairs
    of = connected_components(links, "a", "b")
    named = nodes.join(of.withColumnRenamed("node", "group_id"), "group_id", "left").withColumn("component", F.coalesce("root", "group_id")).drop("root")
    ends = named.select(F.col("group_id").alias("a"), "component")
    inside = pairs.join(ends, "a").join(named.select(F.col("group_id").alias("b"), F.col("component").alias("cb")), "b").where("component = cb").drop("cb")
    return named, inside


def per_component(nodes: DataFrame, pairs: DataFrame, fn: Callable, schema: str, absent: float = 0.0, most_items: int = MOST_ITEMS, shares: int = 1) -> DataFrame:
    """fn(component, ids, sizes, matrix) -> rows, on every component; absent is the score of pairs without one. A larger component ends the job: nothing is left out.

    With several shares each gets the whole component, in a task of its own, and fn its number as a fifth argument.
    """

    def run(key, part: pd.DataFrame) -> pd.DataFrame:
        own = part["a"] == part["b"]
        left, right = part[own].sort_values("a"), part[~own]
        ids, sizes = left["a"].to_numpy(np.int64), left["x"].to_numpy(float)
        if len(ids) > most_items:
            raise ValueError(f"component {key[0]} has {len(ids)} items, more than {most_items}: score it under a tighter rule, or let workers take more")
        p = np.full((len(ids), len(ids)), absent)
        np.fill_diagonal(p, 0.0)
        a, b = np.searchsorted(ids, right["a"].to_numpy(np.int64)), np.searchsorted(ids, right["b"].to_numpy(np.int64))
        p[a, b] = p[b, a] = right["x"].to_numpy(float)
        rows = fn(int(key[0]), ids, sizes, p, *map(int, key[1:])) if len(ids) else []
        return pd.DataFrame(rows, columns=[c.split()[0] for c in schema.split(", ")])

    items = nodes.select("component", F.col("group_id").alias("a"), F.col("group_id").alias("b"), F.col("size").cast("double").alias("x"))
    both = items.unionByName(pairs.select("component", "a", "b", F.col("score").cast("double").alias("x")))
    if shares == 1:
        return both.groupBy("component").applyInPandas(run, schema)
    return both.withColumn("share", F.explode(F.sequence(F.lit(0), F.lit(shares - 1)))).groupBy("component", "share").applyInPandas(run, schema)


def group_components(nodes: DataFrame, pairs: DataFrame, method: str, absent: float = 0.0, seed: int = 1, rounding: str = "threshold", most: int = 120) -> DataFrame:
    """(record_id, group_id) by 'pivot' or 'segments'; 'exact' and 'lp' add component, exact, integral and objective.

    exact says whether the component's groups are proven best; 'lp' is exact where its solution is integral. Components
    of more than ``most`` items aren't solved: their groups come from greedy joins ('exact') or stay single ('lp'), and
    exact is false. objective is the relaxed programme's, null where it was not needed or not solved.
    """
    named, inside = with_components(pairs, nodes, positive_only=method in ("exact", "lp", "pivot"))
    solved = method in ("exact", "lp")

    def run(component, ids, sizes, p):
        more = ()
        if method == "segments":
            groups = _best_segmentation(p, sizes)
        elif method == "pivot":
            groups = _pivot(p, np.random.default_rng([seed, component & 0xFFFFFFFF]))
        else:
            got = exact.exact_grouping(p, most) if method == "exact" else exact.lp_grouping(p, rounding, most)
            groups, more = got["groups"], (component, bool(got.get("exact", got["integral"])), got["integral"], got["objective"])
        return [(int(ids[i]), int(ids[g].min()), *more) for g in groups for i in g]

    kind = "record_id long, group_id long" + (", component long, exact boolean, integral boolean, objective double" if solved else "")
    return per_component(named, inside, run, kind, absent)


def _pivot(p: np.ndarray, rng) -> list[list[int]]:
    left, out = list(rng.permutation(len(p))), []
    while left:
        ball = [left[0]] + [j for j in left[1:] if p[left[0], j] > 0]
        out.append(ball)
        left = [j for j in left if j not in ball]
    return out


def _best_segmentation(p: np.ndarray, sizes: np.ndarray, alpha: float = 0.7) -> list[list[int]]:
    """The one best cut of the greedy order into segments; of equal ones the one with shorter segments, so that nothing joins for no score."""
    order = layout.greedy_order(np.where(np.isneginf(p), 0, p), sizes, alpha)
    s = segments.segment_scores(p[np.ix_(order, order)])
    n = len(order)
    best, back = np.r_[0.0, np.full(n, -np.inf)], [0] * (n + 1)
    for e in range(1, n + 1):
        for i in range(e - 1, -1, -1):
            if best[i] + s[i, e - 1] > best[e] + 1e-9:
                best[e], back[e] = best[i] + s[i, e - 1], i
    out, e = [], n
    while e:
        out.append([order[i] for i in range(back[e], e)])
        e = back[e]
    return out


def linear_order(nodes: DataFrame, pairs: DataFrame, method: str = "greedy", alpha: float = 0.7) -> DataFrame:
    """(component, pos, group_id): an order of each component's items."""
    named, inside = with_components(pairs, nodes)

    def run(component, ids, sizes, p):
        order = layout.greedy_order(p, sizes, alpha) if method == "greedy" else layout.ORDERS[method](p, sizes)
        return [(component, n, int(ids[i])) for n, i in enumerate(order)]

    return per_component(named, inside, run, "component long, pos int, group_id long")


Span = tuple[float, float]


def _tables(k: int, r: int, spans: list[Span], method: str, alpha: float, evidence: str, tie: str, linkage: str, arrangement: str, shares: int = 1):
    def run(component, ids, sizes, p, share=0):
        order = list(range(len(ids)))
        if arrangement == "hierarchy":
            order = hierarchy.order_from_tree(hierarchy.hierarchy(p, linkage))
        elif len(ids) > 1:
            clean = np.where(np.isneginf(p), 0, p)
            order = layout.greedy_order(clean, sizes, alpha) if method == "greedy" else layout.ORDERS[method](clean, sizes)
        s = segments.segment_scores(p[np.ix_(order, order)])
        own, rows = sizes[order], []
        reach = float(own.sum()) + 1e-6
        for number, (low, high) in list(enumerate(spans))[share::shares]:
            most = min(k, int(reach // low)) if low > 0 else min(k, len(ids))
            for (n, mark), best in segments.chains_between(s, own, low, high, most, r, evidence, tie != "keep").items():
                for value, chain in best:
                    answer = sorted([round(float(own[i : j + 1].sum()), 6), sorted(int(ids[x]) for x in order[i : j + 1])] for i, j in chain)
                    rows.append((component, number, n, mark, float(value), json.dumps(answer)))
        return rows

    return run


def _merger(k: int, r: int):
    def run(key, part: pd.DataFrame) -> pd.DataFrame:
        merged = None
        for _, one in part.sort_values("bucket").groupby("bucket", sort=True):
            table: segments.Marked = {}
            for n, mark, value, answer in zip(one["k"], one["mark"], one["value"], one["answer"], strict=True):
                table.setdefault((int(n), int(mark)), []).append((float(value), tuple((w, tuple(g)) for w, g in json.loads(answer))))
            merged = table if merged is None else segments.combine_marked(merged, table, k, r)
        rows = [(int(key[1]), int(key[0]), n, mark, v, json.dumps([[w, list(g)] for w, g in a])) for (n, mark), best in (merged or {}).items() for v, a in best]
        return pd.DataFrame(rows, columns=["bucket", "span", "k", "mark", "value", "answer"])

    return run


class _Search:
    """The r best answers over all cuts, by ranges of cuts; an answer belongs to the weight of its lightest group.

    look(spans) gives, per span, the r best (value, answer) whose lightest group is in it: exact for a span of one weight,
    an upper bound otherwise. Spans whose bound is no better than the r-th best exact answer are closed; others are
    split at the weight of their best answer, which is looked at by itself.
    """

    def __init__(self, look: Callable, r: int):
        self.look, self.r = look, r
        self.known: dict[str, float] = {}
        self.open: list[tuple[Span, list]] = []

    def _worst(self) -> float:
        best = sorted(self.known.values(), reverse=True)
        return best[self.r - 1] if len(best) >= self.r else -np.inf

    def _see(self, spans: list[Span]) -> None:
        for span, found in zip(spans, self.look(spans), strict=True):
            if span[0] == span[1]:
                self.known |= dict((a, v) for v, a in found)
            elif found:
                self.open.append((span, found))

    def run(self, spans: list[Span]) -> list[tuple[float, str]]:
        todo = [s for s in spans if s[0] <= s[1]]
        while todo:
            self._see(todo[:RANGES])
            todo = todo[RANGES:]
            if todo:
                continue
            worst = self._worst()
            self.open = sorted(((s, f) for s, f in self.open if f[0][0] > worst + 1e-9), key=lambda x: -x[1][0][0])
            for (low, high), found in self.open[: RANGES // 3]:
                at = json.loads(found[0][1])[0][0]  # groups stand by weight
                todo += [(at, at), *(x for x in ((low, round(at - 1e-6, 6)), (round(at + 1e-6, 6), high)) if x[0] <= x[1])]
            self.open = self.open[RANGES // 3 :]
        return sorted(((v, a) for a, v in self.known.items()), key=lambda x: (-x[0], x[1]))[: self.r]


def best_answers(
    nodes: DataFrame, pairs: DataFrame, k: int, r: int = 1, floor: float = 0.0, method: str = "greedy", alpha: float = 0.7, evidence: str = "max",
    absent: float = float("-inf"), tie: str = "keep", fan_in: int = 64, arrangement: str = "linear", linkage: str = "average",
) -> DataFrame:
    """answer_rank, answer_score, group_rank, members, size: the r best answers of k groups.

    nodes: group_id, size; pairs: a, b, score. A pair without a score keeps its two items apart unless ``absent`` is
    finite. The k-th group weighs the floor or more, and no more than k segments that fit into the components. evidence:
    max or gibbs; summed evidence is only exact on one component (see segments).
    """
    if evidence not in ("max", "gibbs"):
        raise ValueError("evidence is 'max' or 'gibbs'; see segments for sums on one component")
    spark = nodes.sparkSession
    named, inside = (stored(x, "answers") for x in with_components(pairs, nodes))
    # K segments of a cut's weight must fit into the components: a bound on cuts from the k heaviest components.
    heads = named.groupBy("component").agg(F.sum("size").alias("w")).orderBy(F.col("w").desc()).limit(k).collect()
    fits = sorted((h.w / j for h in heads for j in range(1, k + 1)), reverse=True)
    least = named.where("size > 0").agg(F.min("size")).first()[0]
    count = max(1, named.select("component").distinct().count())

    def look(spans: list[Span]) -> list[list[tuple[float, str]]]:
        shares = min(SHARES, len(spans))
        tables = per_component(named, inside, _tables(k, r, spans, method, alpha, evidence, tie, linkage, arrangement, shares), _TABLE, absent, shares=shares)
        left = count
        while True:
            left = -(-left // fan_in)
            tables = tables.withColumn("to", F.pmod(F.xxhash64("bucket"), F.lit(left))).groupBy("span", "to").applyInPandas(_merger(k, r), _TABLE)
            if left == 1:
                break
        out: list[list] = [[] for _ in spans]
        for row in tables.where(F.col("k") == k).where("mark = 1").collect():
            out[row.span].append((row.value, row.answer))
        return [sorted(x, key=lambda y: (-y[0], y[1]))[:r] for x in out]

    found = []
    if least is not None and len(fits) >= k:
        low, high = round(max(floor * (1 - 1e-9), least), 6), round(fits[k - 1] + 1e-6, 6)
        # Spans of one ratio to begin with.
        ends = [low] + [round(low * (high / low) ** (i / 8), 6) for i in range(1, 8)] + [high] if high > low else [low, low]
        spans = [(a if i == 0 else round(a + 1e-6, 6), b) for i, (a, b) in enumerate(zip(ends, ends[1:], strict=False))]
        found = _Search(look, r).run(spans)
    rows = []
    for rank, (value, answer) in enumerate(found, 1):
        groups = sorted(json.loads(answer), key=lambda g: (-g[0], g[1]))
        rows += [(rank, value, n, g[1], g[0]) for n, g in enumerate(groups, 1)]
    return spark.createDataFrame(rows, "answer_rank int, answer_score double, group_rank int, members array<bigint>, size double")


def frontier_answers(nodes: DataFrame, pairs: DataFrame, k: int, r: int = 1, linkage: str = "average", absent: float = 0.0) -> DataFrame:
    """component, answer_rank, answer_score, answer: each component's r best frontiers of k groups in its hierarchy."""
    named, inside = with_components(pairs, nodes)

    def run(component, ids, sizes, p):
        clean = np.where(np.isneginf(p), 0, p)
        lost = np.minimum(clean, 0).sum(axis=1)

        def score(items):
            block = p[np.ix_(items, items)]
            return float(block.sum() - lost[items].sum()) if np.isfinite(block).all() else -np.inf

        best = hierarchy.best_frontiers(hierarchy.hierarchy(p, linkage), score, sizes, k, r)
        return [(component, n, v, json.dumps([[int(ids[i]) for i in g] for g in a])) for n, (v, a) in enumerate(best, 1)]

    return per_component(named, inside, run, "component long, answer_rank int, answer_score double, answer string", absent)
