"""Staged reduction for top-K queries: merge, floor, ceilings, drop, level by level."""

from __future__ import annotations

import time
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.operators.ceiling import ceilings, drop_small
from noisyrank.operators.floor import Floor, find_floor
from noisyrank.operators.merge import as_groups, merge_sure
from noisyrank.plans.records import TopKQuery
from noisyrank.plans.scratch import Stored


@dataclass(frozen=True)
class LevelStats:
    """Measures of one level; percentages are of the original records."""

    level: int
    k: int
    start: int
    n: int
    n_pct: float
    m: int
    floor: float
    kept: int
    kept_pct: float
    fold: float
    tightness: float
    seconds: float


@dataclass
class Reduction:
    """Survivors, their membership, per-level measures; finished if the K survivors are the exact answer."""

    groups: DataFrame
    stats: list[LevelStats]
    floors: list[Floor]
    finished: bool
    steps: list[DataFrame] = field(default_factory=list)

    @property
    def floor(self) -> Floor:
        return self.floors[-1]

    def membership(self) -> DataFrame:
        """(record_id, group_id) of all records whose group survives."""
        out = None
        for step in self.steps:
            out = step if out is None else out.withColumnRenamed("group_id", "mid").join(step.select(F.col("record_id").alias("mid"), "group_id"), "mid").select("record_id", "group_id")
        return out.join(self.groups.select("group_id"), "group_id", "left_semi").select("record_id", "group_id")

    def stats_frame(self) -> DataFrame:
        return self.groups.sparkSession.createDataFrame([asdict(s) for s in self.stats], "level int, k int, start long, n long, n_pct double, m long, floor double, kept long, kept_pct double, fold double, tightness double, seconds double")


def reduce_for_topk(mentions: DataFrame, query: TopKQuery, floor_at: float | None = None, merged: tuple[DataFrame, DataFrame] | None = None, key_first: bool = True) -> Reduction:
    """Reduce mentions (record_id, weight, rep) to the groups that may be among the K heaviest entities.

    floor_at fixes the floor (threshold queries). merged: the first level's groups and membership, if they are known:
    they don't depend on K, so a caller with many K passes them. Each level's groups are stored in the shared folder;
    of the data only the heaviest few groups and counters reach the driver.
    """
    groups = as_groups(mentions)
    start = None
    stats, floors, steps = [], [], []
    before = None
    for n, level in enumerate(query.levels, 1):
        began = time.time()
        if n == 1 and merged:
            held, step = merged
        elif query.use_sure:
            out, step = merge_sure(groups, level.sure, query.rep)
            held = Stored(out, "groups").df  # membership is only computed when it is asked for
        else:
            held, step = Stored(groups, "groups").df, groups.select(F.col("group_id").alias("record_id"), "group_id")
        counts = held.agg(F.count("*").alias("n"), F.sum("n_members").alias("records")).first()
        start = start if start is not None else (counts.records or 0)
        if floor_at is not None:
            floor = Floor(0, floor_at, True)
        else:
            floor = find_floor(held, level.maybe, query.k, query.floor)
        if query.use_maybe and floor.M > 0:
            ceiled = ceilings(held, level.maybe, floor.M, query.passes, key_first)
            kept = Stored(held.join(drop_small(ceiled, floor.M, query.tie).select("group_id", "ceiling"), "group_id"), "kept").df
        else:
            kept = held.withColumn("ceiling", F.lit(None).cast("double"))
        left = kept.count()
        pct = lambda x: 100.0 * x / start if start else 0.0
        stats.append(LevelStats(n, query.k, start, counts.n, pct(counts.n), floor.m, floor.M, left, pct(left), (before or start) / left if left else 0.0, floor.m / query.k, time.time() - began))
        floors.append(floor)
        steps.append(step)
        before = left
        groups = kept.select("group_id", "size", "n_members", "rep")
        if left == query.k and floor.guaranteed and floor_at is None:
            return Reduction(kept, stats, floors, True, steps)
    return Reduction(kept, stats, floors, False, steps)
