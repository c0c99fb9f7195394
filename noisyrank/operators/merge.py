"""Merging rows that a sufficient rule says are the same, closed under transitivity."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from noisyrank.operators.components import connected_components
from noisyrank.operators.rules import Rule


def as_groups(mentions: DataFrame) -> DataFrame:
    """Mentions as groups of one: group_id, size, n_members, rep."""
    return mentions.select(F.col("record_id").alias("group_id"), F.col("weight").cast("double").alias("size"), F.lit(1).cast("long").alias("n_members"), "rep")


def spanning_edges(batches):
    """Edges of a partition that join two sets not joined there before."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        root.setdefault(x, x)
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for batch in batches:
        keep = np.zeros(batch.num_rows, bool)
        for i, (a, b) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
            a, b = find(a), find(b)
            if a != b:
                root[max(a, b)] = min(a, b)
                keep[i] = True
        if len(root) > 2_000_000:
            root.clear()  # forgetting only lets more edges through
        yield batch.filter(pa.array(keep))


def _collapse(named: DataFrame, rep: str) -> DataFrame:
    """named: groups with the column to (the group that each joins)."""
    aggs = [F.sum("size").alias("size"), F.sum("n_members").alias("n_members")]
    if rep == "central":
        chosen = F.max_by("rep", F.struct("central", "size", (-F.col("group_id")).alias("low"))).alias("rep")
    elif rep == "any":
        chosen = F.min_by("rep", "group_id").alias("rep")
    else:
        chosen = F.max_by("rep", F.struct("size", (-F.col("group_id")).alias("low"))).alias("rep")
    return named.groupBy("to").agg(*aggs, chosen).select(F.col("to").alias("group_id"), "size", "n_members", "rep")


def _key_stars(groups: DataFrame, sure: Rule) -> DataFrame:
    """(src, dst): each row with the least row of each of its keys; for rules that keys alone decide."""
    keyed = groups.select("group_id", F.explode(sure.keys(lambda f: F.col("rep").getField(f))).alias("key"))
    least = keyed.groupBy("key").agg(F.min("group_id").alias("src"))
    return keyed.join(least, "key").where("src <> group_id").select("src", F.col("group_id").alias("dst")).distinct()


def merge_sure(groups: DataFrame, sure: Rule, rep: str = "heaviest", local_union: bool = True, central_by=None, sample: int = 50) -> tuple[DataFrame, DataFrame]:
    """Merged groups, and membership (record_id = old group_id, group_id): the least id names a merged group.

    rep: any row represents a group; 'heaviest' and 'any' are decided by the aggregate, 'central' is the row of highest
    summed ``central_by(left, right)`` to at most ``sample`` rows of its group. A rule of one deciding key per row is one
    aggregation; of several deciding keys, stars around the least row of each; other rules link pairs, of which each
    partition first keeps a spanning part.
    """
    if sure.key_only:
        # Rows without a key stay alone: their own id is their key.
        key = F.get(sure.keys(lambda f: F.col("rep").getField(f)), F.lit(0))
        marked = groups.withColumn("key", F.coalesce(F.concat(F.lit("k"), key), F.concat(F.lit("i"), F.col("group_id").cast("string"))))
        if rep != "central":
            low = F.struct("size", (-F.col("group_id")).alias("low"))
            chosen = F.min_by("rep", "group_id") if rep == "any" else F.max_by("rep", low)
            merged = marked.groupBy("key").agg(F.min("group_id").alias("group_id"), F.sum("size").alias("size"), F.sum("n_members").alias("n_members"), chosen.alias("rep"))
            membership = marked.select(F.col("group_id").alias("record_id"), "key").join(merged.select("key", "group_id"), "key").select("record_id", "group_id")
            return merged.drop("key"), membership
        named = marked.join(marked.groupBy("key").agg(F.min("group_id").alias("to")), "key").drop("key")
    else:
        edges = _key_stars(groups, sure) if sure.verify is None and not sure.build_keys else sure.links(groups)
        if local_union:
            edges = edges.mapInArrow(spanning_edges, "src long, dst long")
        of = connected_components(edges).select(F.col("node").alias("group_id"), F.col("root").alias("to"))
        named = groups.join(of, "group_id", "left").withColumn("to", F.coalesce("to", "group_id"))
    if rep == "central":
        few = named.withColumn("nth", F.row_number().over(W.partitionBy("to").orderBy(F.xxhash64("group_id"), "group_id"))).where(F.col("nth") <= sample).select("to", F.struct("group_id", "rep").alias("r"))
        left = named.select("to", F.struct("group_id", "rep").alias("l"))
        like = central_by(lambda f: F.col("l.rep").getField(f), lambda f: F.col("r.rep").getField(f))
        summed = left.join(few, "to").where("l.group_id <> r.group_id").groupBy(F.col("l.group_id").alias("group_id")).agg(F.sum(like).alias("central"))
        named = named.join(summed, "group_id", "left").withColumn("central", F.coalesce("central", F.lit(0.0)))
    return _collapse(named, rep), named.select(F.col("group_id").alias("record_id"), F.col("to").alias("group_id"))


def equal_parts(rows: DataFrame, fields: tuple[str, ...], more: tuple[str, ...] = ()) -> DataFrame:
    """record_id (the least), weight, n, the fields, more, and group_id: rows of equal fields, none of them null, and equal ``more``, taken together.

    group_id is what merge_sure names their group by a rule that these fields are equal. Sums alone are kept per part,
    so equal rows meet before they are shuffled.
    """
    alone = F.when(F.greatest(*[F.col(f).isNull() for f in fields]), F.col("record_id")).alias("alone")
    keyed = rows.select(F.col("record_id").cast("long").alias("record_id"), F.col("weight").cast("double").alias("weight"), *fields, *more, alone)
    keys = [*fields, "alone"]
    parts = keyed.groupBy(*keys, *more).agg(F.min("record_id").alias("record_id"), F.sum("weight").alias("weight"), F.count("*").alias("n"))
    parts = parts.withColumn("group_id", F.min("record_id").over(W.partitionBy(*keys))) if more else parts.withColumn("group_id", F.col("record_id"))
    return parts.drop("alone")


def merge_parts(parts: DataFrame, fields: tuple[str, ...]) -> DataFrame:
    """Groups of parts; rep is a struct of the fields."""
    merged = parts.groupBy("group_id", *fields).agg(F.sum("weight").alias("size"), F.sum("n").alias("n_members"))
    return merged.select("group_id", "size", "n_members", F.struct(*fields).alias("rep"))


def rank_groups(groups: DataFrame, m: int) -> DataFrame:
    """The m heaviest groups with their rank; ties to the smaller id."""
    heads = groups.orderBy(F.col("size").desc(), "group_id").limit(m)
    return heads.withColumn("rank", F.row_number().over(W.orderBy(F.col("size").desc(), "group_id")))
