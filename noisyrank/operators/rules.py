"""Rules over pairs of rows, compiled to equi-joins.

A rule gives each row keys and can only hold for rows that share one; ``verify`` decides on such a pair. Keys may
differ by side: a probe row offers few, a build row all of them (a prefix filter), and then the probe is the row of
lesser rank. Only ids, ranks and hashes of keys are joined; fields, which are read from the struct column ``rep``, are
fetched for the distinct pairs and verified there. A rule that its keys decide alone moves no field at all: a pair that
shares several keys is taken at the least of them, so no distinct is needed. A rule that asks for equal fields and shared
tokens joins nothing: its ``block`` says how its pairs are counted block by block.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from noisyrank.functions.similarity import common_fraction, jaccard, overlap, overlap_small, shared_jaccard, shared_share
from noisyrank.operators.blocks import Block, block_links, block_pairs

Get = Callable[[str], Column]


@dataclass(frozen=True)
class Rule:
    """name; keys of a row; verify(left, right); build keys and rank of a row for prefix-filtered rules.

    need: how many build keys a pair shares at least, by the lesser of its ranks; never falling.
    block: the same rule as equal fields and a count of shared tokens, if it is one.
    """

    name: str
    keys: Callable[[Get], Column]
    verify: Callable[[Get, Get], Column] | None = None
    build_keys: Callable[[Get], Column] | None = None
    rank: Callable[[Get], Column] | None = None
    key_only: bool = False
    need: Callable[[Column], Column] | None = None
    block: Block | None = None

    def holds(self, left: Get, right: Get) -> Column:
        """The rule on a given pair, whatever its keys."""
        shared = F.arrays_overlap(self.keys(left), (self.build_keys or self.keys)(right))
        if self.build_keys:
            shared = shared | F.arrays_overlap(self.build_keys(left), self.keys(right))
        return shared if self.verify is None else shared & self.verify(left, right)

    def pairs(self, rows: DataFrame, id_col: str = "group_id", probe: DataFrame | None = None) -> DataFrame:
        """(src, dst), src < dst: pairs for which the rule holds. With probe, pairs of a probe row and a row, as (probe_id, peer_id)."""
        if self.block is not None:
            met = block_pairs(rows, self.block, id_col, probe=probe)
            return met if probe is None else met.toDF("probe_id", "peer_id")
        if self.verify is not None:
            return self._verified_pairs(rows, id_col, probe)
        get = lambda f: F.col("rep").getField(f)
        build = self.build_keys or self.keys
        keyed = lambda df, keys: df.select(F.struct(F.col(id_col).alias("id"), keys(get).alias("keys"), self._rank(get).alias("rank")).alias("x"))
        lesser = (F.col("l.rank") < F.col("r.rank")) | ((F.col("l.rank") == F.col("r.rank")) & (F.col("l.id") < F.col("r.id")))
        if probe is None:
            met = self._joined(keyed(rows, self.keys), keyed(rows, build), lesser if self.build_keys else F.col("l.id") < F.col("r.id"))
            return met.select(F.least("l.id", "r.id").alias("src"), F.greatest("l.id", "r.id").alias("dst"))
        # Every probe row against every row: either side may be the one of lesser rank.
        if self.build_keys:
            met = self._joined(keyed(probe, self.keys), keyed(rows, build), lesser)
            met = met.unionByName(self._joined(keyed(probe, build), keyed(rows, self.keys), ~lesser & (F.col("l.id") != F.col("r.id"))))
        else:
            met = self._joined(keyed(probe, self.keys), keyed(rows, build), F.col("l.id") != F.col("r.id"))
        return met.select(F.col("l.id").alias("probe_id"), F.col("r.id").alias("peer_id"))

    def links(self, rows: DataFrame, id_col: str = "group_id") -> DataFrame:
        """(src, dst), src < dst: links whose components are those of the pairs. Of a rule that is counted block by block no pair is made."""
        return self.pairs(rows, id_col) if self.block is None else block_links(rows, self.block, id_col)

    def _verified_pairs(self, rows: DataFrame, id_col: str, probe: DataFrame | None) -> DataFrame:
        of = lambda f: F.col("rep").getField(f)
        build = self.build_keys or self.keys

        def keyed(df: DataFrame, keys, side: str) -> DataFrame:
            both = F.explode(F.transform(keys(of), lambda k: F.struct(F.xxhash64(k).alias("key"), F.hash(k).alias("more"))))
            return df.select(F.col(id_col).alias(side), self._rank(of).alias(f"rank_{side}"), both.alias("k")).select(side, f"rank_{side}", "k.key", "k.more")

        def met(a: DataFrame, b: DataFrame, keys_a, keys_b, once) -> DataFrame:
            return keyed(a, keys_a, "a").join(keyed(b, keys_b, "b"), ["key", "more"]).where(once).select("a", "b").distinct()

        lesser = (F.col("rank_a") < F.col("rank_b")) | ((F.col("rank_a") == F.col("rank_b")) & (F.col("a") < F.col("b")))
        if probe is None:
            found = met(rows, rows, self.keys, build, lesser if self.build_keys else F.col("a") < F.col("b"))
        elif self.build_keys:
            found = met(probe, rows, self.keys, build, lesser).unionByName(met(probe, rows, build, self.keys, ~lesser & (F.col("a") != F.col("b"))))
        else:
            found = met(probe, rows, self.keys, build, F.col("a") != F.col("b"))
        left = (probe if probe is not None else rows).select(F.col(id_col).alias("a"), F.col("rep").alias("l"))
        right = rows.select(F.col(id_col).alias("b"), F.col("rep").alias("r"))
        found = found.join(left, "a").join(right, "b").where(self.verify(lambda f: F.col("l").getField(f), lambda f: F.col("r").getField(f)))
        if probe is not None:
            return found.select(F.col("a").alias("probe_id"), F.col("b").alias("peer_id"))
        return found.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))

    def _rank(self, get: Get) -> Column:
        return self.rank(get) if self.rank else F.lit(0)

    def _joined(self, left: DataFrame, right: DataFrame, once: Column) -> DataFrame:
        a = left.select(F.col("x").alias("l"), F.explode("x.keys").alias("key"))
        b = right.select(F.col("x").alias("r"), F.explode("x.keys").alias("key"))
        met = a.join(b, "key").where(once)
        if not self.key_only or self.build_keys:
            met = met.where(F.col("key") == F.array_min(F.array_intersect("l.keys", "r.keys")))
        return met


def share_of_smaller(t: float, strict: bool = False) -> Callable:
    """For a Block: the share of the smaller row's tokens is above t (at least t unless strict)."""
    return (lambda shared, least: shared / least > t + 1e-9) if strict else (lambda shared, least: shared / least >= t - 1e-9)


class MaybeRule(Rule):
    """A necessary rule: pairs for which it is false are no duplicates."""

    @staticmethod
    def shares_word(tokens: str, at_least: int = 1, name: str | None = None) -> MaybeRule:
        """At least so many shared tokens; rows offer all but at_least - 1 of theirs."""
        keys = lambda g: F.when(F.size(g(tokens)) >= at_least, F.slice(F.array_sort(g(tokens)), 1, F.greatest(F.size(g(tokens)) - (at_least - 1), F.lit(0))))
        return MaybeRule(name or f"shares_{at_least}_{tokens}", keys, lambda a, b: overlap(a(tokens), b(tokens)) >= at_least)

    @staticmethod
    def overlap_small(tokens: str, t: float, strict: bool = True, equal: tuple[str, ...] = (), and_also=None, name: str | None = None, whole: str | None = None) -> MaybeRule:
        """Overlap over the smaller set above t (at least t unless strict), equal fields, and another condition.

        The smaller set must share its floor(t*s)+1 (or ceil(t*s)) tokens with the other one, so it needs to offer no
        more than the rest and one. Any order of tokens is sound; fields are sorted as they come. whole names a field
        with the set's size where ``tokens`` only holds those that some other row has too.
        """
        size = (lambda g: g(whole)) if whole else (lambda g: F.size(g(tokens)))

        def block(g: Get, token: Column) -> Column:
            return F.concat_ws("\x01", *[g(e) for e in equal], token) if equal else token

        def need(s: Column) -> Column:
            return F.floor(s * t + 1e-9).cast("int") + 1 if strict else F.greatest(F.ceil(s * t - 1e-9).cast("int"), F.lit(1))

        def some(g: Get) -> Column:
            return F.transform(F.slice(g(tokens), 1, F.greatest(F.size(g(tokens)) - need(size(g)) + 1, F.lit(0))), lambda w: block(g, w))

        def verify(a: Get, b: Get) -> Column:
            got = shared_share(a(tokens), b(tokens), F.least(size(a), size(b))) if whole else overlap_small(a(tokens), b(tokens))
            ok = (got > t + 1e-9) if strict else (got >= t - 1e-9)
            return ok & and_also(a, b) if and_also else ok

        by_block = Block(lambda g: F.concat_ws("\x01", *[g(e) for e in equal]), tokens, share_of_smaller(t, strict)) if equal and not and_also and not whole else None
        return MaybeRule(name or f"overlap_{tokens}", some, verify, lambda g: F.transform(g(tokens), lambda w: block(g, w)), size, need=need, block=by_block)

    @staticmethod
    def tfidf(tokens: str, weights: str, t: float, name: str | None = None) -> MaybeRule:
        """TF-IDF cosine of at least t; weights is a field with a map of the row's own tokens."""

        def cosine(a: Get, b: Get) -> Column:
            square = lambda words, idf: F.aggregate(words, F.lit(0.0), lambda s, w: s + F.pow(F.try_element_at(idf, w), 2))
            size = F.sqrt(square(F.array_distinct(a(tokens)), a(weights))) * F.sqrt(square(F.array_distinct(b(tokens)), b(weights)))
            return F.when(size > 0, square(F.array_intersect(a(tokens), b(tokens)), a(weights)) / size).otherwise(0.0)

        return MaybeRule(name or f"tfidf_{tokens}", lambda g: F.array_distinct(g(tokens)), lambda a, b: cosine(a, b) >= t)


class SureRule(Rule):
    """A sufficient rule: pairs for which it is true are duplicates."""

    @staticmethod
    def equal(*fields: str, name: str | None = None) -> SureRule:
        """All fields equal and none null."""
        key = lambda g: F.array(F.concat_ws("\x01", *[F.coalesce(g(f).cast("string"), F.lit("\x02")) for f in fields]))
        keys = lambda g: F.when(F.lit(True) & _all_there(g, fields), key(g)).otherwise(F.expr("cast(array() as array<string>)"))
        return SureRule(name or "equal_" + "_".join(fields), keys, key_only=True)

    @staticmethod
    def same_set(tokens: str, name: str | None = None) -> SureRule:
        keys = lambda g: F.when(F.size(g(tokens)) > 0, F.array(F.array_join(F.array_sort(g(tokens)), "\x01"))).otherwise(F.expr("cast(array() as array<string>)"))
        return SureRule(name or f"same_{tokens}", keys, key_only=True)

    @staticmethod
    def jaccard_at_least(tokens: str, t: float, name: str | None = None, whole: str | None = None) -> SureRule:
        """Jaccard of at least t: a set of s tokens needs ceil(t*s) shared ones, so it offers the rest and one.

        whole names a field with the set's size where ``tokens`` only holds those that some other row has too, in an
        order that is the same for all rows.
        """
        def some(g: Get) -> Column:
            s = F.size(g(tokens))
            return F.slice(F.array_sort(g(tokens)), 1, F.when(s > 0, s - F.ceil(s * t - 1e-9).cast("int") + 1).otherwise(0))

        if whole:
            offer = lambda g: F.slice(g(tokens), 1, F.greatest(F.size(g(tokens)) - F.ceil(g(whole) * t - 1e-9).cast("int") + 1, F.lit(0)))
            return SureRule(name or f"jaccard_{tokens}", offer, lambda a, b: shared_jaccard(a(tokens), b(tokens), a(whole), b(whole)) >= t - 1e-9)
        return SureRule(name or f"jaccard_{tokens}", some, lambda a, b: jaccard(a(tokens), b(tokens)) >= t - 1e-9)


def _all_there(g: Get, fields) -> Column:
    out = F.lit(True)
    for f in fields:
        out = out & g(f).isNotNull()
    return out


@dataclass(frozen=True)
class Level:
    """A sufficient and a necessary rule; levels come in order of cost and tightness."""

    sure: Rule
    maybe: Rule
    note: str = field(default="", compare=False)


def check_rules(levels: list[Level], mentions: DataFrame, truth: DataFrame) -> DataFrame:
    """rule, checked, violations on rows whose true entity is known (record_id, entity), by key blocks only.

    A sufficient rule is checked on all pairs that it finds; a necessary one on all pairs of one entity.
    """
    rows = mentions.select(F.col("record_id").alias("group_id"), "rep")
    named = truth.select(F.col("record_id").alias("id"), "entity")
    out = None
    for n, level in enumerate(levels, 1):
        sure = level.sure.pairs(rows)
        a, b = named.select(F.col("id").alias("src"), F.col("entity").alias("ea")), named.select(F.col("id").alias("dst"), F.col("entity").alias("eb"))
        s = sure.join(a, "src").join(b, "dst").agg(F.count("*").alias("checked"), F.count_if(F.col("ea") != F.col("eb")).alias("violations"))
        left = rows.join(named, rows["group_id"] == named["id"]).select("entity", F.struct("group_id", "rep").alias("l"))
        right = left.select("entity", F.col("l").alias("r"))
        same = left.join(right, "entity").where("l.group_id < r.group_id")
        m = same.agg(F.count("*").alias("checked"), F.count_if(~F.coalesce(level.maybe.holds(lambda f: F.col("l.rep").getField(f), lambda f: F.col("r.rep").getField(f)), F.lit(False))).alias("violations"))
        for rule, found in ((level.sure, s), (level.maybe, m)):
            row = found.select(F.lit(f"{n}:{rule.name}").alias("rule"), "checked", "violations")
            out = row if out is None else out.unionByName(row)
    return out


__all__ = ["Rule", "MaybeRule", "SureRule", "Level", "check_rules", "common_fraction"]
