"""Signed scores of pairs, and scores of groupings made of them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from noisyrank.operators.blocks import block_counts, block_group_sums, block_pairs
from noisyrank.operators.rules import Rule

Features = dict[str, Callable]


def pair_features(pairs: DataFrame, rows: DataFrame, features: Features, id_col: str = "group_id") -> DataFrame:
    """(a, b, <features>) of pairs (src, dst): each feature is a function of the two rows' field getters."""
    left = rows.select(F.col(id_col).alias("src"), F.col("rep").alias("l"))
    right = rows.select(F.col(id_col).alias("dst"), F.col("rep").alias("r"))
    met = pairs.join(left, "src").join(right, "dst")
    get = lambda side: lambda f: F.col(side).getField(f)
    return met.select(F.col("src").alias("a"), F.col("dst").alias("b"), *[fn(get("l"), get("r")).cast("double").alias(n) for n, fn in features.items()])


class PairScorer:
    """Adds ``score`` to pairs with features: above 0 for duplicates, below for others."""

    features: Features

    def score(self, featured: DataFrame) -> DataFrame:
        return featured.select("a", "b", self.column().alias("score"))

    def column(self) -> Column:
        raise NotImplementedError

    def used(self) -> Features:
        return self.features

    def of(self, pairs: DataFrame, rows: DataFrame, id_col: str = "group_id") -> DataFrame:
        return self.score(pair_features(pairs, rows, self.features, id_col))

    def of_rule(self, rule: Rule, rows: DataFrame, id_col: str = "group_id") -> DataFrame:
        """(a, b, score) of the rule's pairs. Pairs made block by block are scored where they are made, with the fields that the score reads."""
        if rule.block is None:
            return self.of(rule.pairs(rows, id_col), rows, id_col)
        fields: list[str] = []

        def get(side: str):
            def one(f: str) -> Column:
                if f not in fields:
                    fields.append(f)
                return F.col(side).getField(f)

            return one

        features = [fn(get("l"), get("r")).cast("double").alias(n) for n, fn in self.used().items()]
        met = block_pairs(rows, rule.block, id_col, tuple(fields))
        return self.score(met.select(F.col("src").alias("a"), F.col("dst").alias("b"), *features))


@dataclass
class WeightedScorer(PairScorer):
    """A hand-weighted sum of features and a bias."""

    features: Features
    weights: dict[str, float]
    bias: float = 0.0

    def used(self) -> Features:
        return {n: self.features[n] for n in self.weights}

    def by_share(self, feature: str, places: int) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
        """The score, rounded as Spark rounds it, by the shared tokens and the smaller row's, for a scorer that only weighs that share."""
        if set(self.weights) != {feature}:
            raise ValueError(f"the score reads other features than {feature}")
        weight, known = float(self.weights[feature]), np.zeros((0, 0))

        def one(shared: int, least: int) -> float:
            score = Decimal(repr(float(self.bias) + shared / least * weight))
            return float(score.quantize(Decimal(1).scaleb(-places), ROUND_HALF_UP))

        def score(shared: np.ndarray, least: np.ndarray) -> np.ndarray:
            nonlocal known
            most = int(np.max(least, initial=0))
            if most >= len(known):
                known = np.array([[one(s, n) if s <= n and n else 0.0 for n in range(most + 1)] for s in range(most + 1)])
            return known[np.minimum(shared, least).astype(np.int64), least.astype(np.int64)]

        return score

    def column(self) -> Column:
        out = F.lit(float(self.bias))
        for name, w in self.weights.items():
            out = out + F.col(name) * float(w)
        return out


@dataclass
class BinaryScorer(PairScorer):
    """+1 where a criterion over the features holds, else -1."""

    features: Features
    criterion: str

    def column(self) -> Column:
        return F.when(F.expr(self.criterion), 1.0).otherwise(-1.0)


def _fit(estimator, labelled: DataFrame, names: list[str]):
    from pyspark.ml.feature import VectorAssembler

    return estimator.fit(VectorAssembler(inputCols=names, outputCol="features").transform(labelled.withColumn("label", F.col("label").cast("double"))))


@dataclass
class LogisticScorer(WeightedScorer):
    """Log-odds of a logistic regression over the features."""

    @classmethod
    def fit(cls, features: Features, labelled: DataFrame, ridge: float = 0.001) -> LogisticScorer:
        """labelled: feature columns and label (1 for duplicates)."""
        from pyspark.ml.classification import LogisticRegression

        names = list(features)
        model = _fit(LogisticRegression(regParam=ridge, maxIter=50), labelled, names)
        return cls(features, dict(zip(names, map(float, model.coefficients), strict=True)), float(model.intercept))


@dataclass
class SvmScorer(WeightedScorer):
    """Margin of a linear SVM over the features."""

    @classmethod
    def fit(cls, features: Features, labelled: DataFrame, ridge: float = 0.01) -> SvmScorer:
        from pyspark.ml.classification import LinearSVC

        names = list(features)
        model = _fit(LinearSVC(regParam=ridge, maxIter=50), labelled, names)
        return cls(features, dict(zip(names, map(float, model.coefficients), strict=True)), float(model.intercept))


def split_by_group(rows: DataFrame, entity: str = "entity", share: float = 0.5, seed: str = "split") -> DataFrame:
    """rows with train: whole entities fall on one side, by their hash."""
    part = F.conv(F.substring(F.md5(F.concat(F.lit(seed), F.col(entity).cast("string"))), 1, 8), 16, 10).cast("double") / float(1 << 32)
    return rows.withColumn("train", part < share)


def group_pair_scores(pairs: DataFrame, membership: DataFrame) -> DataFrame:
    """Scores of group pairs as sums over member pairs; pairs within a group are left out."""
    a = membership.select(F.col("record_id").alias("a"), F.col("group_id").alias("ga"))
    b = membership.select(F.col("record_id").alias("b"), F.col("group_id").alias("gb"))
    met = pairs.join(a, "a").join(b, "b").where("ga <> gb")
    return met.groupBy(F.least("ga", "gb").alias("a"), F.greatest("ga", "gb").alias("b")).agg(F.sum("score").alias("score"))


def representative_pair_scores(pairs: DataFrame, groups: DataFrame) -> DataFrame:
    """An estimate of the same: the representatives' score times the member pairs there are."""
    a = groups.select(F.col("group_id").alias("a"), F.col("n_members").alias("na"))
    b = groups.select(F.col("group_id").alias("b"), F.col("n_members").alias("nb"))
    return pairs.join(a, "a").join(b, "b").select("a", "b", (F.col("score") * F.col("na") * F.col("nb")).alias("score"))


def _grouped(pairs: DataFrame, grouping: DataFrame) -> DataFrame:
    a = grouping.select(F.col("record_id").alias("a"), F.col("group_id").alias("ga"))
    b = grouping.select(F.col("record_id").alias("b"), F.col("group_id").alias("gb"))
    return pairs.join(a, "a").join(b, "b")


def group_scores(pairs: DataFrame, grouping: DataFrame, cohesion: str = "sum") -> DataFrame:
    """(group_id, score): positive pairs inside less negative pairs that leave it, each pair seen from both ends.

    cohesion 'min' takes the least positive pair inside for all of them. Groups without any pair score 0.
    """
    met = _grouped(pairs, grouping)
    inside = met.where("ga = gb and score > 0").groupBy(F.col("ga").alias("group_id")).agg((F.sum("score") * 2 if cohesion == "sum" else F.min("score")).alias("inside"))
    cross = met.where("ga <> gb and score < 0")
    leaving = cross.select(F.col("ga").alias("group_id"), "score").unionByName(cross.select(F.col("gb").alias("group_id"), "score")).groupBy("group_id").agg(F.sum("score").alias("leaving"))
    zero = F.lit(0)  # scores may be decimals, whose sums don't depend on their order
    return grouping.select("group_id").distinct().join(inside, "group_id", "left").join(leaving, "group_id", "left").select("group_id", (F.coalesce("inside", zero) - F.coalesce("leaving", zero)).alias("score"))


def group_scores_by_block(rule: Rule, rows: DataFrame, grouping: DataFrame, scorer: WeightedScorer, feature: str, places: int, cohesion: str = "sum") -> DataFrame:
    """The same, as decimals, for the pairs of a rule that is counted block by block, scored by the share of the smaller row's tokens: no pair is made."""
    score, unit = scorer.by_share(feature, places), 10**places

    def whole(shared: np.ndarray, least: np.ndarray) -> np.ndarray:
        return np.rint(score(shared, least) * unit).astype(np.int64)

    sums = block_group_sums(rows, rule.block, "group_id", grouping, whole)
    inside = F.col("inside") * 2 if cohesion == "sum" else F.coalesce("least", F.lit(0))
    total = F.coalesce(inside - F.col("leaving"), F.lit(0)).cast("decimal(20,0)") * F.lit(Decimal(1).scaleb(-places))
    return grouping.select("group_id").distinct().join(sums, "group_id", "left").select("group_id", total.alias("score"))


def correlation_score(pairs: DataFrame, grouping: DataFrame) -> DataFrame:
    """One row: the agreement of a grouping with the signed pairs, every pair counted from both ends."""
    met = _grouped(pairs, grouping)
    agree = F.when((F.col("ga") == F.col("gb")) & (F.col("score") > 0), F.col("score")).when((F.col("ga") != F.col("gb")) & (F.col("score") < 0), -F.col("score")).otherwise(0.0)
    return met.agg((F.coalesce(F.sum(agree), F.lit(0.0)) * 2).alias("score"))


def correlation_score_by_block(rule: Rule, rows: DataFrame, grouping: DataFrame, scorer: WeightedScorer, feature: str, places: int) -> DataFrame:
    """The same for the pairs of a rule that is counted block by block, scored by the share of the smaller row's tokens: pairs are counted, not made."""
    scored = _counted_scores(rule, rows, grouping, scorer, feature, places)
    agree = F.when(F.col("same") & (F.col("score") > 0), F.col("score")).when(~F.col("same") & (F.col("score") < 0), -F.col("score")).otherwise(0.0)
    return scored.agg((F.coalesce(F.sum(agree * F.col("n")), F.lit(0.0)) * 2).alias("score"))


def _counted_scores(rule: Rule, rows: DataFrame, grouping: DataFrame, scorer: WeightedScorer, feature: str, places: int) -> DataFrame:
    counted = block_counts(rows, rule.block, "group_id", grouping).withColumn(feature, F.col("shared") / F.col("least"))
    return counted.select("same", "n", F.round(scorer.column(), places).alias("score"))


def disagreements_by_block(rule: Rule, rows: DataFrame, grouping: DataFrame, scorer: WeightedScorer, feature: str, places: int) -> DataFrame:
    """Disagreements of a grouping with the pairs of a rule that is counted block by block, scored by the share of the smaller row's tokens: pairs are counted, not made."""
    wrong = (F.col("same") & (F.col("score") < 0)) | (~F.col("same") & (F.col("score") > 0))
    return _counted_scores(rule, rows, grouping, scorer, feature, places).agg(F.coalesce(F.sum(F.when(wrong, F.col("n")).otherwise(0)), F.lit(0)).alias("violations"))


def disagreements(pairs: DataFrame, grouping: DataFrame) -> DataFrame:
    """One row: negative pairs inside groups and positive pairs across."""
    same = F.col("ga") == F.col("gb")
    return _grouped(pairs, grouping).agg(F.count_if((same & (F.col("score") < 0)) | (~same & (F.col("score") > 0))).alias("violations"))


def to_probabilities(answers: DataFrame, temperature: float = 1.0, score: str = "answer_score", key: str = "answer_rank") -> DataFrame:
    """answers with probability: exponential weights of the distinct answers' scores, normalised over them."""
    one = answers.groupBy(key).agg(F.first(score).alias("s"))
    top = one.withColumn("e", F.exp((F.col("s") - F.max("s").over(W.partitionBy())) / temperature))
    p = top.select(key, (F.col("e") / F.sum("e").over(W.partitionBy())).alias("probability"))
    return answers.join(F.broadcast(p), key)
