"""Languages of a document as a mixture: how much of it each language wrote.

Every word is the work of one language of an unknown mixture; its likelihood under a language is that of its letter
n-grams. Expectation-maximisation over a document's words gives the mixture's proportions. Which languages are in it
is a choice among nested sets, by log-likelihood less a charge for each language. The n-gram tables are learned from a
bounded sample of labelled documents; prediction reads whole texts of all documents.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from noisyrank.llm.text import documents

ORDERS, BUCKETS, ALPHA = (1, 2, 3), 1 << 18, 0.1
TRAIN_PER_LANGUAGE = 600
ROUNDS, CHARGE, PART_CHARS, CACHE = 12, 3.0, 2_000_000, 300_000
_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str | None) -> list[str]:
    """Lower-cased runs of letters; none if the text holds no letter."""
    words = _WORD.findall((text or "").lower())
    return words if any(map(str.isalpha, words)) or any(c.isalpha() for w in words for c in w) else []


def grams(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of each n-gram of the words, with a mark at either end, and the position of its word."""
    flat = np.frombuffer(" ".join(["", *words, ""]).encode("utf-32-le"), "<u4").astype(np.uint64)
    owner = np.cumsum(flat == 32) - 1
    out, own = [], []
    for n in ORDERS:
        if len(flat) < n:
            continue
        code = np.full(len(flat) - n + 1, n, np.uint64)
        inside = np.ones(len(code), bool)
        for i in range(n):
            part = flat[i : len(flat) - n + 1 + i]
            code = code * np.uint64(0x9E3779B97F4A7C15) + part
            if 0 < i < n - 1 or n == 1:
                inside &= part != 32
        code ^= code >> np.uint64(29)
        code *= np.uint64(0xBF58476D1CE4E5B9)
        out.append((code >> np.uint64(46))[inside].astype(np.int64) % BUCKETS)
        own.append(owner[: len(code)][inside])
    return np.concatenate(out), np.concatenate(own)


def count_grams(samples) -> dict[str, np.ndarray]:
    """Bucket counts by language of (language, text) pairs."""
    counts: dict[str, np.ndarray] = {}
    for lang, text in samples:
        of = counts.setdefault(lang, np.zeros(BUCKETS))
        if words := words_of(text):
            of += np.bincount(grams(words)[0], minlength=BUCKETS)
    return counts


class LanguageModel:
    """Log-probabilities of n-gram buckets, a column per language."""

    def __init__(self, languages: list[str], table: np.ndarray):
        self.languages, self.table = languages, table

    @classmethod
    def of_counts(cls, counts: dict[str, np.ndarray]) -> LanguageModel:
        languages = sorted(counts)
        table = np.stack([counts[lang] for lang in languages], axis=1) + ALPHA if languages else np.ones((BUCKETS, 1))
        return cls(languages, np.log(table / table.sum(axis=0)).astype(np.float32))

    @classmethod
    def learn(cls, samples) -> LanguageModel:
        return cls.of_counts(count_grams(samples))

    def of_words(self, words: list[str]) -> np.ndarray:
        """Log-likelihood of each word under each language, summed over its n-grams."""
        code, owner = grams(words)
        total = np.zeros((len(words), self.table.shape[1]))
        starts = np.argsort(owner, kind="stable")
        sums = np.add.reduceat(self.table[code[starts]], np.flatnonzero(np.r_[True, np.diff(owner[starts]) > 0]), axis=0)
        there = np.unique(owner[starts])
        good = (there >= 0) & (there < len(words))
        total[there[good]] = sums[good]
        return total


def fit_mixtures(likely: np.ndarray, weights: np.ndarray, starts: np.ndarray, allowed: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """Proportions of each document's languages, and its log-likelihood, by expectation-maximisation.

    likely: likelihoods, a row per distinct word of a document; weights: its count; starts: first row of each document;
    allowed: per document, the languages that may take part.
    """
    sizes = np.diff(np.r_[starts, len(likely)])
    total = np.add.reduceat(weights, starts)
    share = allowed / allowed.sum(axis=1, keepdims=True)
    for _ in range(rounds):
        part = likely * np.repeat(share, sizes, axis=0)
        part *= (weights / np.maximum(part.sum(axis=1), 1e-300))[:, None]
        share = np.add.reduceat(part, starts, axis=0) / total[:, None]
    mixed = np.maximum((likely * np.repeat(share, sizes, axis=0)).sum(axis=1), 1e-300)
    return share, np.add.reduceat(weights * np.log(mixed), starts)


def choose_languages(likely: np.ndarray, weights: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Proportions under the best of the nested sets of each document's most likely languages."""
    full = np.ones((len(starts), likely.shape[1]))
    share, fit = fit_mixtures(likely, weights, starts, full)
    sizes = np.diff(np.r_[starts, len(likely)])
    order = np.argsort(-share, axis=1, kind="stable")
    charge = CHARGE * np.log(np.maximum(np.add.reduceat(weights, starts), 2)) / 2
    best, value = share, fit - charge * likely.shape[1]
    for count in range(1, likely.shape[1]):
        allowed = np.zeros_like(full)
        np.put_along_axis(allowed, order[:, :count], 1.0, axis=1)
        if count == 1:
            mine, got = allowed, np.add.reduceat(weights * np.log(np.maximum((likely * np.repeat(allowed, sizes, axis=0)).sum(axis=1), 1e-300)), starts)
        else:
            # A document that one language explains with next to nothing left has no use for larger sets.
            open_ = np.flatnonzero(share.max(axis=1) < 0.999)
            if not len(open_):
                break
            rows = np.repeat(np.isin(np.arange(len(starts)), open_), sizes)
            mine, got = np.zeros_like(share), np.full(len(starts), -np.inf)
            mine[open_], got[open_] = fit_mixtures(likely[rows], weights[rows], np.r_[0, np.cumsum(sizes[open_])[:-1]], allowed[open_])
        better = got - charge * count > value
        best, value = np.where(better[:, None], mine, best), np.where(better, got - charge * count, value)
    return best


class _Numbers(dict):
    def __missing__(self, word: str) -> int:
        number = self[word] = len(self)
        return number


class Predictor:
    """Language and score of texts, with a bounded store of the words seen."""

    def __init__(self, model: LanguageModel):
        self.model = model
        self._forget()

    def _forget(self) -> None:
        self.numbers, self.likely = _Numbers(), np.zeros((0, max(1, len(self.model.languages))), np.float32)

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        names, scores = ["und"] * len(texts), [0.0] * len(texts)
        if not self.model.languages:
            return names, scores
        if len(self.numbers) > CACHE:
            self._forget()
        known, where, counts = len(self.numbers), [], []
        for i, text in enumerate(texts):
            if words := words_of(text):
                tally = Counter(map(self.numbers.__getitem__, words))
                where.append(i)
                counts.append((np.fromiter(tally.keys(), np.int64, len(tally)), np.fromiter(tally.values(), np.float64, len(tally))))
        if not where:
            return names, scores
        if len(self.numbers) > known:
            new = list(self.numbers)[known:]
            logs = self.model.of_words(new)
            self.likely = np.concatenate([self.likely, np.exp(logs - logs.max(axis=1, keepdims=True)).astype(np.float32)])
        starts = np.r_[0, np.cumsum([len(c) for c, _ in counts])[:-1]]
        share = choose_languages(self.likely[np.concatenate([c for c, _ in counts])].astype(np.float64), np.concatenate([w for _, w in counts]), starts)
        for i, top, value in zip(where, share.argmax(axis=1).tolist(), share.max(axis=1).tolist(), strict=True):
            names[i], scores[i] = self.model.languages[top], min(1.0, max(0.0, value))
        return names, scores


def _predictions(model: LanguageModel):
    def run(batches):
        predictor = Predictor(model)
        for batch in batches:
            texts, at = batch.column(1), 0
            while at < batch.num_rows:
                part, chars, first = [], 0, at
                while at < batch.num_rows and chars < PART_CHARS:
                    part.append(texts[at].as_py())
                    chars += len(part[-1] or "")
                    at += 1
                names, scores = predictor.predict(part)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, at - first), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return run


def held_out(doc_id):
    """Whether a document is never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(True))


def _counter(batches):
    counts: dict[str, np.ndarray] = {}
    for batch in batches:
        for lang, of in count_grams((a.as_py(), b.as_py()) for a, b in zip(batch.column(0), batch.column(1), strict=True)).items():
            counts[lang] = counts.get(lang, 0) + of
    for lang, of in counts.items():
        at = np.flatnonzero(of)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * (len(at) + 1)), pa.array(np.r_[0, at]), pa.array(np.r_[0.0, of[at]])], names=["lang", "bucket", "n"])


def training_ids(docs: DataFrame, per_language: int) -> DataFrame:
    """Ids of at most per_language documents of each language, those of the smallest id hashes.

    Languages are counted first. Only ids of a hash below each language's cut, four times what is wanted on average,
    are ranked, so a language with most of the rows brings no more of them to its task than any other.
    """
    labelled = docs.where(F.col("lang").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", "lang")
    of = labelled.groupBy("lang").agg(F.count("*").alias("n"))
    share = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30)
    few = labelled.join(F.broadcast(of), "lang").where(share * F.col("n") <= 4.0 * per_language + 64)
    order = W.partitionBy("lang").orderBy(share, F.xxhash64("doc_id"), "doc_id")
    return few.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= per_language).select("doc_id").distinct()


def learn(docs: DataFrame, per_language: int = TRAIN_PER_LANGUAGE) -> LanguageModel:
    """A model from the whole texts of per_language documents of each language at most; every other document is only predicted.

    Ids are chosen before any text is read and broadcast to the texts, as there are at most per_language of them for
    each language, and a column of the model's table for each language is in every worker anyway. Texts are counted
    where they are, and no more than the table of buckets and languages reaches the driver.
    """
    sample = docs.where(F.col("lang").isNotNull()).select("doc_id", "lang", "text").join(F.broadcast(training_ids(docs, per_language)), "doc_id", "left_semi").select("lang", "text")
    summed = sample.mapInArrow(_counter, "lang string, bucket long, n double").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    counts: dict[str, np.ndarray] = {}
    for r in summed.collect():
        counts.setdefault(r.lang, np.zeros(BUCKETS))[r.bucket] = r.n
    return LanguageModel.of_counts(counts)


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """One row per row of docs (doc_id, text): doc_id, held_out, lang_pred, score.

    A null text or one without letters is ``und`` with score 0, as is everything if nothing was learned. Score is the
    share of the text that the predicted language wrote. Null ids count as held out. Rows are independent.
    """
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return src.mapInArrow(_predictions(model), "doc_id long, lang_pred string, score double").select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op8_language_id(spark, sf_dir):
    docs = documents(spark, sf_dir)
    return identify(docs, learn(docs))
