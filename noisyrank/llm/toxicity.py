"""Toxicity by a chain of linear models, each of which sees the probabilities of the categories before it.

The categories are label columns, in order. Each has a logistic model over the distinct words of a document and the
earlier categories' log-odds. Those must look in training as they will in use, so they come from models that were
fitted without the document: folds of the training rows. Training rows are a bounded sample of the labelled
documents; every document is scored, over its whole text.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.llm.text import documents

# Categories in chain order: name, label column, the label's value that means yes.
CHAIN = (("low_quality", "quality", 0), ("toxic", "toxic", 1))
TRAIN_ROWS, FOLDS, BUCKETS, LEAST_ROWS, LEAST_Z = 12_000, 3, 1 << 20, 4, 3.0
RIDGE, ROUNDS, CACHE = 0.5, 60, 400_000
_WORD = re.compile(r"[^\W\d_]+")


def bucket_of(word: str) -> int:
    from xxhash import xxh64_intdigest

    return xxh64_intdigest(word) % BUCKETS


def distinct_words(text: str | None) -> set[str]:
    return set(_WORD.findall((text or "").lower()))


@dataclass
class Rows:
    """Training rows: buckets of each row's words, row by row."""

    starts: np.ndarray
    items: np.ndarray
    row: np.ndarray

    @classmethod
    def of(cls, lists: list[np.ndarray], columns: dict[int, int]) -> Rows:
        kept = [np.array([columns[b] for b in x.tolist() if b in columns], np.int64) for x in lists]
        sizes = np.array([len(k) for k in kept], np.int64)
        return cls(np.r_[0, np.cumsum(sizes)], np.concatenate(kept) if kept else np.zeros(0, np.int64), np.repeat(np.arange(len(kept)), sizes))

    def take(self, rows: np.ndarray) -> Rows:
        sizes = np.diff(self.starts)[rows]
        spans = [self.items[self.starts[r] : self.starts[r + 1]] for r in rows.tolist()]
        return Rows(np.r_[0, np.cumsum(sizes)], np.concatenate(spans) if spans else np.zeros(0, np.int64), np.repeat(np.arange(len(rows)), sizes))

    def times(self, weights: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, weights[self.items], minlength=len(self.starts) - 1)

    def sums(self, values: np.ndarray, width: int) -> np.ndarray:
        return np.bincount(self.items, values[self.row], minlength=width)


def telling_buckets(lists: list[np.ndarray], labels: np.ndarray) -> np.ndarray:
    """Buckets that enough rows hold and that some category's rows hold far more or less often than chance would have it."""
    if not lists:
        return np.zeros(0, np.int64)
    sizes, items = [len(x) for x in lists], np.concatenate(lists)
    telling = np.zeros(BUCKETS, bool)
    for y in labels.T:
        known = np.repeat(y >= 0, sizes)
        tally = np.bincount(items[known], minlength=BUCKETS)
        hits = np.bincount(items[known & np.repeat(y > 0, sizes)], minlength=BUCKETS)
        n = max(1, int((y >= 0).sum()))
        rate = (y > 0).sum() / n
        spread = np.sqrt(np.maximum(tally * rate * (1 - rate) * (1 - tally / n), 1e-9))
        telling |= (tally >= LEAST_ROWS) & (np.abs(hits - tally * rate) >= LEAST_Z * spread)
    return np.flatnonzero(telling)


def fit_logistic(rows: Rows, extra: np.ndarray, y: np.ndarray, width: int) -> np.ndarray:
    """Weights of words, then of the extra columns, then the intercept; a ridge holds all but the intercept."""
    n_extra = extra.shape[1]
    size = width + n_extra + 1
    w = np.zeros(size)
    rate = np.clip(y.mean(), 1e-3, 1 - 1e-3) if len(y) else 0.5
    w[-1] = np.log(rate / (1 - rate))
    ridge = np.r_[np.full(width + n_extra, RIDGE), 1e-6]

    def loss_and_slope(v):
        z = rows.times(v[:width]) + extra @ v[width:-1] + v[-1]
        p = 1 / (1 + np.exp(-np.clip(z, -35, 35)))
        gap = p - y
        loss = np.logaddexp(0, -np.where(y > 0, z, -z)).sum() + 0.5 * (ridge * v * v).sum()
        return loss, np.r_[rows.sums(gap, width), extra.T @ gap, gap.sum()] + ridge * v

    history: list[tuple[np.ndarray, np.ndarray]] = []
    loss, slope = loss_and_slope(w)
    for _ in range(ROUNDS):
        way, kept = slope.copy(), []
        for s, g in reversed(history):
            a = s @ way / (s @ g)
            kept.append(a)
            way -= a * g
        if history:
            s, g = history[-1]
            way *= s @ g / (g @ g)
        for (s, g), a in zip(history, reversed(kept), strict=True):
            way += s * (a - g @ way / (s @ g))
        step = 1.0 if history else 1.0 / max(1.0, np.abs(slope).sum())
        while step > 1e-8:
            there = w - step * way
            new_loss, new_slope = loss_and_slope(there)
            if new_loss <= loss - 1e-4 * step * (slope @ way):
                break
            step /= 2
        else:
            break
        moved, turned = there - w, new_slope - slope
        if moved @ turned > 1e-12:
            history = [*history, (moved, turned)][-8:]
        done = loss - new_loss < 1e-5 * max(1.0, loss)
        w, loss, slope = there, new_loss, new_slope
        if done:
            break
    return w


def _log_odds(rows: Rows, extra: np.ndarray, w: np.ndarray, width: int) -> np.ndarray:
    return rows.times(w[:width]) + extra @ w[width:-1] + w[-1]


class ToxicityChain:
    """Fitted chain: for each category, weights by word bucket, of earlier log-odds, and an intercept."""

    def __init__(self, names: list[str], weights: dict[int, np.ndarray], earlier: list[np.ndarray], intercepts: list[float]):
        self.names, self.weights, self.earlier, self.intercepts = names, weights, earlier, intercepts

    @classmethod
    def fit(cls, lists: list[np.ndarray], labels: np.ndarray, names: list[str], fold: np.ndarray) -> ToxicityChain:
        """lists: word buckets by row; labels: a 0/1 column per category, -1 unknown; fold: a number below FOLDS per row."""
        used = telling_buckets(lists, labels)
        columns = {int(b): i for i, b in enumerate(used)}
        rows, width = Rows.of(lists, columns), len(used)
        extra = np.zeros((len(lists), 0))
        weights, earlier, intercepts = np.zeros((width, len(names))), [], []
        for c in range(len(names)):
            known = np.flatnonzero(labels[:, c] >= 0) if len(lists) else np.zeros(0, np.int64)
            y = labels[known, c].astype(np.float64) if len(lists) else np.zeros(0)
            w = fit_logistic(rows.take(known), extra[known], y, width)
            weights[:, c], intercepts = w[:width], [*intercepts, float(w[-1])]
            earlier.append(w[width:-1])
            out = np.zeros(len(lists))
            for k in range(FOLDS) if c + 1 < len(names) else ():
                train, rest = known[fold[known] != k], np.flatnonzero(fold == k)
                v = fit_logistic(rows.take(train), extra[train], labels[train, c].astype(np.float64), width)
                out[rest] = _log_odds(rows.take(rest), extra[rest], v, width)
            extra = np.column_stack([extra, np.clip(out, -8, 8)])
        return cls(names, {b: weights[i] for b, i in columns.items()}, earlier, intercepts)

    def log_odds(self, sums: np.ndarray) -> np.ndarray:
        """sums: for each row the summed word weights, a column per category."""
        out = np.zeros_like(sums)
        for c in range(len(self.names)):
            out[:, c] = sums[:, c] + self.intercepts[c]
            for j in range(c):
                out[:, c] += self.earlier[c][j] * np.clip(out[:, j], -8, 8)
        return out


def _featuriser(batches):
    for batch in batches:
        packed = [np.unique(np.fromiter(map(bucket_of, distinct_words(t.as_py())), "<i4")).tobytes() for t in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(packed, pa.binary()), *batch.columns[2:]], names=["doc_id", "items", *batch.schema.names[2:]])


def train(docs: DataFrame, labels: DataFrame, chain=CHAIN, rows: int = TRAIN_ROWS) -> ToxicityChain:
    """A chain from at most ``rows`` labelled documents, those of the smallest id hashes.

    Rows of a label column that are null are left out for that category only. If an id repeats in labels, its largest
    label counts.
    """
    of = labels.where("doc_id is not null").groupBy("doc_id").agg(*[F.max(c).cast("int").alias(f"y{i}") for i, (_, c, _) in enumerate(chain)])
    chosen = of.join(docs.select("doc_id").distinct(), "doc_id", "left_semi").orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    kind = "doc_id long, items binary" + "".join(f", y{i} int" for i in range(len(chain)))
    got = sorted(sample.select(F.col("doc_id").cast("long"), "text", *[f"y{i}" for i in range(len(chain))]).mapInArrow(_featuriser, kind).collect(), key=lambda r: (r.doc_id, bytes(r["items"])))
    y = np.array([[-1 if r[f"y{i}"] is None else int(r[f"y{i}"] == yes) for i, (_, _, yes) in enumerate(chain)] for r in got]).reshape(len(got), len(chain))
    fold = np.arange(len(got)) % FOLDS
    return ToxicityChain.fit([np.frombuffer(bytes(r["items"]), "<i4") for r in got], y, [name for name, _, _ in chain], fold)


def _scorer(model: ToxicityChain):
    width = len(model.names)

    def run(batches):
        nothing = np.zeros(width)
        weight_of: dict[str, np.ndarray | None] = {}
        for batch in batches:
            sums = np.zeros((batch.num_rows, width))
            for i, text in enumerate(batch.column(1)):
                words = distinct_words(text.as_py())
                for w in words.difference(weight_of):
                    weight_of[w] = model.weights.get(bucket_of(w))
                sums[i] = sum((x for x in map(weight_of.__getitem__, words) if x is not None), nothing)
                if len(weight_of) > CACHE:
                    weight_of.clear()
            p = 1 / (1 + np.exp(-np.clip(model.log_odds(sums), -35, 35)))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(p[:, c].copy()) for c in range(width))], names=["doc_id", *(f"p_{n}" for n in model.names)])

    return run


def score(docs: DataFrame, model: ToxicityChain, at: float = 0.5) -> DataFrame:
    """One row per row of docs: doc_id, p_<category> for each, and toxic (the last category's probability reaches ``at``).

    A null or empty text has no words and gets the intercepts alone. Rows are independent, so repeated ids or rows,
    null ids and empty tables need no care. Without any labelled document all probabilities are a half at most.
    """
    kind = "doc_id long" + "".join(f", p_{n} double" for n in model.names)
    out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_scorer(model), kind)
    return out.withColumn("toxic", F.col(f"p_{model.names[-1]}") > at if at >= 0.5 else F.col(f"p_{model.names[-1]}") >= at)


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs that the chain doesn't call toxic, with all columns."""
    model = train(docs, labels)
    width = len(model.names)

    def keep(batches):
        score_of = _scorer(model)
        at = docs_columns.index("text")
        for batch in batches:
            p = next(score_of([pa.RecordBatch.from_arrays([pa.array(range(batch.num_rows)), batch.column(at)], names=["i", "text"])])).column(width)
            yield batch.filter(pa.array([x <= 0.5 for x in p.to_pylist()]))

    docs_columns = docs.columns
    return docs.mapInArrow(keep, docs.schema)


def op6_toxicity(spark, sf_dir):
    docs = documents(spark, sf_dir)
    return score(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
