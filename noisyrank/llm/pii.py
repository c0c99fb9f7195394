"""Personal data: spans that labelers vote on, their reliabilities by EM, and a span classifier trained on the outcome.

DataFrame functions only. Each kind has a base pattern, whose valid matches are always spans, and wider patterns that
only propose. Five labelers vote on every proposed span: pattern, check digits, words before it, a gazetteer, and what
stands next to it. Vote patterns are counted over all documents; there are a few thousand at most, so their counts
come to the driver, where expectation-maximisation finds how far each labeler can be trusted and a logistic model of
votes and shape is trained on the posteriors. The model goes back as an expression. Text is read once and never
shuffled: what is stored between the passes is the spans.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from noisyrank.llm.text import documents
from noisyrank.plans.scratch import Stored

# Kinds in the order of results.
KINDS = ("email", "ip", "card", "phone")
# Base patterns. Each is written so that a start inside a longer run fails at once: any run is scanned once.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"[0-9](?<![0-9][0-9])[0-9]*+(?:\.[0-9]++){3}",
    "card": r"[0-9](?<![0-9][0-9])(?<![0-9][ -][0-9])(?:[ -]?[0-9]){12,18}+(?![ -]?[0-9])",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# Wider patterns, which only propose.
WIDER = {
    "email": r"[A-Za-z0-9](?<![A-Za-z0-9._%+-][A-Za-z0-9])[A-Za-z0-9._%+-]*+ ?(?:\(at\)|\[at\]) ?[A-Za-z0-9-]++(?:(?:\.| ?(?:\(dot\)|\[dot\]) ?)[A-Za-z0-9-]++)++",
    "card": r"[0-9](?<![0-9][0-9])(?:[0-9]{12,18}+|[0-9]{3}(?:[ -][0-9]{4}){3})(?![0-9])",
    "phone": r"(?:\([0-9]{3}\) ?|[0-9](?<![0-9+][0-9])(?<![0-9][ .-][0-9])[0-9]{2}[ .-])[0-9]{3}[ .-][0-9]{4}(?![ .-]?[0-9])",
}
_NEEDS = {"email": "@", "phone": "+"}
# Words that speak for or against a kind in the text before a span, and gazetteers.
FOR = {
    "email": r"(?i)(?:mail|contact|write|send|reach)", "ip": r"(?i)(?:\bip\b|host|server|address|login|from)",
    "card": r"(?i)(?:card|visa|master|amex|credit|debit|paid|payment)", "phone": r"(?i)(?:phone|tel|call|mobile|cell|fax|whatsapp|contact)",
}
AGAINST = r"(?i)(?:version|release|isbn|issn|order|invoice|serial|ticket|ref)[^A-Za-z]*$"
KNOWN = {
    "email": r"(?i)\.(?:com|org|net|edu|gov|io|info|co|uk|de|fr|es|it|eu|us|ca|au|ch|nl|jp|in|br)$", "ip": r"^(?!0|10\.|127\.|169\.254\.|192\.168\.|22[4-9]\.|23[0-9]\.|24[0-9]\.|25[0-5]\.)",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[47]|30|36|38|6011|65|35)", "phone": r"^(?:\+(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])|\(|[2-9])",
}
LABELERS, CONTEXT, ROUNDS, AT = 5, 40, 60, 0.5


def _matches(text: Column, kind: str, pattern: str, base: bool) -> Column:
    """Matches of a pattern in order: kind, base, start and end in code points, match."""
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    no = KINDS.index(kind)
    start = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<kind:int,base:boolean,start:int,end:int,match:string>>)").alias("out"))

    def step(acc: Column, i: Column) -> Column:
        hit = F.get(hits, i)
        low = acc["at"] + F.char_length(F.get(gaps, i))
        high = low + F.char_length(hit)
        span = F.struct(F.lit(no).alias("kind"), F.lit(base).alias("base"), low.alias("start"), high.alias("end"), hit.alias("match"))
        return F.struct(high.alias("at"), F.concat(acc["out"], F.array(span)).alias("out"))

    found = F.aggregate(F.sequence(F.lit(0), F.size(hits) - 1), start, step)["out"]
    need = text.contains(_NEEDS[kind]) if base and kind in _NEEDS else F.lit(True)
    return F.when(need & (F.size(hits) > 0), found).otherwise(start["out"])


def _digits(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def _luhn(match: Column) -> Column:
    digits = F.split(F.reverse(_digits(match)), "")
    worth = F.transform(F.filter(digits, lambda c: c != ""), lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise((c.cast("int") * 2) % 10 + F.floor(c.cast("int") / 5).cast("int")))
    return F.aggregate(worth, F.lit(0), lambda s, x: s + x) % 10 == 0


def _valid(kind: str, match: Column) -> Column:
    """The base check of a kind."""
    count = F.char_length(_digits(match))
    if kind == "ip":
        return match.rlike(r"^(?:0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])(?:\.|$)){4}$")
    if kind == "card":
        return count.between(13, 19) & _luhn(match)
    if kind == "phone":
        return count.between(9, 15)
    return F.lit(True)


def _base_spans(text: Column) -> Column:
    def valid(kind: str) -> Column:
        return F.filter(_matches(text, kind, BASE[kind], True), lambda s: _valid(kind, s["match"]))

    return F.concat(*[valid(k) for k in KINDS])


def _votes(span: Column, text: Column) -> Column:
    """A span with its votes (0 against, 1 silent, 2 for) and its shape."""
    match, kind = span["match"], span["kind"]

    def by_kind(of) -> Column:
        out = of(KINDS[-1])
        for k in reversed(KINDS[:-1]):
            out = F.when(kind == KINDS.index(k), of(k)).otherwise(out)
        return out

    before = F.substring(text, F.greatest(span["start"] - CONTEXT, F.lit(0)) + 1, F.least(span["start"], F.lit(CONTEXT)))
    left, right = F.substring(before, F.char_length(before), F.lit(1)), F.substring(text, span["end"] + 1, F.lit(1))
    vote = lambda yes, no: F.when(yes, 2).when(no, 0).otherwise(1)
    checked = by_kind(lambda k: _valid(k, match) if k != "email" else match.rlike(r"\.[A-Za-z]{2,}$"))
    spoken = by_kind(lambda k: before.rlike(FOR[k]))
    listed = by_kind(lambda k: match.rlike(KNOWN[k]))
    glued = left.rlike("[A-Za-z0-9_/.-]") | right.rlike("[A-Za-z0-9_/]")
    shape = F.least(F.floor(F.char_length(match) / 6), F.lit(4)).cast("int") * 2 + match.rlike(r"[\x20().-]").cast("int")
    votes = [vote(span["base"], ~span["base"]), vote(checked, ~checked), vote(spoken, before.rlike(AGAINST)), vote(listed, ~listed), vote(~glued, glued)]
    return F.struct(kind.alias("kind"), span["base"].alias("base"), span["start"].alias("start"), span["end"].alias("end"), shape.alias("shape"), *[v.cast("int").alias(f"v{i}") for i, v in enumerate(votes)])


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, spans): base and proposed spans of each row with their votes. Proposed spans don't touch base spans."""
    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    src = src.withColumn("base", _base_spans(F.col("text")))
    wide = F.concat(*[_matches(F.col("text"), k, WIDER[k], False) for k in WIDER])
    apart = F.filter(wide, lambda w: ~F.exists(F.col("base"), lambda b: (b["start"] < w["end"]) & (w["start"] < b["end"])))
    return src.select("doc_id", F.transform(F.concat("base", apart), lambda s: _votes(s, F.col("text"))).alias("spans"))


def vote_counts(found: DataFrame) -> list[tuple]:
    """(kind, shape, votes, count) of the vote patterns that occur; their number is bounded by the patterns there are."""
    votes = [f"v{i}" for i in range(LABELERS)]
    rows = found.select(F.explode("spans").alias("s")).groupBy("s.kind", "s.shape", *[f"s.{v}" for v in votes]).count().collect()
    return sorted((r.kind, r.shape, tuple(r[v] for v in votes), r["count"]) for r in rows)


def fit_reliabilities(votes: np.ndarray, counts: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray, float]:
    """Posterior of each vote pattern, each labeler's P(vote | truth) and the prior, by expectation-maximisation from the mean vote."""
    yes = np.clip(votes.mean(axis=1) / 2, 0.05, 0.95)
    table, prior = np.zeros((2, votes.shape[1], 3)), 0.5
    for _ in range(rounds):
        for truth, of in enumerate((1 - yes, yes)):
            for j in range(votes.shape[1]):
                tally = np.bincount(votes[:, j], counts * of, minlength=3) + 1.0
                table[truth, j] = tally / tally.sum()
        prior = float((counts * yes).sum() + 1) / float(counts.sum() + 2)
        logs = [np.log(table[truth, np.arange(votes.shape[1]), votes]).sum(axis=1) for truth in (0, 1)]
        yes = 1 / (1 + np.exp(np.clip(logs[0] + np.log(1 - prior) - logs[1] - np.log(prior), -35, 35)))
    return yes, table, prior


def fit_classifier(features: np.ndarray, target: np.ndarray, counts: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Weights of a logistic model of soft targets, by Newton's method."""
    w = np.zeros(features.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(features @ w, -35, 35)))
        slope = features.T @ (counts * (target - p)) - ridge * w
        curve = (features * (counts * p * (1 - p))[:, None]).T @ features + ridge * np.eye(len(w))
        step = np.linalg.solve(curve, slope)
        w += step / max(1.0, np.abs(step).max() / 4)
        if np.abs(step).max() < 1e-8:
            break
    return w


SHAPES = 10


def _features(shape: np.ndarray, votes: np.ndarray) -> np.ndarray:
    return np.concatenate([np.ones((len(votes), 1)), np.eye(SHAPES)[shape], *[np.eye(3)[votes[:, j]] for j in range(votes.shape[1])]], axis=1)


class SpanModel:
    """For each kind, weights of the span classifier and the labelers' reliabilities."""

    def __init__(self, weights: dict[int, np.ndarray], reliabilities: dict[int, np.ndarray]):
        self.weights, self.reliabilities = weights, reliabilities

    @classmethod
    def fit(cls, patterns: list[tuple]) -> SpanModel:
        weights, tables = {}, {}
        for kind in sorted({p[0] for p in patterns}):
            own = [p for p in patterns if p[0] == kind]
            shape, votes, counts = np.array([p[1] for p in own]), np.array([p[2] for p in own]), np.array([p[3] for p in own], float)
            posterior, tables[kind], _ = fit_reliabilities(votes, counts)
            weights[kind] = fit_classifier(_features(shape, votes), posterior, counts / counts.sum() * min(counts.sum(), 10_000))
        return cls(weights, tables)

    def probability(self, span: Column) -> Column:
        z = F.lit(-35.0)
        for kind, w in self.weights.items():
            at = lambda first, many, i, w=w: F.get(F.array(*[F.lit(float(x)) for x in w[first : first + many]]), i)
            total = F.lit(float(w[0])) + at(1, SHAPES, span["shape"])
            for j in range(LABELERS):
                total = total + at(1 + SHAPES + 3 * j, 3, span[f"v{j}"])
            z = F.when(span["kind"] == kind, total).otherwise(z)
        return 1 / (1 + F.exp(-z))


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id and spans (kind, start, end, base, probability), in order of kind and start.

    Base spans always stay; a proposed span is added where the classifier gives it AT or more. A null text is empty;
    rows are independent apart from the counts that train the model, so repeated rows and ids, null ids and empty
    tables need no care. Starts and ends count code points, ends exclusive.
    """
    found = Stored(candidates(docs, id_col, text_col), "spans").df
    model = SpanModel.fit(vote_counts(found))
    scored = F.transform("spans", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["base"].alias("base"), model.probability(s).alias("probability")))
    return found.select("doc_id", F.array_sort(F.filter(scored, lambda s: s["base"] | (s["probability"] >= AT))).alias("spans"))


def _joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def op9_pii(spark, sf_dir):
    found = find(documents(spark, sf_dir))
    base = F.filter("spans", lambda s: s["base"])
    kinds = F.transform(base, lambda s: s["kind"])
    counts = [(F.size(kinds) - F.size(F.array_remove(kinds, i))).cast("long").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(_joined(base), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"))
