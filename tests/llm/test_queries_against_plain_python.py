"""op6, op8 and the pipeline have no SQL: here their rows are made again in plain Python."""

import re
import zlib

import numpy as np
import pytest
import sentencepiece
from pyspark.sql import functions as F
from test_dedup_and_mixing import water
from test_near_copies import brute_kept

import corpus_pipeline
from noisyrank.llm import exact_dedup, language_id, line_dedup, mixing, near_copies, sentencepiece_codec, simhash, toxicity


def read(spark, sf, name):
    return [r.asDict() for r in spark.read.parquet(f"{sf}/{name}.parquet").collect()]


def toxic_probabilities(spark, sf):
    """(doc_id, p of each category) of all documents, from words and weights added up one by one."""
    docs, labels = read(spark, sf, "documents"), read(spark, sf, "labels")
    of = {r["doc_id"]: r for r in labels}
    rows = sorted((d["doc_id"], np.unique([toxicity.bucket_of(w) for w in toxicity.distinct_words(d["text"])]).astype("<i4")) for d in docs if d["doc_id"] in of)
    y = np.array([[int(of[i]["quality"] == 0), int(of[i]["toxic"] == 1)] for i, _ in rows])
    model = toxicity.ToxicityChain.fit([b for _, b in rows], y, ["low_quality", "toxic"], np.arange(len(rows)) % toxicity.FOLDS)
    out = []
    for d in docs:
        odds = []
        for c in range(2):
            value = model.intercepts[c] + sum(float(model.weights[b][c]) for b in map(toxicity.bucket_of, toxicity.distinct_words(d["text"])) if b in model.weights)
            value += sum(float(model.earlier[c][j]) * min(8.0, max(-8.0, odds[j])) for j in range(c))
            odds.append(value)
        out.append((d["doc_id"], *(1 / (1 + np.exp(-min(35.0, max(-35.0, x)))) for x in odds)))
    return out


def test_op6(spark, sf):
    want = {i: p for i, *p in toxic_probabilities(spark, sf)}
    got = toxicity.op6_toxicity(spark, sf).collect()
    assert len(got) == len(want)
    for r in got:
        assert [r.p_low_quality, r.p_toxic] == pytest.approx(want[r.doc_id], abs=1e-6) and r.toxic == (r.p_toxic > 0.5)


def test_op8(spark, sf):
    docs = read(spark, sf, "documents")
    away = lambda d: zlib.crc32(str(d["doc_id"]).encode()) % 5 == 0
    model = language_id.LanguageModel.learn([(d["lang"], d["text"]) for d in docs if d["lang"] is not None and not away(d)])
    want = {}
    for d in docs:
        (name,), (score,) = language_id.Predictor(model).predict([d["text"]])
        want[d["doc_id"]] = (away(d), name, score)
    got = language_id.op8_language_id(spark, sf).collect()
    assert len(got) == len(docs)
    for r in got:
        held, name, score = want[r.doc_id]
        assert (r.held_out, r.lang_pred) == (held, name) and r.score == pytest.approx(score, abs=1e-4)
    known = [(d["lang"], want[d["doc_id"]][1]) for d in docs if away(d) and d["lang"] is not None]
    assert sum(a == b for a, b in known) >= 0.9 * len(known)


def test_language_sample_takes_the_smallest_hashes(spark):
    rows = [(i, "aa" if i % 9 else "bb", "x") for i in range(5000)]
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    got = {r.doc_id for r in language_id.training_ids(docs, 20).collect()}
    order = [r.doc_id for r in docs.orderBy(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)), F.xxhash64("doc_id")).collect() if zlib.crc32(str(r.doc_id).encode()) % 5]
    assert got == {i for want in (True, False) for i in [x for x in order if (x % 9 == 0) == want][:20]}


def test_pipeline(spark, sf):
    docs = {d["doc_id"]: d for d in read(spark, sf, "documents")}
    now = [docs[i] for i, _, p in toxic_probabilities(spark, sf) if p <= 0.5]
    least = {}
    for d in sorted(now, key=lambda d: d["doc_id"]):
        least.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", d["text"] or ""), d["doc_id"])
    now = [docs[i] for i in least.values()]
    now = [docs[i] for _, i in brute_kept([(d["doc_id"], d["text"]) for d in now])]
    frame = spark.read.parquet(f"{sf}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    for name in ("toxicity", "exact_dedup", "simhash_near_dedup"):
        frame = stages[name](spark, frame, sf)
    frame = frame.cache()
    assert sorted(r.doc_id for r in frame.collect()) == sorted(d["doc_id"] for d in now)

    spans = [r.asDict() for r in stages["mixing"](spark, frame, sf).collect()]
    words = lambda t: re.findall(r"[^\x20\x09-\x0D]+", t or "")
    names = sorted({d["source"] for d in now if d["source"] is not None}) + [None] * any(d["source"] is None for d in now)
    sizes = [sum(len(words(d["text"])) for d in now if d["source"] == n) for n in names]
    target = water(sizes, [(5, 2, 1)[i % 3] for i in range(len(names))], 1.5 * sum(sizes))
    for i, n in enumerate(names):
        assert abs(sum(len(words(s["text"])) for s in spans if s["source"] == n) - target[i]) <= 0.51
    taken = {}
    for s in spans:
        text = docs[s["doc_id"]]["text"]
        assert s["text"] in text and s["n_chars"] == len(s["text"]) and s["source"] == docs[s["doc_id"]]["source"]
        taken[s["doc_id"]] = taken.get(s["doc_id"], 0) + len(words(s["text"]))
    assert all(n <= 2 * len(words(docs[i]["text"])) for i, n in taken.items())

    import hashlib

    library = sentencepiece.SentencePieceProcessor(model_file=sentencepiece_codec.default_model())
    want = []
    for s in spans:
        ids = library.encode(s["text"], add_bos=True, add_eos=True)
        want.append((s["doc_id"], len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(library.decode(ids).encode()).hexdigest()))
    got = [(r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in corpus_pipeline.run(spark, sf).collect()]
    assert sorted(got) == sorted(want)


KEEPERS = {
    "lines": lambda d: line_dedup.drop_repeated_lines(d).drop("n_lines", "n_dropped"),
    "exact": exact_dedup.drop_exact_duplicates,
    "near": near_copies.keep_one_of_near_copies,
    "simhash": simhash.keep_one_of_each_group,
    "mixing": mixing.mixed_documents,
}


@pytest.mark.parametrize("name", KEEPERS)
def test_columns_of_any_name_are_kept(spark, name):
    extra = ("id", "hash", "keep", "drop", "lines", "tag", "n", "c0", "c1", "span", "shard", "slot", "node", "print", "size", "hub", "__salt", "own_id")
    rows = [(i, f"some words of text number {i} " * (i + 1), "s", *(f"{c}{i}" for c in extra)) for i in range(4)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"`{c}` string" for c in extra))
    out = KEEPERS[name](docs)
    assert out.columns == docs.columns
    got = out.collect()
    assert {r.doc_id for r in got} == {0, 1, 2, 3} and all(r[c] == f"{c}{r.doc_id}" for r in got for c in extra)
