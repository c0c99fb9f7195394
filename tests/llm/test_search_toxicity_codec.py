import hashlib
import random

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from noisyrank.llm import entry, toxicity
from noisyrank.llm import sentencepiece_codec as C
from noisyrank.llm import topk_search as K


def brute_topk(rows, k=5):
    ok = [(i, [int(np.floor(256 * float(np.float32(x)))) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for q, a in {i: v for i, v in ok if i % 50 == 0}.items():
        scored = sorted((-sum(x * y for x, y in zip(a, b, strict=False)), i) for i, b in ok if i != q)[:k]
        out += [(q, n, i, -s) for n, (s, i) in enumerate(scored, 1)]
    return sorted(out)


def vectors(spark, rows):
    return spark.createDataFrame([(i, v, "extra") for i, v in rows], "vec_id long, embedding array<float>, score string")


def test_topk_edges(spark, monkeypatch):
    monkeypatch.setattr(K, "SEED_VECTORS", 40)
    rng = random.Random(6)
    rows = [(i, [rng.gauss(0, 1 + (i % 7)) for _ in range(12)]) for i in range(600)]
    rows += [(1000 + i, [0.5] * 12) for i in range(300)] + [(2000, None), (2050, [float("nan")] * 12), (2100, [1.0, None]), (2150, [float("inf")]), (2200, [1.0, -1.0]), (2250, []), (None, [1.0] * 12), (2301, [-0.001] * 12)]
    df = vectors(spark, rows)
    got = K.top_k_inner_products(df, F.col("vec_id") % 50 == 0)
    assert sorted(tuple(r) for r in got.collect()) == brute_topk(rows)
    assert K.top_k_inner_products(df.limit(0), F.col("vec_id") % 50 == 0).count() == 0
    few = [(0, [1.0]), (50, [2.0]), (1, [2.0])]
    assert sorted(tuple(r) for r in K.top_k_inner_products(vectors(spark, few), F.col("vec_id") % 50 == 0).collect()) == brute_topk(few)


def test_seed_is_the_head_of_one_block(spark, monkeypatch):
    monkeypatch.setattr(K, "SEED_VECTORS", 2)
    ids, whole = np.arange(3), np.arange(6)
    rows = [(b, 3, float(top), (ids + 10 * b).tobytes(), (whole + b).tobytes(), whole.astype(np.float32).tobytes()) for b, top in ((1, 5), (2, 9), (3, 7))]
    n, got, v, turned = K._seed(spark.createDataFrame(rows, K._BLOCK), 2)
    assert n == 2 and np.frombuffer(got, np.int64).tolist() == [20, 21] and np.frombuffer(v, np.int64).tolist() == [2, 3, 4, 5] and len(turned) == 16
    assert K._seed(spark.createDataFrame([], K._BLOCK), 2) is None


def test_codec_equals_library(spark):
    rng = random.Random(1)
    texts = [None, "", " ", "  ", "a  b", "x " * 500, "é▁z", "\n\n a", "<s> </s> <0x0A>", "日本語" * 30, "a" * 3000, "".join(chr(rng.randrange(32, 0x2FFF)) for _ in range(3000)), "".join(rng.choice("abcdefgh ") for _ in range(5000)), "\0á 😀"]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)] + [(3, "  ", 1)], "doc_id long, text string, n_tokens int")
    library = C.MergeVocabulary(C.default_model()).library
    rows = C.encode_and_decode(docs, C.default_model(), with_text=True).collect()
    assert len(rows) == len(texts) + 1 and sum(r.differing for r in rows) == 0
    for r in rows:
        ids = library.encode(texts[r.doc_id] or "", add_bos=True, add_eos=True)
        assert r.ids == ids and r.n_tokens == len(ids) and r.decoded == library.decode(ids)
        assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest() and r.decoded_sha256 == hashlib.sha256(r.decoded.encode()).hexdigest()
    assert C.encode_and_decode(docs.limit(0), C.default_model()).count() == 0


def test_codec_query_equals_library(spark, sf):
    library = C.MergeVocabulary(C.default_model()).library
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in C.op7_sentencepiece(spark, sf).collect():
        ids = library.encode(texts[r.doc_id], add_bos=True, add_eos=True)
        assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(library.decode(ids).encode()).hexdigest()


def test_chain_learns_held_out_rows():
    rng = np.random.default_rng(3)
    lists, labels = [], []
    for _ in range(1500):
        low, bad = rng.random() < 0.3, False
        words = set(rng.integers(1000, 1400, 40).tolist())
        if low:
            words |= set(rng.integers(10, 20, 3).tolist())
            bad = rng.random() < 0.6
        if bad:
            words |= {int(rng.integers(100, 108))}
        lists.append(np.array(sorted(words)))
        labels.append((int(low), int(bad)))
    labels = np.array(labels)
    model = toxicity.ToxicityChain.fit(lists[:1000], labels[:1000], ["low", "toxic"], np.arange(1000) % 3)
    sums = np.array([sum((model.weights[b] for b in x.tolist() if b in model.weights), np.zeros(2)) for x in lists[1000:]])
    found = model.log_odds(sums) > 0
    assert (found == labels[1000:]).mean(axis=0).min() > 0.95
    assert len(model.earlier[1]) == 1 and len(model.earlier[0]) == 0


def test_toxicity_on_documents_and_edges(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    train_ids, rest = labels.where("doc_id % 4 <> 0"), labels.where("doc_id % 4 = 0")
    scored = toxicity.score(docs, toxicity.train(docs, train_ids)).withColumnRenamed("toxic", "found").join(rest, "doc_id")
    clean = scored.where("toxic = 0")
    assert clean.where("found").count() <= 0.02 * clean.count()
    odd = spark.createDataFrame([(1, None, "x", "s", 1), (None, "word", None, None, None), (2, "", None, None, None), (2, "idiot " * 30000, None, None, None)], docs.schema)
    model = toxicity.train(odd, labels.limit(0))
    assert toxicity.score(odd, model).count() == 4 and toxicity.score(odd.limit(0), model).count() == 0
    assert toxicity.drop_toxic(odd, labels.limit(0)).columns == docs.columns
    assert toxicity.drop_toxic(odd.limit(0), labels).count() == 0


def test_pipeline_stages_keep_columns(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    now = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, now, sf)
        assert after.columns == docs.columns, name
        rows = after.collect()
        now = spark.createDataFrame(rows, docs.schema)
    last = corpus_pipeline.STAGES[-1][1](spark, now, sf).collect()
    assert len(last) == len(rows) and set(entry.ORACLE_SQL) <= set(entry.QUERIES)
    assert corpus_pipeline.run(spark, sf).count() == len(rows)
