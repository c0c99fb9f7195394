import zlib

import numpy as np

from noisyrank.llm import language_id as L


def test_held_out_accuracy_and_rows(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").collect()
    got = {r.doc_id: r for r in L.op8_language_id(spark, sf).collect()}
    assert len(got) == len(docs)
    assert all(got[d.doc_id].held_out == (zlib.crc32(str(d.doc_id).encode()) % 5 == 0) for d in docs)
    out = [d for d in docs if got[d.doc_id].held_out]
    right = sum(got[d.doc_id].lang_pred == d.lang for d in out) / len(out)
    assert right > 0.97, right
    assert all(0 <= r.score <= 1 for r in got.values())


def test_mixture_of_two_languages():
    model = L.LanguageModel.learn([("a", "abab baba abba " * 50), ("b", "xyxy yxyx xyyx " * 50), ("c", "mnmn nmnm " * 50)])
    p = L.Predictor(model)
    names, scores = p.predict(["abab baba abab xyxy baba abba abab baba", "abab " * 30, None, "12 _ ²", ""])
    assert names == ["a", "a", "und", "und", "und"]
    assert abs(scores[0] - 7 / 8) < 0.1 and scores[1] == 1.0 and scores[2:] == [0.0, 0.0, 0.0]


def test_mixture_fit_equals_plain_loop():
    rng = np.random.default_rng(1)
    likely, weights = rng.random((30, 3)), rng.integers(1, 4, 30).astype(float)
    share, _ = L.fit_mixtures(likely, weights, np.array([0, 11]), np.ones((2, 3)), rounds=5)
    for k, (a, b) in enumerate([(0, 11), (11, 30)]):
        p = np.ones(3) / 3
        for _ in range(5):
            r = likely[a:b] * p
            r /= r.sum(axis=1, keepdims=True)
            p = (r * weights[a:b, None]).sum(axis=0) / weights[a:b].sum()
        assert np.allclose(p, share[k])


def test_edges(spark):
    docs = spark.createDataFrame([(1, "hola", "es", 3), (2, None, None, 1), (None, "x", "es", 1), (3, "word " * 50000, "en", 2), (3, "word " * 50000, "en", 2)], "doc_id long, text string, lang string, n int")
    rows = L.identify(docs, L.learn(docs)).collect()
    assert len(rows) == 5 and {r.lang_pred for r in rows} <= {"es", "en", "und"}
    assert [r.lang_pred for r in rows if r.doc_id == 2] == ["und"]
    empty = docs.limit(0)
    assert L.identify(empty, L.learn(empty)).count() == 0
