import hashlib
import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from noisyrank.llm import pii as P

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(digits):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(digits))) % 10 == 0


def brute(text):
    out = []
    for kind, pattern in PATTERNS.items():
        for m in re.finditer(pattern, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": all(int(p) <= 255 for p in m[0].split(".")) if kind == "ip" else False, "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if ok:
                out.append((kind, m.start(), m.end()))
    return out


def digest(spans):
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()


def check(rows, texts):
    assert len(rows) == len(texts)
    for r in rows:
        want = brute(texts[r.doc_id])
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == kind for k, _, _ in want) for kind in PATTERNS]
        assert r.base_sha256 == digest(want)
        assert {f"{k}:{a}:{b}" for k, a, b in want} <= set(r.spans.split(","))


def test_query_on_documents_holds_brute_force_base(spark):
    sf = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    rows = P.op9_pii(spark, sf).collect()
    check(rows, texts)
    assert sum(r.spans.count(":") // 2 for r in rows) > sum(r.n_email + r.n_ip + r.n_card + r.n_phone for r in rows)


def run(spark, tmp_path, texts):
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.mode("overwrite").parquet(f"{tmp_path}/documents.parquet")
    return P.op9_pii(spark, str(tmp_path)).collect()


def test_hard_texts(spark, tmp_path):
    texts = [
        None, "", "a@b.c_d@e.f", "a@b.c.@d.e x@y a@@b.c", "1.2.3.4.5.6.7.8 300.1.1.1 0001.02.3.255 1.2.3", "4111 1111 1111 1111", "4111-1111-1111-1111 5500005555555559", "x 4111111111111111 4111111111111112 7",
        "+1 (017) 555-7713 +49 30 1234567 ++1 23 +1-2-3-4-5-6-7-8-9)", "😀 é a@b.co 😀 +1 555 123 4567", "9" * 5000 + " " + "a" * 5000 + "@" + "b." * 3000, "5 -4111111111111111", "call 555-123-4567 or mail me at jo (at) mail dot com, jo [at] mail.com",
        ("mail j%d@x.org " * 2000) % tuple(range(2000)),
    ]
    check(run(spark, tmp_path, texts), dict(enumerate(texts)))
    assert run(spark, tmp_path, []) == []


@settings(max_examples=3, deadline=None)
@given(st.lists(st.text(alphabet="0123456789 -.+()@ab_%é", max_size=60), min_size=300, max_size=400))
def test_random_texts(spark, tmp_path_factory, texts):
    check(run(spark, tmp_path_factory.mktemp("pii"), texts), dict(enumerate(texts)))


def test_reliabilities_find_the_bad_labeler():
    rng = np.random.default_rng(2)
    truth = rng.random(4000) < 0.3
    votes = np.stack([np.where(rng.random(4000) < acc, truth, ~truth) * 2 for acc in (0.95, 0.9, 0.85, 0.5)], axis=1)
    posterior, table, prior = P.fit_reliabilities(votes, np.ones(4000))
    assert ((posterior > 0.5) == truth).mean() > 0.94 and abs(prior - 0.3) < 0.05
    assert table[1, 0, 2] > 0.9 and abs(table[1, 3, 2] - 0.5) < 0.1
