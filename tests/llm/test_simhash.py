import random
import re

import numpy as np
import xxhash

from noisyrank.llm import simhash as S

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def brute_print(text, width=3):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_groups(rows):
    prints = [brute_print(t) for _, t in rows]
    label = list(range(len(rows)))

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 3:
                a, b = find(i), find(j)
                label[max(a, b)] = min(a, b)
    least = {}
    for i, (doc, _) in enumerate(rows):
        least[find(i)] = min(least.get(find(i), 1 << 62), doc)
    return sorted((doc, f"{p:016x}", least[find(i)]) for i, ((doc, _), p) in enumerate(zip(rows, prints, strict=True)))


def test_query_on_documents_equals_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    assert sorted(tuple(r) for r in S.op10_simhash_near_dedup(spark, sf).collect()) == brute_groups(rows)


def test_edges(spark):
    rows = [(5, None), (3, ""), (9, " \t"), (7, "one"), (8, "ONE"), (2, "a b"), (1, "word " * 3000), (1, "word " * 3000), (4, "word " * 3001)]
    docs = spark.createDataFrame([(i, t, "x", None, None) for i, t in rows], SCHEMA)
    assert sorted(tuple(r) for r in S.near_groups(docs).collect()) == brute_groups(rows)
    assert S.near_groups(docs.limit(0)).count() == 0
    kept = S.keep_one_of_each_group(docs)
    assert kept.columns == docs.columns
    assert sorted({r.doc_id for r in kept.collect()}) == sorted({g[2] for g in brute_groups(rows)})


def components(n, links):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_files_large_and_small_lose_no_link(monkeypatch):
    rng = random.Random(3)
    prints = []
    for _ in range(12):
        at = rng.getrandbits(64)
        for _ in range(25):
            at ^= sum(1 << b for b in rng.sample(range(64), rng.randint(1, 4)))
            prints.append(at)
    prints = np.unique(np.array(prints, dtype=np.uint64))
    n = len(prints)
    want = components(n, [(i, j) for i in range(n) for j in range(i) if int(prints[i] ^ prints[j]).bit_count() <= 3])
    for limit in (4096, 50):
        monkeypatch.setattr(S, "FILE_ROWS", limit)
        links = S.links_of_files(np.zeros(n, np.uint64), prints, S.distance_tables(prints), np.zeros(n, np.uint64))
        assert components(n, links) == want


def test_near_links_equal_all_pairs(spark):
    rng = random.Random(4)
    prints = set()
    for _ in range(60):
        at = rng.getrandbits(64)
        for _ in range(6):
            at ^= sum(1 << b for b in rng.sample(range(64), rng.randint(1, 5)))
            prints.add(at)
    prints = sorted(prints)
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    far = S.distance_tables(np.array(prints, np.uint64)).tolist()
    rows = spark.createDataFrame(list(zip(signed, far, strict=True)), "print long, far long")
    at = {p: i for i, p in enumerate(signed)}
    n = len(prints)
    assert S.filed(rows, 2).where("choice >= 20").count() and not S.filed(rows).where("choice >= 20").count()
    got, again = S.near_links(rows).collect(), S.near_links(rows, 2).collect()
    assert components(n, [(at[r.src], at[r.dst]) for r in again]) == components(n, [(at[r.src], at[r.dst]) for r in got])
    assert components(n, [(at[r.src], at[r.dst]) for r in got]) == components(n, [(i, j) for i in range(n) for j in range(i) if (prints[i] ^ prints[j]).bit_count() <= 3])


def test_distance_tables_discard_pairs_but_no_near_one():
    rng = np.random.default_rng(5)
    prints = np.unique(rng.integers(0, 1 << 63, 3000, dtype=np.uint64))
    tally = {}
    S.links_of_files(np.zeros(len(prints), np.uint64), prints, S.distance_tables(prints), np.zeros(len(prints), np.uint64), tally)
    assert tally["met"] == len(prints) * (len(prints) - 1) // 2 and tally["compared"] < 0.05 * tally["met"]
