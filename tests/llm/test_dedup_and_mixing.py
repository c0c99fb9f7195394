import hashlib
import random
import statistics
import re

import pytest

from noisyrank.llm import exact_dedup, line_dedup, mixing

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size string"
SPACE = "[\x20\x09-\x0d]"


def docs_of(spark, rows):
    return spark.createDataFrame([(i, t, None, s, None, "extra") for i, t, s in rows], SCHEMA)


def brute_lines(rows):
    key = lambda line: re.sub("[A-Z]", lambda m: m[0].lower(), re.sub(f"^{SPACE}+|{SPACE}+$", "", line))
    holders = {}
    for doc, text, _ in rows:
        for line in (text or "").split("\n"):
            if doc is not None and len(key(line)) >= 20:
                holders.setdefault(key(line), set()).add(doc)
    out = []
    for doc, text, _ in rows:
        lines = (text or "").split("\n")
        kept = [x for x in lines if doc is None or len(holders.get(key(x), ())) < 3 or doc == max(holders[key(x)])]
        out.append((doc, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return sorted(out, key=str)


LINE = "Shared line of more than twenty characters"


def test_line_dedup_edges(spark):
    rows = [
        (1, f"{LINE}\na\n \t{LINE.upper()}\x0b", None), (2, f"x\n{LINE}", "s"), (3, f"{LINE}\r\n{LINE}\n", "s"), (4, None, "s"), (5, "", "s"), (6, "short\nshort\nshort", None), (7, "short", None), (8, "short", None),
        (9, f"pair {LINE}\nÀ{LINE}", None), (9, f"pair {LINE}", None), (10, f"pair {LINE}", None), (None, LINE, None), (11, "\n".join(f"{LINE} {i % 50}" for i in range(20000)), None), (12, f"À{LINE}\nà{LINE}", None),
    ]
    got = line_dedup.drop_repeated_lines(docs_of(spark, rows))
    assert got.columns[:1] == ["doc_id"] and {"lang", "source", "size", "n_lines", "n_dropped"} <= set(got.columns)
    found = [(r.doc_id, r.n_lines, r.n_dropped, hashlib.sha256(r.text.encode()).hexdigest()) for r in got.collect()]
    assert sorted(found, key=str) == brute_lines(rows)
    assert line_dedup.drop_repeated_lines(docs_of(spark, rows).limit(0)).count() == 0


def brute_groups(rows):
    norm = lambda t: re.sub(f"{SPACE}+", " ", t or "")
    groups = {}
    for doc, text, _ in rows:
        groups.setdefault(norm(text), []).append(doc)
    out, kept = [], set()
    for doc, text, _ in rows:
        t = norm(text)
        first = (t, min(groups[t], key=lambda d: (d is not None, d or 0)))
        keep = first[1] == doc and first not in kept
        kept |= {first} if keep else set()
        out.append((doc, first[1], len(groups[t]), keep, hashlib.sha256(t.encode()).hexdigest()))
    return sorted(out, key=str)


def test_exact_dedup_edges(spark):
    rng = random.Random(1)
    long = "".join(rng.choice("abcdefgh \n") for _ in range(300_000))
    rows = [(5, "a  b", None), (3, "a\t\nb", "s"), (9, "a b", "s"), (2, " a b", None), (7, None, None), (8, "", None), (1, long, None), (4, long.replace("\n", " "), None), (6, long + "x", None), (10, "z" * 200_000, None), (11, "z" * 200_000, None), (12, "z" * 200_001, None), (9, "a b", "s"), (None, "q", None), (13, "q", None), (3, "other", None)]
    docs = docs_of(spark, rows)
    got = sorted((tuple(r) for r in exact_dedup.exact_groups(docs).collect()), key=str)
    assert got == brute_groups(rows)
    kept = exact_dedup.drop_exact_duplicates(docs)
    assert kept.columns == docs.columns
    assert sorted((r.doc_id for r in kept.collect()), key=str) == sorted((d for d, _, _, keep, _ in brute_groups(rows) if keep), key=str)
    assert exact_dedup.exact_groups(docs.limit(0)).count() == 0 and exact_dedup.drop_exact_duplicates(docs.limit(0)).count() == 0


def test_cuts_cover_and_follow_content():
    rng = random.Random(2)
    data = bytes(rng.getrandbits(8) for _ in range(200_000))
    ends = exact_dedup.cuts(data)
    assert ends[-1] == len(data) and all(exact_dedup.LEAST <= b - a <= exact_dedup.MOST for a, b in zip([0, *ends], ends[:-1], strict=False))
    pieces = lambda d: {d[a:b] for a, b in zip([0, *exact_dedup.cuts(d)], exact_dedup.cuts(d), strict=False)}
    assert len(pieces(data) & pieces(b"new start " + data)) > 0.8 * len(ends)


def test_permutation_is_a_bijection_and_can_be_undone(spark):
    for n in (1, 2, 7, 100):
        rounds = mixing.round_keys("4000000007L", f"{n}L")
        df = spark.range(n).selectExpr("id", f"{rounds} AS r").selectExpr("id", "r", mixing.permuted("id", f"{n}L", "r") + " AS p").selectExpr("*", mixing.permuted("p", f"{n}L", "reverse(r)") + " AS back")
        got = df.collect()
        assert sorted(r.p for r in got) == list(range(n)) and all(r.back == r.id for r in got)
        assert n < 100 or sum(r.p == r.id for r in got) < 10


def test_shard_counts_sum_to_slots_and_spread(spark):
    src = spark.createDataFrame([(1, 5000), (2, 3), (3, 0), (4, 100_000)], "place long, slots long")
    got = mixing.shard_counts(src, 200, "seed").collect()
    for place, slots in ((1, 5000), (2, 3), (4, 100_000)):
        mine = sorted((r for r in got if r.place == place), key=lambda r: r.shard)
        assert [r.base for r in mine] == [sum(x.n for x in mine[:i]) for i in range(len(mine))] and sum(r.n for r in mine) == slots
        assert all(0 <= r.shard < 200 and r.n > 0 for r in mine)
    big = [r.n for r in got if r.place == 4]
    assert len(big) == 200 and 300 < min(big) and max(big) < 700 and 15 < statistics.pstdev(big) < 32
    assert {r.place for r in got} == {1, 2, 4}


def water(sizes, weights, goal):
    """Targets by raising the level until the goal is met."""
    full, out = set(), {}
    while True:
        free = [i for i in range(len(sizes)) if i not in full]
        left = goal - sum(2 * sizes[i] for i in full)
        total = sum(weights[i] for i in free)
        out = {i: (2 * sizes[i] if i in full else left * weights[i] / total) for i in range(len(sizes))}
        over = {i for i in free if out[i] > 2 * sizes[i] + 1e-9}
        if not over:
            return out
        full |= over


def test_mixing_targets_takes_and_reruns(spark):
    rng = random.Random(3)
    rows = []
    for i in range(400):
        source = rng.choices(["b", None, "a", "Z", "c"], [10, 1, 3, 2, 1])[0]
        rows.append((i, " ".join(["w"] * rng.randint(0, 300)) or None, source))
    rows += [(1000, "w " * 40_000, "c"), (1001, None, "empty"), (5, "w w", "a"), (5, "w w", "a")]
    docs = docs_of(spark, rows)
    got = [tuple(r) for r in mixing.mix(docs, block_words=64).select("doc_id", "size", "source_size", "target", "taken", "source").collect()]
    again = [tuple(r) for r in mixing.mix(docs.repartition(7), block_words=64).select("doc_id", "size", "source_size", "target", "taken", "source").collect()]
    assert sorted(got, key=str) == sorted(again, key=str) and len(got) == len(rows)
    names = sorted({s for _, _, s in rows if s is not None}) + [None]
    sizes = [sum(len((t or "").split()) for _, t, s in rows if s == n) for n in names]
    want = water(sizes, [(5, 2, 1)[i % 3] for i in range(len(names))], 1.5 * sum(sizes))
    for i, n in enumerate(names):
        mine = [r for r in got if r[5] == n]
        assert {r[2] for r in mine} == {sizes[i]} and all(r[3] == pytest.approx(want[i]) for r in mine)
        assert abs(sum(r[4] for r in mine) - want[i]) <= 0.51
    assert all(0 <= r[4] <= 2 * r[1] for r in got)
    assert mixing.mix(docs.limit(0)).count() == 0
    out = mixing.mixed_documents(docs)
    assert out.columns == docs.columns and mixing.mixed_documents(docs.limit(0)).count() == 0


@pytest.mark.parametrize("size", [1, 100, 300, 1030, 5000])
def test_small_sources_meet_their_targets(spark, size):
    rows = [(i, "w " * min(100, size - i), "s") for i in range(0, size, 100)] + [(10_000 + i, "x " * 500, "t") for i in range(40)]
    taken = {r.source: (r.target, r.taken) for r in mixing.mix(docs_of(spark, rows)).groupBy("source").agg({"taken": "sum", "target": "max"}).toDF("source", "taken", "target").collect()}
    assert all(abs(a - b) <= 0.5 for a, b in taken.values()) and taken["s"][0] == 2 * size


def test_drawn_blocks_are_cut_from_texts_and_make_the_counts(spark):
    rng = random.Random(8)
    rows = [(i if i % 7 else None, " ".join(f"d{i}w{j}\t" for j in range(rng.randint(0, 400))), rng.choice(["a", "b", None])) for i in range(60)]
    rows += [(500, "  long text\n" * 30_000, "big"), (5, "same row", "b"), (5, "same row", "b"), (None, "no id " * 90, "b")]
    rows += [(600, "alike " * 150, "big")] * 12
    docs = docs_of(spark, rows)
    spans = mixing.drawn_blocks(docs, block_words=64, shard_slots=100).collect()
    blocks = {}
    for r in spans:
        blocks.setdefault((r.source, r.shard, r.slot), []).append(r)
        owners = [t.split() for i, t, s in rows if i == r.doc_id and s == r.source]
        assert any(t[r["first"] : r["first"] + r.words] == r.text.split() for t in owners) and len(r.text.split()) == r.words
    for parts in blocks.values():
        parts.sort(key=lambda r: r.at)
        assert parts[0].at == 0 and all(a.at + a.words == b.at for a, b in zip(parts, parts[1:], strict=False)) and parts[-1].at + parts[-1].words <= 64
    taken = {(r.doc_id, r.source): r.n for r in mixing.mix(docs, block_words=64, shard_slots=100).groupBy("doc_id", "source").agg({"taken": "sum"}).withColumnRenamed("sum(taken)", "n").collect()}
    got = dict.fromkeys(taken, 0)
    for r in spans:
        got[r.doc_id, r.source] += r.words
    assert got == taken and any(n for (i, _), n in taken.items() if i is None)


def test_mixed_documents_hold_the_words_that_are_taken(spark):
    rng = random.Random(9)
    rows = [(i, "x y " * rng.randint(1, 200), rng.choice("ab")) for i in range(80)] + [(99, "z " * 50_000, "c"), (None, "n " * 700, "a")]
    docs = docs_of(spark, rows)
    words = {}
    for r in mixing.mixed_documents(docs).collect():
        words[r.source] = words.get(r.source, 0) + len(r.text.split())
        assert r.n_chars == len(r.text)
    assert words == {r.source: r.n for r in mixing.mix(docs).groupBy("source").agg({"taken": "sum"}).withColumnRenamed("sum(taken)", "n").collect()}
