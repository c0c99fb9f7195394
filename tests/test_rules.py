import itertools
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from noisyrank.functions import text
from noisyrank.operators.rules import Level, MaybeRule, SureRule, check_rules
from noisyrank.workloads.rules import CITATION_PREMERGE


def table(spark, rows):
    return spark.createDataFrame(rows, "group_id long, tokens array<string>, city string").select("group_id", F.struct("tokens", "city").alias("rep"))


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(2)
    out = [(i, sorted(rng.sample("abcdefghij", rng.randint(1, 7))), rng.choice("xy")) for i in range(60)]
    return [*out, (90, [], "x"), (91, None, "y"), (92, ["a"], None)]


def share(a, b):
    return len(set(a) & set(b))


def jac(a, b):
    return share(a, b) / len(set(a) | set(b)) if a or b else 0


RULES = {
    "shares 3": (lambda: MaybeRule.shares_word("tokens", 3), lambda a, b: share(a, b) >= 3),
    "overlap > 0.6": (lambda: MaybeRule.overlap_small("tokens", 0.6), lambda a, b: min(len(a), len(b)) > 0 and share(a, b) / min(len(a), len(b)) > 0.6),
    "overlap >= 0.5": (lambda: MaybeRule.overlap_small("tokens", 0.5, strict=False), lambda a, b: min(len(a), len(b)) > 0 and share(a, b) / min(len(a), len(b)) >= 0.5),
    "jaccard": (lambda: SureRule.jaccard_at_least("tokens", 0.6), lambda a, b: jac(a, b) >= 0.6),
    "same set": (lambda: SureRule.same_set("tokens"), lambda a, b: bool(a) and set(a) == set(b)),
}


@pytest.mark.parametrize("name", RULES)
def test_pairs_equal_all_pairs(spark, rows, name):
    make, truth = RULES[name]
    rule = make()
    want = {(a[0], b[0]) for a, b in itertools.combinations(rows, 2) if truth(a[1] or [], b[1] or [])}
    df = table(spark, rows)
    got = [(r.src, r.dst) for r in rule.pairs(df).collect()]
    assert set(got) == want and len(got) == len(want)
    some = [r[0] for r in rows[:25]]
    got = [(r.probe_id, r.peer_id) for r in rule.pairs(df, probe=df.where(F.col("group_id").isin(some))).collect()]
    assert set(got) == {p for a, b in want for p in ((a, b), (b, a)) if p[0] in some} and len(got) == len(set(got))


def test_rule_check_counts_violations(spark):
    rows = spark.createDataFrame([(1, ["a", "b"]), (2, ["a", "b"]), (3, ["c"]), (4, ["a", "b"])], "record_id long, tokens array<string>").select("record_id", F.struct("tokens").alias("rep"))
    truth = spark.createDataFrame([(1, 1), (2, 1), (3, 1), (4, 2)], "record_id long, entity long")
    got = {r.rule: (r.checked, r.violations) for r in check_rules([Level(SureRule.same_set("tokens"), MaybeRule.shares_word("tokens"))], rows, truth).collect()}
    assert got == {"1:same_tokens": (3, 2), "1:shares_1_tokens": (3, 2)}


def test_tokens_of_one_row_alone_can_be_left_out(spark):
    rng = random.Random(7)
    texts = [(i, " ".join(rng.choice(["ab", "c", "de"]) for _ in range(rng.randint(0, 14)))) for i in range(40)]
    texts += [(90, "x y z q w e r t u"), (91, "x y z q w e r t u o"), (92, ""), (93, "c"), (94, "de c"), (95, "c de")]
    runs = {i: {tuple(t.split()[j : j + 3]) for j in range(max(1, len(t.split()) - 2))} for i, t in texts}
    df = spark.createDataFrame(texts, "id long, t string").select("id", text.words(F.col("t")).alias("words"))
    whole = text.shingles(df, "words", 3, "s")
    assert {r.id: len(set(r.s)) for r in whole.collect()} == {i: len(s) for i, s in runs.items()}
    counts = Counter(s for own in runs.values() for s in own)
    shared = text.shared_tokens(whole, "id", "s", "s")
    assert {r.id: len(set(r.s)) for r in shared.collect()} == {i: n for i, own in runs.items() if (n := sum(counts[s] > 1 for s in own))}
    rows = whole.select("id", F.size("s").alias("n")).join(shared, "id", "left").select(F.col("id").alias("group_id"), F.struct("n", F.coalesce("s", F.expr("cast(array() as array<bigint>)")).alias("s")).alias("rep"))
    for rule, truth in (
        (MaybeRule.overlap_small("s", 0.3, strict=False, whole="n"), lambda a, b: share(a, b) / min(len(a), len(b)) >= 0.3),
        (SureRule.jaccard_at_least("s", 0.6, whole="n"), lambda a, b: jac(a, b) >= 0.6),
    ):
        want = {(a, b) for a, b in itertools.combinations(sorted(runs), 2) if truth(runs[a], runs[b])}
        assert {(r.src, r.dst) for r in rule.pairs(rows).collect()} == want


def test_citation_keys_lose_no_pair(spark):
    rng, words = random.Random(3), [f"w{i}" for i in range(60)]
    rows = []
    for size in (1, 2, 9, 10, 11, 12, 19, 20, 21, 22, 31):
        base = rng.sample(words, size)
        rows += [base, list(base), base[1:], base[2:], [*base, "more"], [*base[1:], "other"], [*base[2:], "other", "more"]]
    rows = [(i, r) for i, r in enumerate([*rows, [], []])]
    want = {(i, j) for (i, a), (j, b) in itertools.combinations(rows, 2) if a and b and share(a, b) / max(len(a), len(b)) > 0.9 + 1e-9}
    df = spark.createDataFrame(rows, "group_id long, all_words array<string>").select("group_id", F.struct("all_words").alias("rep"))
    got = [(r.src, r.dst) for r in CITATION_PREMERGE.pairs(df).collect()]
    assert set(got) == want and len(got) == len(want)
    # Sets of up to ten words only meet equal ones.
    small = df.where(F.size("rep.all_words") < 10).select(F.size(CITATION_PREMERGE.keys(lambda f: F.col("rep").getField(f))).alias("n"))
    assert small.agg(F.max("n")).first()[0] == 1
