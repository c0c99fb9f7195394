import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from noisyrank import queries as Q
from noisyrank.functions import similarity
from noisyrank.operators import baselines, blocks, ceiling, scoring
from noisyrank.operators.components import connected_components
from noisyrank.operators.rules import MaybeRule, share_of_smaller
from noisyrank.plans import scratch
from noisyrank.workloads import rules as R

SCHEMA = "group_id long, size double, rep struct<class:string, school:string, name:string, birth_date:string, tokens:array<string>>"


def rows_of(spark, n, rng):
    rows = []
    for i in range(n):
        tokens = sorted(rng.sample("abcdefghij", rng.randint(0, 5)))
        rows.append((i, float(rng.randint(1, 90)), (rng.choice(["x", "y", None]), "s", f"n{i}", None, tokens if i % 17 else None)))
    return rows, spark.createDataFrame(rows, SCHEMA)


def near(a, b):
    (x, y), (p, q) = (a[2][0], b[2][0]), (a[2][4] or [], b[2][4] or [])
    return x == y and bool(p) and bool(q) and len(set(p) & set(q)) / min(len(p), len(q)) >= 0.5


@pytest.mark.parametrize("tile", [2048, 7])
def test_tiles_and_parts_lose_nothing(monkeypatch, tile):
    rng = random.Random(tile)
    monkeypatch.setattr(blocks, "TILE", tile)
    monkeypatch.setattr(blocks, "PAIRS", 50)
    rows = [(i, float(rng.randint(1, 90)), sorted(rng.sample("abcdefghij", rng.randint(1, 5)))) for i in range(150)]
    ids, weights, tokens = zip(*rows, strict=True)
    batch = pa.RecordBatch.from_arrays([pa.array(["x"] * 150), pa.array(ids), pa.array(tokens), pa.array([False] * 150), pa.array([True] * 150), pa.array(weights)], names=["block", "id", "tokens", "asks", "own", "weight"])
    parts = [batch.slice(i, 40) for i in range(0, 150, 40)]
    holds = share_of_smaller(0.5)
    like = lambda a, b: len(set(a[2]) & set(b[2])) / min(len(a[2]), len(b[2])) >= 0.5
    got = [tuple(p.values()) for out in blocks._pairs(holds, [])(parts) for p in out.to_pylist()]
    assert len(got) == len(set(got)) and set(got) == {(a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and like(a, b)}
    sums = {r["group_id"]: r["others"] for out in blocks._sums(holds)(parts) for r in out.to_pylist()}
    assert sums == {a[0]: sum(b[1] for b in rows if b is not a and like(a, b)) for a in rows}


def test_pairs_and_sums_by_block(spark):
    rng = random.Random(3)
    rows, df = rows_of(spark, 150, rng)
    rule = MaybeRule.overlap_small("tokens", 0.5, strict=False, equal=("class", "school"))
    want = {(a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and near(a, b)}
    got = [tuple(r) for r in rule.pairs(df).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    sums = {r.group_id: r.ceiling for r in ceiling.ceilings(df, rule).collect()}
    assert sums == {a[0]: a[1] + sum(b[1] for b in rows if b is not a and near(a, b)) for a in rows}
    probe = df.where("group_id % 5 = 0")
    met = {tuple(r) for r in rule.pairs(df, probe=probe).collect()}
    assert met == {(a[0], b[0]) for a in rows for b in rows if a is not b and a[0] % 5 == 0 and near(a, b)}
    asked = {r.group_id: r.others for r in blocks.neighbour_sums(df, rule.block, "group_id", "size", probe).collect()}
    assert {i: w for i, w in asked.items() if w} == {a[0]: sum(b[1] for b in rows if b is not a and near(a, b)) for a in rows if a[0] % 5 == 0 and any(b is not a and near(a, b) for b in rows)}


def test_pairs_of_blocks_shuffle_rows_only(spark):
    _, df = rows_of(spark, 20, random.Random(1))
    rule = MaybeRule.overlap_small("tokens", 0.5, strict=False, equal=("class", "school"))
    scored = Q.scoring.WeightedScorer({"same": lambda a, b: (a("name") == b("name")).cast("double")}, {"same": 1.0}).of_rule(rule, df)
    plan = scored._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.count("Exchange") == 1


def test_students_of_like_names_stay_apart(spark):
    """Two students whose words differ by a letter share neither by a swapped letter nor by a lost one with another birth date."""
    def at(i, name, birth):
        return (i, 1.0, ("c", "s", name, birth, ["abc", "bcd"]))

    rows = [at(1, "old bolt stone", "1990-01-01"), at(2, "oldbolt stone", "1990-01-01"), at(3, "old olt stone", "1990-01-01"), at(4, "old bolt stone", "1991-05-05"), at(5, "old bolt store", "1991-05-05"), at(6, "old bolt stones", "1992-02-02")]
    df = spark.createDataFrame(rows, SCHEMA)
    rule = MaybeRule.overlap_small("tokens", 0.5, strict=False, equal=("class", "school"))
    linked = {(r.a, r.b) for r in Q.EXAM_SCORER.of_rule(rule, df).where(F.col("score") > 0).collect()}
    assert linked == {(1, 2), (1, 3), (2, 3), (1, 4), (2, 4)}
    assert R.EXAM_N1.block and R.EXAM_N2.block and R.EXAM_S2.block


@pytest.mark.parametrize("tile", [2048, 7])
def test_links_of_blocks_span_what_pairs_reach(spark, monkeypatch, tile):
    monkeypatch.setattr(blocks, "TILE", tile)
    rng = random.Random(4)
    rows, df = rows_of(spark, 90, rng)
    rule = MaybeRule.overlap_small("tokens", 0.75, strict=False, equal=("class", "school"))
    least = {r[0]: r[0] for r in rows}
    for _ in rows:
        for a in rows:
            for b in rows:
                x, y = a[2][4] or [], b[2][4] or []
                if a[2][0] == b[2][0] and x and y and len(set(x) & set(y)) / min(len(x), len(y)) >= 0.75:
                    least[a[0]] = min(least[a[0]], least[b[0]])
    dealt = blocks._by_block(blocks._dealt(df, rule.block, "group_id", None, [])).toArrow()
    parts = [dealt.sort_by("block").combine_chunks().to_batches()[0]]
    here = [tuple(p.values()) for out in blocks._links(rule.block.holds)(parts) for p in out.to_pylist()]
    assert sorted(here) == sorted((v, k) for k, v in least.items() if v != k)

    def none(*_, **__):
        raise AssertionError("pairs were made")

    monkeypatch.setattr("noisyrank.operators.rules.block_pairs", none)
    assert {(r.node, r.root) for r in connected_components(rule.links(df)).collect()} == {(k, v) for k, v in least.items() if list(least.values()).count(v) > 1}


def test_closure_by_block_is_that_of_the_scored_pairs(spark, sf):
    groups, pairs = Q.exam_pairs(spark, sf)
    want = {tuple(r) for r in baselines.closure_grouping(pairs, groups).collect()}
    assert {tuple(r) for r in Q.exam_closure(groups).collect()} == want and len({g for _, g in want}) < len(want)


def test_agreement_by_block_is_that_of_the_scored_pairs(spark, sf):
    groups, pairs = Q.exam_pairs(spark, sf)
    # A grouping that parts rows of equal tokens, and joins others.
    for grouping in (Q.exam_closure(groups), groups.select(F.col("group_id").alias("record_id"), (F.col("group_id") % 3).alias("group_id"))):
        got = scoring.correlation_score_by_block(R.EXAM_N2, groups, grouping, Q.OVERLAP_SCORER, "gram_overlap", 6).first()[0]
        assert got == pytest.approx(scoring.correlation_score(pairs, grouping).first()[0], abs=1e-6) and got > 0


def test_cosine_pairs_equal_the_column_function(spark):
    rng = np.random.default_rng(5)
    rows = [(i, int(i % 3), [float(x) for x in np.float32(rng.normal(size=6))]) for i in range(90)]
    rows += [(100, 0, rows[0][2]), (101, 0, [0.0] * 6), (102, 0, None), (103, None, rows[0][2]), (104, 0, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (105, 0, [1.0, 2.0]), (106, 0, [2.0, 4.0]), (107, 0, []), (108, 1, [float("nan")] * 6), (109, 1, [float("inf")] * 6)]
    e = spark.createDataFrame(rows, "id long, label int, v array<float>")
    a, b = e.select(F.col("id").alias("a"), F.col("v").alias("va"), "label"), e.select(F.col("id").alias("b"), F.col("v").alias("vb"), "label")
    met = a.join(b, "label").where("a < b").withColumn("likeness", similarity.cosine(F.col("va"), F.col("vb"))).where("likeness >= 0.3")
    want = {(r.a, r.b): repr(r.likeness) for r in met.collect()}
    made = blocks.cosine_pairs(e, "label", "id", "v", 0.3)
    got = [(r.a, r.b, repr(r.likeness)) for r in made.collect()]
    assert {(a, b): x for a, b, x in got} == want and len(got) == len(want) > 100
    # No join: vectors go through one exchange.
    assert "Join" not in made._jdf.queryExecution().executedPlan().toString()


def test_small_blocks_are_taken_together_and_lose_nothing(monkeypatch):
    rng = random.Random(5)
    seen, sides = [], blocks._sides
    monkeypatch.setattr(blocks, "_sides", lambda part: seen.append(part.num_rows) or sides(part))
    rows = [(f"b{i // 3:04d}" if i < 900 else f"c{i}", i, sorted(rng.sample("abcdefghij", rng.randint(1, 5)))) for i in range(1800)]
    names, ids, tokens = zip(*rows, strict=True)
    batch = pa.RecordBatch.from_arrays([pa.array(names), pa.array(ids), pa.array(tokens), pa.array([False] * 1800), pa.array([True] * 1800)], names=["block", "id", "tokens", "asks", "own"])
    parts = [batch.slice(i, 250) for i in range(0, 1800, 250)]
    holds = share_of_smaller(0.5)
    like = lambda a, b: a[0] == b[0] and len(set(a[2]) & set(b[2])) / min(len(a[2]), len(b[2])) >= 0.5
    got = [tuple(p.values()) for out in blocks._pairs(holds, [])(parts) for p in out.to_pylist()]
    assert len(got) == len(set(got)) and set(got) == {(a[1], b[1]) for i in range(0, 900, 3) for a in rows[i : i + 3] for b in rows[i : i + 3] if a[1] < b[1] and like(a, b)}
    assert sum(seen) == 900 and len(seen) < 30  # 300 blocks of three rows; rows that are alone in theirs are passed over


def test_rules_by_name_are_the_rules_and_equal_rows_meet_first(spark, sf):
    merged, rows = Q.skewed_exams_merged(spark, sf)
    old, step = Q.merge.merge_sure(Q.merge.as_groups(Q.exams(spark, sf, "exam_skew_rows")), R.EXAM_S1)
    of = lambda df: {(r.group_id, round(r["size"], 2), r.n_members, r.name) for r in df.select("group_id", "size", "n_members", "rep.name").collect()}
    assert of(merged[0]) == of(old) and rows.agg(F.sum("n")).first()[0] == step.count()
    groups = merged[0].select("group_id", F.col("size").alias("weight"), "rep").cache()
    held = merged[0].select("group_id", "size", "rep").cache()
    for m, n in zip(R.EXAMS, R.EXAMS_BY_NAME, strict=True):
        for passes in (1, 2):
            one, two = ({r.group_id: r.ceiling for r in ceiling.ceilings(g, x.maybe, 4e6, passes).collect()} for g, x in ((old, m), (held, n)))
            assert one.keys() == two.keys() and all(two[g] == pytest.approx(c) for g, c in one.items())
    for a, b in ((x, y) for m, n in zip(R.EXAMS, R.EXAMS_BY_NAME, strict=True) for x, y in ((m.sure, n.sure), (m.maybe, n.maybe)) if x.block):
        assert {tuple(r) for r in a.pairs(old).collect()} == {tuple(r) for r in b.pairs(groups).collect()}


def test_parts_with_a_null_field_stay_alone(spark):
    rows = spark.createDataFrame([(4, 1.0, "a", "x", 1), (2, 2.0, "a", "x", 1), (3, 4.0, "a", "x", 2), (7, 1.0, None, "x", 1), (5, 1.0, None, "x", 1)], "record_id long, weight double, name string, class string, entity long")
    parts = Q.merge.equal_parts(rows, ("name", "class"), ("entity",))
    assert {(r.record_id, r.group_id, r.entity, r.weight, r.n) for r in parts.collect()} == {(2, 2, 1, 3.0, 2), (3, 2, 2, 4.0, 1), (5, 5, 1, 1.0, 1), (7, 7, 1, 1.0, 1)}
    assert {(r.group_id, r["size"], r.n_members) for r in Q.merge.merge_parts(parts, ("name", "class")).collect()} == {(2, 7.0, 3), (5, 1.0, 1), (7, 1.0, 1)}


@pytest.mark.parametrize("name", ["answer_overlap_exams", "ablation_levels_and_rules"])
def test_skewed_exams_store_neither_mentions_nor_tokens(spark, sf, monkeypatch, name):
    tags, init = [], scratch.Stored.__init__
    monkeypatch.setattr(scratch.Stored, "__init__", lambda self, df, tag, by=None: tags.append((tag, "array" in df.schema.simpleString())) or init(self, df, tag, by))
    rows = Q.QUERIES[name](spark, sf).collect()
    assert {t for t, wide in tags if wide} == set() and "mentions" not in {t for t, _ in tags} and len(rows) == (1 if name.startswith("answer") else 6)
    assert name != "answer_overlap_exams" or rows[0].overlap == 1.0


def test_classes_carry_every_link_of_the_first_exam_rule(spark, sf):
    links = {}
    for r in R.EXAM_N1.pairs(Q.exam_groups(spark, sf)).collect():
        links[r.src], links[r.dst] = links.get(r.src, 0) + 1, links.get(r.dst, 0) + 1
    got = Q.QUERIES["maybe_pairs_exam_n1"](spark, sf).collect()
    assert got[0].asDict().keys() == {"group_id", "class_id", "n_links"} and len(got) == len({r.group_id for r in got})
    assert {r.group_id: r.n_links for r in got if r.n_links} == links


def test_group_scores_and_disagreements_by_block_are_those_of_the_scored_pairs(spark, sf, monkeypatch):
    groups, pairs = Q.exam_pairs(spark, sf)
    exact, shape = pairs.withColumn("score", F.col("score").cast("decimal(18,6)")), (R.EXAM_N2, groups)
    # The second parts rows of equal tokens, and joins others.
    for grouping in (Q.exam_closure(groups), groups.select(F.col("group_id").alias("record_id"), (F.col("group_id") % 3).alias("group_id"))):
        for cohesion in ("sum", "min"):
            want = {r.group_id: float(r.score) for r in scoring.group_scores(exact, grouping, cohesion).collect()}
            got = scoring.group_scores_by_block(*shape, grouping, Q.OVERLAP_SCORER, "gram_overlap", 6, cohesion).collect()
            assert {r.group_id: float(r.score) for r in got} == want and len(got) == len(want) and any(want.values())
        wrong = scoring.disagreements(pairs, grouping).first()[0]
        assert scoring.disagreements_by_block(*shape, grouping, Q.OVERLAP_SCORER, "gram_overlap", 6).first()[0] == wrong

    def none(*_, **__):
        raise AssertionError("pairs were made")

    monkeypatch.setattr("noisyrank.operators.scoring.block_pairs", none)
    for name in ("disagreements", "group_scores", "group_scores_weakest"):
        assert Q.QUERIES[name](spark, sf).count() > 0


def test_balls_by_block_are_those_of_the_scored_pairs(spark, sf, monkeypatch):
    groups, pairs = Q.exam_pairs(spark, sf)
    want = {tuple(r) for r in baselines.pivot_grouping(pairs, groups).collect()}
    monkeypatch.setattr(blocks, "TILE", 7)
    monkeypatch.setattr("noisyrank.operators.scoring.block_pairs", None)  # no pair is made
    assert {tuple(r) for r in Q.QUERIES["pivot_grouping"](spark, sf).collect()} == want and len({g for _, g in want}) < len(want)


def test_canopy_makes_no_pairs_of_copies_and_closes_them_alike(spark, monkeypatch):
    rng = random.Random(12)
    names = ["anna maria lopez", "ana maria lopez", "anna mariya lopez", "john smith", "jon smith", "x", "", None, "peter paul", "mary"]
    rows = [(i, 1.0 + rng.randrange(5), (rng.choice(names), rng.choice(["1", "2", None]), "s", rng.choice(["d", "e", None]))) for i in range(160)]
    mentions = spark.createDataFrame(rows, "record_id long, weight double, rep struct<name:string, class:string, school:string, birth_date:string>")
    rule = R.EXAMS_BY_NAME[-1].maybe
    # Under the second scorer copies are no positive pair, unless another row links them.
    for scorer in (Q.EXAM_SCORER, scoring.WeightedScorer({"edits": R.EXAM_FEATURES["edits"]}, {"edits": 1.0}, -0.5)):
        nodes = baselines.as_groups(mentions)
        want = baselines.heaviest(nodes, baselines.closure_grouping(scorer.of_rule(rule, nodes), nodes), 200).collect()
        seen = []
        of_rule = scoring.PairScorer.of_rule
        monkeypatch.setattr(scoring.PairScorer, "of_rule", lambda self, r, n, id_col="group_id": seen.append(n.count()) or of_rule(self, r, n, id_col))  # noqa: B023
        assert baselines.canopy_topk(mentions, rule, scorer, 200).collect() == want
        assert seen[0] == len({r[2] for r in rows}) < 160 and len(want) > 10
        monkeypatch.undo()
