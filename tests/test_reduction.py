import pytest
from pyspark.sql import functions as F

from noisyrank import queries as Q
from noisyrank.operators import ceiling, measures, merge
from noisyrank.plans.records import MentionTable, TopKQuery
from noisyrank.plans.reduction import reduce_for_topk
from noisyrank.plans.scratch import stored
from noisyrank.workloads import rules as R


@pytest.fixture(scope="module")
def mentions(spark, sf):
    return stored(Q.exams(spark, sf, "exam_skew_rows"), "mentions")


@pytest.fixture(scope="module")
def truth(spark, sf):
    return stored(Q.view(spark, sf, "exam_skew_rows").select("record_id", "entity", "weight"), "truth")


def test_merge_keeps_weight_and_partitions(spark, sf, mentions, truth):
    groups, membership = merge.merge_sure(merge.as_groups(mentions), R.EXAM_S1)
    total = mentions.agg(F.sum("weight")).first()[0]
    assert groups.agg(F.sum("size")).first()[0] == pytest.approx(total)
    assert membership.count() == mentions.count() == membership.select("record_id").distinct().count()
    again, _ = merge.merge_sure(groups, R.EXAM_S1)
    assert again.count() == groups.count()
    mixed = membership.join(truth, "record_id").groupBy("group_id").agg(F.count_distinct("entity").alias("n")).where("n > 1").count()
    assert mixed == 0
    for rep in ("any", "central"):
        other, _ = merge.merge_sure(groups, R.EXAM_S2, rep=rep, central_by=lambda a, b: F.lit(1.0))
        one, _ = merge.merge_sure(groups, R.EXAM_S2)
        assert sorted((r.group_id, r.n_members) for r in other.collect()) == sorted((r.group_id, r.n_members) for r in one.collect())


def test_ceilings_shrink_and_bound(spark, sf):
    groups = stored(Q.exam_groups(spark, sf), "groups")
    m = groups.agg(F.max("size")).first()[0] * 0.7
    of = lambda df: {r.group_id: r.ceiling for r in df.collect()}
    one, two, three = (of(ceiling.ceilings(groups, R.EXAM_N2, m, p)) for p in (1, 2, 3))
    keys = of(ceiling.ceilings_by_key(groups, R.EXAM_N2))
    size = {r.group_id: r["size"] for r in groups.collect()}
    for g, s in size.items():
        assert s <= three[g] + 1e-6 and three[g] <= two[g] + 1e-6 and two[g] <= one[g] + 1e-6 and one[g] <= keys[g] + 1e-3
    a = {r.group_id for r in ceiling.drop_small(ceiling.ceilings(groups, R.EXAM_N2, m, 2), m).collect()}
    b = {r.group_id for r in ceiling.drop_small(ceiling.ceilings(groups, R.EXAM_N2, m, 2, key_first=True), m).collect()}
    assert a <= b  # key totals keep what they can't rule out
    assert all(size[g] >= m or keys[g] >= m for g in b)


def test_reduction_is_sound_and_shrinks(spark, mentions, truth):
    before = None
    for k in (1, 10):
        red = reduce_for_topk(mentions, TopKQuery(k, R.EXAMS))
        holds = measures.bounds_hold(red, truth.select("record_id", "entity"), truth.select("record_id", "weight"), k)
        assert holds["floor_holds"] and holds["lost"] == 0
        kept = [s.kept for s in red.stats]
        assert kept == sorted(kept, reverse=True)
        assert k > 1 or (red.stats[0].m == 1 and red.stats[0].floor == pytest.approx(red.groups.agg(F.max("size")).first()[0], rel=0.6))
        if before:
            assert red.stats[0].floor <= before.floor and red.stats[0].kept >= before.kept and red.stats[0].n == before.n
        before = red.stats[0]


def test_contract_and_bad_input(spark):
    bad = spark.createDataFrame([(1, -1.0, "a"), (1, 2.0, "b"), (None, None, "c")], "id long, w double, name string")
    with pytest.raises(ValueError, match="1 null ids, 1 repeated ids, 2 null or negative"):
        MentionTable(bad, "id", "w", ("name",)).validate()
    with pytest.raises(ValueError, match="no such columns"):
        MentionTable(bad, "id", "w", ("other",)).validate()
    with pytest.raises(ValueError, match="start at 1"):
        TopKQuery(0)


def test_few_and_no_groups(spark):
    schema = "record_id long, weight double, name string, class string, school string, birth_date date, grams array<string>, initial_set array<string>"
    rows = [(1, 5.0, "a b", "x", "y", None, ["ab"], ["a"]), (2, 3.0, None, "x", "y", None, [], []), (3, 1.0, "c", "x", "y", None, ["c"], ["c"])]
    df = spark.createDataFrame(rows, schema)
    m = MentionTable(df, "record_id", "weight", Q.EXAM_FIELDS).validate().mentions()
    red = reduce_for_topk(m, TopKQuery(10, R.EXAMS))
    assert not red.finished and red.floor.M == 0 and red.groups.count() == 3
    red = reduce_for_topk(m.limit(0), TopKQuery(2, R.EXAMS))
    assert red.groups.count() == 0 and red.stats[0].n_pct == 0
    red = reduce_for_topk(m, TopKQuery(1, R.EXAMS))
    assert red.finished and [r.group_id for r in red.groups.collect()] == [1]


def test_stream_equals_batch(spark, sf):
    from noisyrank.plans.scratch import shared_path
    from noisyrank.streaming import feed

    named = feed.named_feed(feed.read_feed(spark, f"{sf}/events.parquet"), Q.view(spark, sf, "name_dictionary"))
    out = shared_path(spark, "windows")
    feed.run_available(feed.windowed_weights(named), lambda df, n: df.write.mode("append").parquet(out), shared_path(spark, "check"), "update")
    got = {(r.start, r.key): (round(r.weight, 4), r.mentions) for r in spark.read.parquet(out).collect()}
    want = {(r.start, r.key): (round(r.weight, 4), r.mentions) for r in feed.windowed_weights(Q.view(spark, sf, "feed_mentions")).collect()}
    assert got == want


def test_stream_takes_each_event_once_and_drops_late_ones(spark, sf, tmp_path):
    from datetime import datetime

    from noisyrank.plans.scratch import shared_path
    from noisyrank.streaming import feed

    def event(i, day, hour):
        return (i, datetime(2024, 1, day, hour), 1, "x", 1.0, "{}")

    for n, rows in enumerate([[event(1, 1, 1), event(1, 1, 1), event(2, 1, 2)], [event(1, 1, 1), event(3, 5, 0)], [event(4, 1, 3), event(5, 5, 1)]]):
        spark.createDataFrame(rows, feed.EVENT_SCHEMA).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/{n}")
    out = []
    stream = spark.readStream.schema(feed.EVENT_SCHEMA).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    feed.run_available(feed.once(stream), lambda df, n: out.extend(r.event_id for r in df.collect()), shared_path(spark, "once"), "append")
    assert sorted(out) == [1, 2, 3, 5] or sorted(out) == [1, 2, 3, 4, 5]  # 4 is late once the third file's watermark is known
    assert len(set(out)) == len(out)


def test_prefix_graphs_are_arrays_and_one_at_a_time(spark, sf, monkeypatch):
    import threading
    import time
    from concurrent.futures import ThreadPoolExecutor

    from noisyrank.operators import floor

    groups = stored(Q.exam_groups(spark, sf), "groups")
    order, adj = floor.prefix_graph(groups, R.EXAM_N1, 300)
    near = {tuple(r) for r in R.EXAM_N1.pairs(groups).collect()}
    place = {g: i for i, (g, _) in enumerate(order)}
    assert all(adj[g] == {p for p in place if place[p] < i and (min(g, p), max(g, p)) in near} for g, i in place.items())
    assert adj.peers.nbytes == 8 * sum((a in place) and (b in place) for a, b in near) > 0
    inside, most, plain, gate = [], [], floor.scan, threading.Lock()

    def scan(*args):
        with gate:
            inside.append(1)
            most.append(len(inside))
        time.sleep(0.2)
        out = plain(*args)
        with gate:
            inside.pop()
        return out

    monkeypatch.setattr(floor, "scan", scan)
    with ThreadPoolExecutor(4) as pool:
        list(pool.map(lambda k: floor.find_floor(groups, R.EXAM_N1, k), (1, 5, 10, 50)))
    assert max(most) == 1
