import random

from noisyrank.operators import ranking as R


def brute(groups, edges, floor):
    near = {g: set() for g, _, _ in groups}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    size, top = {g: s for g, s, _ in groups}, {g: u for g, _, u in groups}
    out = {}
    for j in size:
        first = all(size[j] >= top[g] or top[j] <= size[g] for g in size if g != j and g not in near[j])
        out[j] = first and all(top[g] - size[j] < floor for g in near[j])
    return out


def test_resolved_equals_brute_force(spark):
    rng = random.Random(8)
    for n in (1, 6, 40):
        sizes = [float(rng.randint(1, 12)) for _ in range(n)]
        edges = [(a, b) for a in range(n) for b in range(a + 1, n) if rng.random() < 2 / n]
        groups = []
        for i in range(n):
            groups.append((i, sizes[i], sizes[i] + sum(sizes[b if a == i else a] for a, b in edges if i in (a, b))))
        df = spark.createDataFrame(groups, "group_id long, size double, ceiling double")
        ed = spark.createDataFrame(edges, "src long, dst long")
        got = {r.group_id: r.resolved for r in R.resolved_groups(df, ed, 10.0).collect()}
        assert got == brute(groups, edges, 10.0)


def test_drop_around_resolved_and_checks(spark):
    # 1 is settled; 2-3 may join and reach the floor; 4-5 only with the settled group.
    groups = [(1, 20.0, 20.0, True), (2, 6.0, 11.0, False), (3, 5.0, 11.0, False), (4, 3.0, 5.0, False), (5, 2.0, 5.0, False)]
    df = spark.createDataFrame(groups, "group_id long, size double, ceiling double, resolved boolean")
    ed = spark.createDataFrame([(2, 3), (4, 5)], "src long, dst long")
    for hops in ("component", "1"):
        assert {r.group_id for r in R.drop_around_resolved(df, ed, 10.0, hops).collect()} == {1, 2, 3}
    assert R.is_rank_answer(df, 1) and not R.is_rank_answer(df, 2)
    assert R.threshold_done(df, ed, 12.0) and not R.threshold_done(df, ed, 11.0)
    assert R.threshold_done(df, ed, 6.0)


def test_order_of_heads_equals_brute_force(spark):
    rng = random.Random(9)
    for _ in range(6):
        heads = [(i, float(rng.randint(1, 30))) for i in range(rng.randint(1, 12))]
        groups = [(i, s, s + rng.choice([0, 0, 0, 0, 2])) for i, s in heads]
        line = sorted(groups, key=lambda g: (-g[1], g[0]))
        want = any(line[i][1] < max(g[2] for g in line[i + 1 :]) for i in range(len(line) - 1))
        assert R._out_of_order(spark.createDataFrame(groups, "group_id long, size double, ceiling double"), 4) == want
