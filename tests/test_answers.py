import itertools
import json

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from noisyrank.operators import answers, baselines, exact, hierarchy, layout, scoring, segments
from noisyrank.operators.cover import CoverCounter, estimate, exact_cover_number


def matrix(draw_scores, n):
    p = np.zeros((n, n))
    for (i, j), v in zip(itertools.combinations(range(n), 2), draw_scores, strict=False):
        p[i, j] = p[j, i] = v
    return p


@st.composite
def problems(draw, most=7):
    n = draw(st.integers(2, most))
    scores = draw(st.lists(st.sampled_from([-2, -1, -0.5, 0, 0.25, 1, 1.5, 2]), min_size=n * (n - 1) // 2, max_size=n * (n - 1) // 2))
    sizes = draw(st.lists(st.integers(1, 4), min_size=n, max_size=n))
    return matrix(scores, n), np.array(sizes, float)


def group_score(p, items):
    out = 0.0
    for t in items:
        for u in range(len(p)):
            if u != t:
                out += max(p[t, u], 0) if u in items else -min(p[t, u], 0)
    return out


def brute_answers(p, sizes, k, r):
    best = {}
    for cut in exact.all_segmentations(len(p)):
        weights = [sizes[i : j + 1].sum() for i, j in cut]
        value = sum(group_score(p, set(range(i, j + 1))) for i, j in cut)
        for big in itertools.combinations(range(len(cut)), k):
            rest = [w for n, w in enumerate(weights) if n not in big]
            if min(weights[n] for n in big) >= max(rest, default=0):
                key = tuple(cut[n] for n in big)
                best[key] = max(best.get(key, -1e18), value)
    return sorted(best.values(), reverse=True)[:r], best


@settings(max_examples=60, deadline=None)
@given(problems(), st.integers(1, 3), st.integers(1, 4))
def test_segments_equal_brute_force(problem, k, r):
    p, sizes = problem
    got = segments.best_segments(segments.segment_scores(p), sizes, k, r)
    want, of = brute_answers(p, sizes, k, r)
    assert np.allclose([v for v, _ in got], want)
    assert len({c for _, c in got}) == len(got) and all(abs(of[c] - v) < 1e-9 for v, c in got)
    if r == 1:
        once = segments.one_pass_segments(segments.segment_scores(p), sizes, k, 1)
        assert np.allclose([v for v, _ in once], want)


@settings(max_examples=40, deadline=None)
@given(problems(5))
def test_summed_and_gibbs_evidence(problem):
    p, sizes = problem
    s = segments.segment_scores(p)
    for cut in segments.cuts_of(s, sizes):
        want_sum, want_gibbs = {}, {}
        for line in exact.all_segmentations(len(p)):
            weights = [sizes[i : j + 1].sum() for i, j in line]
            for mask in itertools.product([0, 1], repeat=len(line)):
                if all((w >= cut) if m else (w <= cut) for m, w in zip(mask, weights, strict=True)):
                    chain = tuple(g for m, g in zip(mask, line, strict=True) if m)
                    value = sum(s[g] for g in line)
                    want_sum[chain] = want_sum.get(chain, 0) + value
                    want_gibbs[chain] = np.logaddexp(want_gibbs.get(chain, -np.inf), value)
        for evidence, want in (("sum", want_sum), ("gibbs", want_gibbs)):
            for found in segments.chains_at(s, sizes, cut, len(p), 10_000, evidence).values():
                for v, c in found:
                    assert abs(want[c] - v) < 1e-6


@settings(max_examples=40, deadline=None)
@given(problems(5), problems(4), st.integers(1, 3))
def test_combined_tables_equal_one_line(a, b, k):
    (p, sp), (q, sq) = a, b
    n = len(p) + len(q)
    whole = np.full((n, n), -np.inf)
    whole[: len(p), : len(p)], whole[len(p) :, len(p) :] = p, q
    np.fill_diagonal(whole, 0)
    s, sizes = segments.segment_scores(whole), np.r_[sp, sq]
    for cut in segments.cuts_of(s, sizes)[1:]:
        left, right = segments.chains_at(segments.segment_scores(p), sp, cut, k, 3), segments.chains_at(segments.segment_scores(q), sq, cut, k, 3)
        right = {m: [(v, tuple((i + len(p), j + len(p)) for i, j in c)) for v, c in x] for m, x in right.items()}
        got = segments.combine_tables(left, right, k, 3)
        want = segments.chains_at(s, sizes, cut, k, 3)
        assert {m: np.round([v for v, _ in x], 9).tolist() for m, x in got.items()} == {m: np.round([v for v, _ in x], 9).tolist() for m, x in want.items()}


@settings(max_examples=40, deadline=None)
@given(problems(6))
def test_exact_grouping_and_lp(problem):
    p, _ = problem
    value, groups = exact.best_partition(p)
    best = max(sum(p[i, j] for g in part for i, j in itertools.combinations(g, 2)) for part in exact.all_partitions(len(p)))
    assert abs(value - best) < 1e-9 and abs(sum(p[i, j] for g in groups for i, j in itertools.combinations(g, 2)) - best) < 1e-9
    lp = exact.lp_grouping(p)
    total = best - p[np.triu_indices(len(p), 1)][p[np.triu_indices(len(p), 1)] < 0].sum()
    assert lp["objective"] >= total - 1e-6
    if lp["integral"]:
        assert abs(lp["objective"] - total) < 1e-6
        assert abs(sum(group_score(p, set(g)) for g in lp["groups"]) - 2 * lp["objective"]) < 1e-6  # pairs seen from both ends


def test_programme_and_branches_on_larger_sets():
    rng = np.random.default_rng(7)
    for n, most in ((10, 12), (14, 120), (30, 120)):
        of = rng.integers(0, n // 3, n)
        p = np.where(of[:, None] == of[None, :], 1.0, -1.0) * rng.random((n, n)) + rng.normal(scale=0.5, size=(n, n))
        p = np.triu(p, 1) + np.triu(p, 1).T
        lp, got = exact.lp_grouping(p), exact.exact_grouping(p, most)
        assert lp["solved"] and got["exact"]
        base = np.minimum(p, 0)[np.triu_indices(n, 1)].sum()
        mine = exact.inside_score(p, got["groups"])
        assert mine - base <= lp["objective"] + 1e-6 and mine >= exact.inside_score(p, exact.contract(p)) - 1e-9
        if n <= 14:
            assert abs(mine - exact.best_partition(p)[0]) < 1e-9
    assert not exact.lp_grouping(p, most=20)["solved"] and not exact.exact_grouping(p, most=20)["exact"]


@settings(max_examples=30, deadline=None)
@given(problems(6), st.sampled_from(["single", "average", "divisive", "hybrid"]), st.integers(1, 3))
def test_frontiers_are_segments_of_the_tree_order(problem, linkage, k):
    p, sizes = problem
    tree = hierarchy.hierarchy(p, linkage)
    order = hierarchy.order_from_tree(tree)
    assert sorted(order) == list(range(len(p)))
    frontier = hierarchy.best_frontiers(tree, lambda items: group_score(p, set(items)), sizes, k, 1)
    line = segments.best_segments(segments.segment_scores(p[np.ix_(order, order)]), sizes[order], k, 1)
    if frontier:
        assert line[0][0] >= frontier[0][0] - 1e-9


@settings(max_examples=40, deadline=None)
@given(problems(7), st.floats(0.1, 0.9))
def test_orders(problem, alpha):
    p, sizes = problem
    order = layout.greedy_order(p, sizes, alpha)
    like = np.maximum(p, 0)
    for n in range(1, len(order)):
        pull = {c: sum(like[order[j], c] * alpha ** (n - j - 1) for j in range(n)) for c in order[n:]}
        assert pull[order[n]] >= max(pull.values()) - 1e-9
    for fn in layout.ORDERS.values():
        assert sorted(fn(p, sizes)) == list(range(len(p)))


def graph(edges, n):
    adj = {i: set() for i in range(1, n + 1)}
    for a, b in edges:
        adj[a].add(b)
        adj[b].add(a)
    return adj


def test_worked_example_of_five_groups():
    from noisyrank.operators.floor import scan

    adj = graph([(1, 2), (1, 5), (2, 3), (2, 4), (3, 4)], 5)
    order = [(i, float(6 - i)) for i in range(1, 6)]
    assert exact_cover_number(adj) == 2 == estimate(adj)
    assert scan(order, adj, 2, "cover").m == 3 and scan(order, adj, 2, "cover").M == 3.0 and scan(order, adj, 2, "independent").m == 3
    assert scan(order, adj, 2, "weak") is None  # only the first group has no earlier neighbour


def test_estimate_may_fall_when_a_vertex_comes():
    adj = graph([(1, 3), (1, 4), (1, 5), (1, 8), (1, 9), (2, 3), (2, 8), (2, 9), (3, 5), (3, 6), (5, 7), (6, 7), (7, 8), (7, 9)], 9)
    got = [estimate({v: adj[v] & set(range(1, m + 1)) for v in range(1, m + 1)}) for m in range(1, 10)]
    assert got == [1, 2, 2, 2, 3, 4, 3, 4, 5]


@settings(max_examples=80, deadline=None)
@given(st.integers(1, 8), st.data())
def test_estimate_is_a_lower_bound_and_incremental(n, data):
    pairs = list(itertools.combinations(range(1, n + 1), 2))
    adj = graph([e for e in pairs if data.draw(st.booleans())], n)
    assert estimate(adj) <= exact_cover_number(adj)
    counter = CoverCounter()
    for v in range(1, n + 1):
        total = counter.add(v, adj[v])
        assert total <= exact_cover_number({u: adj[u] & set(range(1, v + 1)) for u in range(1, v + 1)})
    assert total == estimate(adj)


def frames(spark, p, sizes):
    nodes = spark.createDataFrame([(i, float(s), 1) for i, s in enumerate(sizes)], "group_id long, size double, n_members long")
    pairs = spark.createDataFrame([(i, j, float(p[i, j])) for i, j in itertools.combinations(range(len(p)), 2) if p[i, j]], "a long, b long, score double")
    return nodes, pairs


def test_scores_and_groupings_in_spark(spark):
    rng = np.random.default_rng(4)
    n = 9
    p = np.round(rng.normal(size=(n, n)), 2)
    p = np.triu(p, 1) + np.triu(p, 1).T
    nodes, pairs = frames(spark, p, rng.integers(1, 5, n))
    for grouping in (baselines.exact_grouping(pairs, nodes), baselines.closure_grouping(pairs, nodes), baselines.pivot_grouping(pairs, nodes), baselines.segment_grouping(pairs, nodes)):
        of = {r.record_id: r.group_id for r in grouping.collect()}
        assert sorted(of) == list(range(n))
        groups = [{i for i in of if of[i] == g} for g in set(of.values())]
        want = sum(group_score(p, g) for g in groups)
        assert abs(scoring.correlation_score(pairs, grouping).first()[0] - want) < 1e-9
        assert abs(sum(r.score for r in scoring.group_scores(pairs, grouping).collect()) - want) < 1e-9
        best = exact.best_partition(p)[0] * 2 - 0
        assert want <= best - np.minimum(p, 0).sum() + 1e-9
    of = {r.record_id: r.group_id for r in baselines.exact_grouping(pairs, nodes).collect()}
    groups = [{i for i in of if of[i] == g} for g in set(of.values())]
    assert abs(sum(group_score(p, g) for g in groups) - (2 * exact.best_partition(p)[0] - np.minimum(p, 0).sum())) < 1e-9


def test_best_answers_in_spark_equal_the_kernel(spark):
    p = matrix([2, -1, -1, 1, -2, 0.5], 4)
    q = matrix([1.5, -0.5, 1], 3)
    whole = np.zeros((8, 8))
    whole[:4, :4], whole[4:7, 4:7] = p, q
    sizes = [3, 2, 2, 1, 3, 1, 2, 1]
    nodes, pairs = frames(spark, whole, sizes)
    got = answers.best_answers(nodes, pairs, k=2, r=3, absent=0.0)
    rows = got.orderBy("answer_rank", "group_rank").collect()
    values = sorted({(r.answer_rank, r.answer_score) for r in rows})
    assert [r for r, _ in values] == [1, 2, 3] and all(a[1] >= b[1] for a, b in zip(values, values[1:], strict=False))
    assert all(sum(1 for r in rows if r.answer_rank == n) == 2 for n in (1, 2, 3))
    parts = []
    for m, ids in ((p, range(4)), (q, range(4, 7)), (np.zeros((1, 1)), [7])):
        order = layout.greedy_order(m, np.array([sizes[i] for i in ids], float))
        parts.append((segments.segment_scores(m[np.ix_(order, order)]), np.array([sizes[list(ids)[i]] for i in order], float)))
    best = -np.inf
    for cut in {c for s, w in parts for c in segments.cuts_of(s, w) if c > 0}:
        tables = [segments.chains_at(s, w, cut, 2, 3) for s, w in parts]
        one = segments.combine_tables(tables[0], tables[1], 2, 3)
        best = max([best, *(v for v, _ in segments.combine_tables(one, tables[2], 2, 3).get(2, []))])
    # Chains of different parts may look alike to the kernel; only the best value is compared.
    assert values[0][1] == pytest.approx(best)
    probabilities = scoring.to_probabilities(got).select("answer_rank", "probability").distinct().collect()
    assert sum(r.probability for r in probabilities) == pytest.approx(1)
    top = answers.frontier_answers(nodes, pairs, 1).collect()
    assert {json.loads(r.answer)[0][0] for r in top} <= set(range(8))


def test_gaps_pass_over_segments_that_their_splits_serve_as_well(monkeypatch):
    """Gaps of more places than a part equal those of all splits, and parts are passed over."""
    rng = np.random.default_rng(4)
    monkeypatch.setattr(segments, "PART", 5)
    for n, ban in ((1, 0.0), (23, 0.0), (23, 0.2)):
        p = rng.integers(-9, 5, (n, n)).astype(float)
        p = p + p.T
        p[np.triu(rng.random((n, n)) < ban, 1)] = -np.inf
        p = np.where(np.isneginf(p.T), -np.inf, p)
        np.fill_diagonal(p, 0.0)
        s = segments.segment_scores(p)
        small = np.isfinite(s) & (rng.random((n, n)) < 0.9)
        fit, want = np.where(small, s, -np.inf), np.full((n + 1, n + 1), -np.inf)
        for a in range(n + 1):
            want[a, a] = 0.0
            for e in range(a + 1, n + 1):
                want[a, e] = max(want[a, i] + fit[i, e - 1] for i in range(a, e))
        assert (segments._best_gaps(fit) == want).all() and (segments._gaps(s, small, "max") == want).all()


def test_ranges_of_cuts_are_dealt_to_tasks(spark, monkeypatch):
    nodes = spark.createDataFrame([(i, float(1 + i % 7)) for i in range(24)], "group_id long, size double")
    rng = np.random.default_rng(6)
    pairs = spark.createDataFrame([(i, j, float(rng.integers(-3, 4))) for i in range(24) for j in range(i + 1, 24) if i // 12 == j // 12], "a long, b long, score double")
    seen = []
    of = answers.per_component
    monkeypatch.setattr(answers, "per_component", lambda *a, shares=1: seen.append(shares) or of(*a, shares=shares))
    got = answers.best_answers(nodes, pairs, 2, 3).collect()
    assert max(seen) == answers.SHARES
    monkeypatch.setattr(answers, "SHARES", 1)
    assert got == answers.best_answers(nodes, pairs, 2, 3).collect() and {r.answer_rank for r in got} == {1, 2, 3}
