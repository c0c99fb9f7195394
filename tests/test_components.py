import random

from noisyrank.operators.components import connected_components


def brute(edges):
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        if a != b:
            root[max(a, b)] = min(a, b)
    return {x: find(x) for x in list(root)}


def test_random_graph_with_hub_and_chain(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(150)] + [(1000, 1000 + i) for i in range(1, 80)] + [(2000 + i, 2001 + i) for i in range(70)]
    for limit in (0, 10_000):
        found = dict(tuple(r) for r in connected_components(spark.createDataFrame(edges, "src long, dst long"), one_task_edges=limit).collect())
        assert found == brute([e for e in edges if e[0] != e[1]])


def test_empty_null_and_loops(spark):
    df = spark.createDataFrame([(None, 1), (2, None), (3, 3)], "src long, dst long")
    for limit in (0, 10):
        assert connected_components(df, one_task_edges=limit).count() == 0
        assert connected_components(df.limit(0), one_task_edges=limit).count() == 0
