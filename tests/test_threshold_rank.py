from types import SimpleNamespace

from noisyrank.operators.scoring import PairScorer
from noisyrank.plans import answers


def test_unsettled_threshold_ranks_every_group_above_it(spark, monkeypatch):
    nodes = spark.range(100_050).selectExpr("id AS group_id", "5.0D AS size", "1L AS n_members", "id AS rep")
    none = spark.createDataFrame([], "a long, b long, score double")
    monkeypatch.setattr(answers, "ranked_groups", lambda *a, **k: (SimpleNamespace(groups=nodes), None, None, None))
    monkeypatch.setattr(answers.ranking, "threshold_done", lambda *a: False)
    level = SimpleNamespace(maybe=SimpleNamespace(pairs=lambda n: none))
    scorer = PairScorer()
    scorer.of = lambda pairs, n: pairs
    assert answers.threshold_rank(None, [level], scorer, 5.0).count() == 100_050
    assert answers.threshold_rank(None, [level], scorer, 5.0, inclusive=False).count() == 0
