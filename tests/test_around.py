"""Streams with state, interval joins, sources and sinks."""

import datetime as dt

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st

from noisyrank.operators.joins import interval_pairs
from noisyrank.sources import tables
from noisyrank.streaming import feed

EVENTS = "event_id long, ts timestamp, organisation string, weight double"
START = dt.datetime(2024, 1, 1)


def _stream(spark, folder):
    return spark.readStream.schema(EVENTS).parquet(folder)


def _run(spark, folder, rows, stream, got, checkpoint):
    feed.deliver(spark.createDataFrame(rows, EVENTS), folder)
    feed.run_available(stream(), lambda df, n: got.extend(df.collect()), checkpoint)


def test_decayed_weights_over_restarts(spark, tmp_path):
    folder, mark, got = f"file://{tmp_path}/in", f"file://{tmp_path}/cp", []
    stream = lambda: feed.decayed_weights(_stream(spark, folder), 86_400, 20 * 86_400)
    day = lambda n: START + dt.timedelta(days=n)
    _run(spark, folder, [(1, day(0), "Acme Inc", 8.0), (2, day(1), "ACME", 4.0), (3, day(1), "other", None), (4, None, "other", 1.0)], stream, got, mark)
    assert [(r["key"], r["weight"], r["mentions"]) for r in got] == [("acme", 8.0, 2)]
    _run(spark, folder, [(5, day(3), "acme", 1.0)], stream, got, mark)
    assert (got[-1]["weight"], got[-1]["mentions"]) == (3.0, 3)
    _run(spark, folder, [(6, day(40), "another", 1.0)], stream, got, mark)
    _run(spark, folder, [(7, day(41), "acme", 5.0)], stream, got, mark)
    assert (got[-1]["key"], got[-1]["weight"], got[-1]["mentions"]) == ("acme", 5.0, 1)  # forgotten, and starts anew


@given(st.lists(st.tuples(st.floats(0, 100), st.integers(0, 10**6)), min_size=1, max_size=20), st.integers(1, 19))
def test_decayed_parts_combine_in_any_order(parts, cut):
    import pandas as pd

    whole = feed.combine_decayed(pd.DataFrame([(w, t, 1) for w, t in parts], columns=["weight", "us", "mentions"]), 1000_000)
    some = [p for p in (parts[:cut], parts[cut:]) if p]
    met = feed.combine_decayed(pd.DataFrame([feed.combine_decayed(pd.DataFrame([(w, t, 1) for w, t in p], columns=["weight", "us", "mentions"]), 1000_000) for p in some], columns=["weight", "us", "mentions"]), 1000_000)
    assert whole[1:] == met[1:] and whole[0] == pytest.approx(met[0])


@settings(max_examples=5, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.tuples(st.integers(0, 2), st.one_of(st.none(), st.integers(-50, 50))), max_size=25), st.integers(1, 12))
def test_interval_pairs_equal_all_pairs(spark, rows, width):
    rows = [(i, k, None if t is None else START + dt.timedelta(seconds=t)) for i, (k, t) in enumerate(rows)]
    df = spark.createDataFrame(rows, "id long, k int, ts timestamp")
    got = sorted(map(tuple, interval_pairs(df, df, "k", "ts", width).collect()))
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[2] and b[2] and a[1] == b[1] and 0 <= (b[2] - a[2]).total_seconds() <= width)
    assert got == want


def test_sources_and_sinks(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2.0, "a b", 0), (2, 3.0, "a,c", 1)], "id long, w double, name string, part int")
    for kind in ("parquet", "orc", "json", "csv"):
        path = f"file://{tmp_path}/{kind}"
        tables.write_answers(rows, path, ["part"], kind)
        back = tables.read_mentions(spark, path, "id", "w", ("name",), kind=kind, schema="id long, w double, name string" if kind in ("json", "csv") else None)
        assert sorted((r["record_id"], r["weight"], r["rep"]["name"]) for r in back.collect()) == [(1, 2.0, "a b"), (2, 3.0, "a,c")]
    with pytest.raises(ValueError):
        tables.read_rows(spark, f"file://{tmp_path}/csv", "csv")
    with pytest.raises(ValueError):
        tables.read_rows(spark, f"file://{tmp_path}/x.exe")
