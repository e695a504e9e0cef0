"""Drained streams: results of any size stay off the driver and equal brute force."""

import datetime

import pytest

from hubsplit.streaming import events, stateful

START = datetime.datetime(2024, 1, 1, tzinfo=datetime.UTC)


def held_by_driver(df):
    return "MemoryPlan" in df._jdf.queryExecution().analyzed().toString()


@pytest.fixture(scope="module")
def given(spark, tmp_path_factory):
    """Minutes of two users' events: gaps below, at and above half an hour, the last session still open, a type that is null."""
    minutes = {1: [0, 10, 40, 71, 500], 2: [0, 29, 60, 5000]}
    rows = [(100 * u + i, START + datetime.timedelta(minutes=m), u, None if (u, i) == (1, 2) else "abc"[i % 3]) for u, at in minutes.items() for i, m in enumerate(at)]
    folder = str(tmp_path_factory.mktemp("streams"))
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string").coalesce(1).write.parquet(f"{folder}/events.parquet")
    return folder


def test_sessions_open_and_closed(spark, given):
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    got = stateful.sessions(spark, given)
    assert not held_by_driver(got) and held_by_driver(events.drained(events.event_stream(spark, given), "append"))
    at = lambda m: int((START + datetime.timedelta(minutes=m)).timestamp()) * 1_000_000
    want = [(1, at(0), 3), (1, at(71), 1), (1, at(500), 1), (2, at(0), 2), (2, at(60), 1), (2, at(5000), 1)]
    assert sorted(map(tuple, got.collect())) == want
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == before


def test_edges_of_users(spark, given):
    got = stateful.successive_edges(spark, given)
    assert not held_by_driver(got)
    # user 1: a, b, null, a, b; an edge from a null type is none, one into it is
    assert sorted(map(tuple, got.collect()), key=str) == sorted([(1, "a", "b"), (1, "b", None), (1, "a", "b"), (2, "a", "b"), (2, "b", "c"), (2, "c", "a")], key=str)


def test_copies_come_once(spark, given):
    got = events.deduplicated(spark, given)
    assert not held_by_driver(got)
    assert sorted(r["event_id"] for r in got.collect()) == [100, 101, 102, 103, 104, 200, 201, 202, 203]
