"""Streams against what a batch query gives, and state that is forgotten in time."""

import datetime as dt

import pytest

from claimgraph.streaming import support


@pytest.fixture(autouse=True)
def workers(spark):
    from claimgraph.plans.workers import reach_workers

    reach_workers(spark)


def _stream(spark, tmp_path, batches):
    """One file a batch, in the order of their names."""
    schema = "ts timestamp, user_id long, event_type string"
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/in/batch={i}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")


def _day(n):
    return dt.datetime(2024, 1, 1) + dt.timedelta(days=n)


def test_first_claims_are_forgotten_after_their_time(spark, tmp_path):
    batches = [[(_day(0), 1, "a"), (_day(0), 1, "a"), (_day(1), 2, "a")], [(_day(2), 1, "a")], [(_day(40), 3, "a")], [(_day(41), 4, "a")], [(_day(42), 1, "a")]]
    got = support.run_available(support.first_claims(_stream(spark, tmp_path, batches), within="3 days"), "append").drop("batch")
    # the claim of day 2 repeats that of day 0; the one of day 42 is a new first
    assert sorted(map(tuple, got.collect())) == [(1, "a"), (1, "a"), (2, "a"), (3, "a"), (4, "a")]


def test_sources_are_counted_over_batches(spark, tmp_path):
    batches = [[(_day(0), 1, "a"), (_day(0), 1, "b")], [(_day(1), 1, "a"), (_day(1), 2, "c")], [(_day(2), 1, "c")]]
    rows = support.run_available(support.distinct_sources(_stream(spark, tmp_path, batches)), "update")
    assert sorted(map(tuple, support.latest(rows, "user_id").collect())) == [(1, 3), (2, 1)]
