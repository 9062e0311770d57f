"""Streams replayed in files against batch results, formats, sorted sinks and the catalogue's completeness."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from procnet.plans import catalog
from procnet.plans.limits import Limits
from procnet.plans.network import Network
from procnet.plans.planner import plan
from procnet.sources import tables as io
from procnet.streaming import streams


@pytest.fixture(scope="module")
def events(spark):
    return spark.range(60).select(F.col("id").alias("event_id"), F.timestamp_seconds(1_700_000_000 + F.col("id") * 600).alias("ts"), (F.col("id") % 3).alias("user_id"), F.when(F.col("id") % 2 == 0, "click").otherwise("purchase").alias("event_type"), (F.xxhash64("id") % 100).cast("double").alias("value")).checkpoint()


def test_sorted_runs_are_idempotent(spark, events):
    stream, _ = streams.arriving(spark, events, 3)
    path = io.scratch(spark, "runs")
    state = streams.maintain_sorted(stream, spark, "value", "event_id", path, Limits(8))
    streams.maintain_sorted(stream, spark, "value", "event_id", path, Limits(8), state)  # nothing new arrived
    got = streams.merged_runs(spark, path, Limits(8)).orderBy("ordinal").collect()
    assert [(r.value, r.event_id) for r in got] == sorted((r.value, r.event_id) for r in events.collect())


def test_runs_merge_as_they_arrive(spark, events):
    stream, _ = streams.arriving(spark, events, 7)
    path = io.scratch(spark, "runs")
    streams.maintain_sorted(stream, spark, "value", "event_id", path, Limits(8))
    assert streams.run_starts(6) == [0, 4, 6] and streams.run_starts(7) == [0] and streams.run_starts(0) == [0]
    for first, last in ((0, 3), (4, 5), (6, 6)):  # the runs that count are sorted and whole
        run = spark.read.parquet(f"{path}/first={first}-last={last}").orderBy("pos").collect()
        assert [r.pos for r in run] == list(range(len(run))) and [r.row.value for r in run] == sorted(r.row.value for r in run)
    got = streams.merged_runs(spark, path, Limits(8)).orderBy("ordinal").collect()
    assert [(r.value, r.event_id) for r in got] == sorted((r.value, r.event_id) for r in events.collect())


def test_copies_and_late_rows(spark, events):
    stream, _ = streams.arriving(spark, events, 3, copies=True)
    assert streams.drained(streams.dedup(stream, ["event_id"]), spark).count() == 60
    late = events.withColumn("event_id", 59 - F.col("event_id"))  # files arrive newest first
    stream, _ = streams.arriving(spark, late, 3)
    counted = streams.drained(streams.window_counts(stream, "1 hour", late="1 hour"), spark).agg(F.sum("n")).first()[0] or 0
    assert counted < 60


def test_formats_and_sorted_sink(spark):
    df = spark.range(50).select("id", F.col("id").cast("string").alias("s"))
    for fmt in ("csv", "json", "orc", "parquet"):
        path = io.scratch(spark, fmt)
        io.write(df, fmt, path)
        assert io.read(spark, fmt, path, df.schema).exceptAll(df).count() == 0
    path = io.scratch(spark, "sorted")
    io.write_sorted(df.withColumn("ordinal", F.col("id")), path, "id", "id", 10)
    assert sorted(r.id for r in io.read_sorted(spark, path, 12, 25, 10).collect()) == list(range(12, 25))


def test_catalogue_and_planner():
    names = entry.queries()
    assert set(catalog.ORACLE) <= set(catalog.QUERIES) <= set(names) and set(entry.oracle_sql()) <= set(names)
    assert plan(500, Limits(625)).method == "one_process" and plan(15000, Limits(625)).method == "four_stage"
    assert plan(15000, Limits(100)).method == "recursive" and plan(15000, Limits(625), payload_bytes=100).carry == "late"
    assert Network().shape() == (0, 0, 0)


def test_reordered_rows_do_not_depend_on_the_files(spark, events):
    out = []
    for files in (2, 6):
        got = streams.drained(streams.reorder(streams.arriving(spark, events, files)[0], "1 hour"), spark).collect()
        out.append(sorted((r.user_id, r.place, r.event_id) for r in got))
    assert out[0] == out[1] and 0 < len(out[0]) < 60
    assert all(a[0] != b[0] or (a[1] + 1 == b[1] and a[2] < b[2]) for a, b in zip(out[0], out[0][1:]))
