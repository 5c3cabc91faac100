"""Streams give what their batch twins give."""

import tempfile
from datetime import timedelta

import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from gaprank.operators import text
from gaprank.plans import rowlocal
from gaprank.plans.workloads import FIXED, Data
from gaprank.sources.tables import table
from gaprank.streaming import streams


def test_bigram_stream_equals_batch(spark, sf):
    with tempfile.TemporaryDirectory() as d:
        s = streams.bigram_counts(streams.log(spark, sf, "conversations", "conversations.parquet"))
        got = streams.run_to_end(s, "bigram_stream", "complete", f"file://{d}")
        want = streams.bigram_counts(table(spark, sf, "conversations"))
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_windows_equal_batch(spark, sf):
    with tempfile.TemporaryDirectory() as d:
        s = streams.tumbling(streams.log(spark, sf, "events", "events.parquet"))
        got = {tuple(r) for r in streams.run_to_end(s, "tumbling", "append", f"file://{d}").collect()}
        want = {tuple(r) for r in streams.tumbling(table(spark, sf, "events")).collect()}
        assert got <= want and len(want) - len(got) <= 20  # windows still open at the end are not emitted


def test_token_pairs_across_batches(spark, sf):
    with tempfile.TemporaryDirectory() as d:
        events = table(spark, sf, "events").orderBy("event_id")
        events.filter("event_id < 500").coalesce(1).write.parquet(f"{d}/in/a.parquet")
        events.filter("event_id >= 500").coalesce(1).write.parquet(f"{d}/in/b.parquet")
        s = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{d}/in")
        got = streams.run_to_end(streams.token_pairs(s), "token_pairs", "append", f"file://{d}/cp")
        assert got.count() == 1000
        assert got.filter(F.col("x") == "^").count() == events.select("user_id").distinct().count()


def batches(spark, folder, n=4, late=False):
    """events as n files in order of time; with late, the first rows of the log once more, in a last file of their own."""
    events = table(spark, "/root/testdata/sf0.001", "events")
    cut = events.withColumn("part", F.ntile(n).over(Window.orderBy("ts", "event_id")))
    for k in range(1, n + 1):
        cut.filter(F.col("part") == k).drop("part").coalesce(1).write.parquet(f"{folder}/in/{k}.parquet")
    if late:
        events.orderBy("ts").limit(20).coalesce(1).write.parquet(f"{folder}/in/{n + 1}.parquet")
    s = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{folder}/in")
    return events, s


@pytest.mark.parametrize("name", ["sliding", "sessions"])
def test_further_windows_equal_batch(spark, name):
    with tempfile.TemporaryDirectory() as d:
        events, s = batches(spark, d)
        make = getattr(streams, name)
        got = {tuple(r) for r in streams.run_to_end(make(s), f"stream_{name}", "append", f"file://{d}/cp").collect()}
        want = {tuple(r) for r in make(events).collect()}
        last = events.agg(F.max(F.col("ts").cast("timestamp"))).first()[0]
        closed = {w for w in want if w[2 if name == "sessions" else 0] < last - timedelta(hours=3)}
        assert got <= want and closed <= got


def test_late_rows_are_dropped_from_windows(spark):
    with tempfile.TemporaryDirectory() as d:
        events, s = batches(spark, d, late=True)
        got = {tuple(r) for r in streams.run_to_end(streams.tumbling(s), "late_tumbling", "append", f"file://{d}/cp").collect()}
        assert got <= {tuple(r) for r in streams.tumbling(events).collect()}  # rows behind the watermark changed no window


def test_ids_are_taken_once(spark):
    with tempfile.TemporaryDirectory() as d:
        events = table(spark, "/root/testdata/sf0.001", "events")
        events.union(events.limit(300)).coalesce(1).write.parquet(f"{d}/in/a.parquet")
        s = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").parquet(f"{d}/in")
        got = streams.run_to_end(streams.once(s, "30 days"), "once_events", "append", f"file://{d}/cp")
        assert got.count() == events.count() == got.select("event_id").distinct().count()


def test_arrivals_are_scored(spark, sf):
    data = Data(spark, sf)
    spans_of = lambda sents: rowlocal.spans(sents, data.pairs, data.unigrams, data.bigrams, FIXED)
    with tempfile.TemporaryDirectory() as d:
        s = streams.score_arrivals(streams.log(spark, sf, "conversations", "conversations.parquet"), spans_of)
        got = streams.run_to_end(s, "arrivals", "append", f"file://{d}")
        want = spans_of(text.sentences(streams.clause_stream(table(spark, sf, "conversations"))))
        assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
