"""Streams: counts that grow with a log, scoring of arriving queries, event windows with late rows."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import stats, text
from ..sources.tables import SCHEMAS


def log(spark: SparkSession, folder: str, name: str, pattern: str | None = None, files_per_batch: int = 1) -> DataFrame:
    """A table's files as they arrive in a folder."""
    reader = spark.readStream.schema(SCHEMAS[name]).option("maxFilesPerTrigger", files_per_batch)
    return (reader.option("pathGlobFilter", pattern) if pattern else reader).parquet(folder)


def clause_stream(df: DataFrame) -> DataFrame:
    """id, clause of arriving texts, duplicates kept: counts of a log weigh repeated queries."""
    cut = df.select(F.explode(F.split(F.lower("text"), text.BREAKS)).alias("c")).select(F.trim("c").alias("clause"))
    return cut.filter(F.col("clause").rlike(text.CLAUSE)).withColumn("sent_id", F.md5("clause"))


def bigram_counts(df: DataFrame) -> DataFrame:
    """x, y, r_xy over all texts so far (complete or update mode); the same aggregate serves batches."""
    return stats.bigrams(text.sentences(clause_stream(df)))


def score_arrivals(df: DataFrame, spans_of) -> DataFrame:
    """Cut trees of arriving queries: the static pair table is broadcast to every batch, nothing is kept."""
    return spans_of(text.sentences(clause_stream(df)))


def timed(events: DataFrame) -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    w = timed(events).withWatermark("at", late).groupBy(F.window("at", width).alias("w"), "event_type")
    return w.agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    w = timed(events).withWatermark("at", late).groupBy(F.window("at", width, step).alias("w"))
    return w.agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    w = timed(events).withWatermark("at", late).groupBy(F.session_window("at", gap).alias("w"), "user_id")
    return w.agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def once(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Each event id once, within the watermark."""
    return timed(events).withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def late_rows(events: DataFrame, boundary: str) -> DataFrame:
    """Rows older than a boundary, by day: what a watermark at the boundary would drop."""
    return timed(events).filter(F.col("at") < F.lit(boundary).cast("timestamp")).groupBy(F.date_trunc("day", "at").alias("day")).agg(F.count("*").alias("n"))


def token_pairs(events: DataFrame) -> DataFrame:
    """user_id, x, y: each event's type after the user's one before, also across batches (kept state: one unit a user).

    Events of a user are taken in the order of their id within a batch.
    """
    schema = T.StructType([T.StructField("user_id", T.LongType()), T.StructField("x", T.StringType()), T.StructField("y", T.StringType())])

    def step(key, frames: Iterator, state) -> Iterator:
        import pandas as pd

        last = state.get[0] if state.exists else text.BEGIN
        rows = pd.concat(list(frames)).sort_values("event_id")["event_type"].tolist()
        pairs = list(zip([last, *rows], rows))
        state.update((rows[-1],))
        yield pd.DataFrame({"user_id": key[0], "x": [p[0] for p in pairs], "y": [p[1] for p in pairs]})

    return events.select("user_id", "event_id", "event_type").groupBy("user_id").applyInPandasWithState(step, schema, "last string", "append", "NoTimeout")


def run_to_end(df: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Run a stream over all files that are there, into a table in memory; for tests and small results."""
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
