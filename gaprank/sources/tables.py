"""Readers with fixed schemas, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name; its columns are pruned and its filters pushed down by whoever uses it."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def text_lines(spark: SparkSession, path: str) -> DataFrame:
    """One query or term a line."""
    return spark.read.text(path).withColumnRenamed("value", "text")


def dictionary(spark: SparkSession, path: str) -> DataFrame:
    """term, len of a plain word list."""
    return text_lines(spark, path).select(F.lower(F.trim("text")).alias("term")).filter("term <> ''").distinct().withColumn("len", F.length("term"))


def titles(pages: DataFrame) -> DataFrame:
    """page_id, title: the first title element, with the five predefined entities decoded."""
    t = F.regexp_extract("html", r"<title>([^<]*)</title>", 1)
    for entity, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        t = F.replace(t, F.lit(entity), F.lit(char))
    return pages.select("page_id", F.trim(t).alias("title"))


def write_partitioned(df: DataFrame, path: str, by: str = "lang") -> None:
    df.write.mode("overwrite").partitionBy(by).parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """Statistics bucketed by their join key: later joins on it don't shuffle them."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
