"""Queries of the text operators (3, 4 and 5)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import language_id, ordinal_quality, surrogates
from .common import table

GRADES = 3
#: The key of surrogates comes from this setting of the session; without it the queries use a key for demonstrations.
KEY_SETTING, DEMO_KEY = "spark.gaprank.surrogates.key", "a key for demonstrations"


def surrogate_key(spark: SparkSession) -> bytes:
    return (spark.conf.get(KEY_SETTING, None) or DEMO_KEY).encode()


def quality_model(spark: SparkSession, sf_dir: str) -> ordinal_quality.Model:
    return ordinal_quality.train(table(spark, sf_dir, "documents"), ordinal_quality.ratings_of(table(spark, sf_dir, "labels")), GRADES)


def op3_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ordinal_quality.score(table(spark, sf_dir, "documents"), quality_model(spark, sf_dir))


def op4_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return surrogates.replace(table(spark, sf_dir, "documents"), surrogate_key(spark)).select("doc_id", "text", "n_entities")


def op5_byte_convolution_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    net = language_id.learn(docs.filter(~held_out & F.col("lang").isNotNull()))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    return language_id.predict(docs, net).select("doc_id", held.alias("held_out"), "lang_pred", "score")


QUERIES = {"op3_ordinal_quality": op3_ordinal_quality, "op4_surrogates": op4_surrogates, "op5_byte_convolution_language": op5_byte_convolution_language}
ORACLES: dict[str, str] = {}
