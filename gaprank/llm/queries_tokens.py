"""Queries of the tokenizer operators (7 and 8)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, token_store
from .common import scratch, table

END_ID = 1


def tokenizer_path(name: str) -> str:
    from gaprank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op7_bpe_pair_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = bpe.encode_decode(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))
    return coded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = token_store.write(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"), scratch(spark, "tokens"), end_id=END_ID)
    return token_store.read(manifest).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


QUERIES = {"op7_bpe_pair_index": op7_bpe_pair_index, "op8_token_files": op8_token_files}
ORACLES: dict[str, str] = {}
