"""A corpus from raw documents to token ids: five stages, each written as Parquet and read again by the next.

Every stage works on all rows that its predecessor kept, and all but the last return the columns of documents.
Rows without an id pass the stages that decide by id; null texts are scored and coded as empty texts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gaprank.llm import bpe, decontaminate, minhash_dedup, ordinal_quality, surrogates
from gaprank.llm.common import stored, table
from gaprank.llm.queries_text import GRADES, surrogate_key
from gaprank.llm.queries_tokens import tokenizer_path


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the documents that the classifier accepts: those surely enough of the highest grade."""
    model = ordinal_quality.train(docs, ordinal_quality.ratings_of(table(spark, sf_dir, "labels")), GRADES)
    return ordinal_quality.score(docs, model, whole=True).filter("accepted").select("row.*")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the document with the smallest id of each group; of rows that repeat an id and its text, one."""
    kept = minhash_dedup.near_duplicates(docs).filter("kept AND doc_id IS NOT NULL").select(F.col("doc_id").alias("id")).distinct()
    rows = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("row"), F.col("doc_id").alias("id"), F.md5(F.coalesce("text", F.lit(""))).alias("digest"))
    named = rows.join(kept, "id", "left_semi").dropDuplicates(["id", "digest"])
    return named.unionByName(rows.filter("id IS NULL")).select(*(F.col("row")[c].alias(c) for c in docs.columns))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that overlap a benchmark item."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace personal data by surrogates; n_chars follows the text."""
    free = ["entities", "places"]
    while any(c in docs.columns for c in free):
        free = [c + "_" for c in free]
    out = surrogates.replace(docs, surrogate_key(spark), count_col=free[0], spans_col=free[1])
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(free[0]) > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document that is left, with digests of the ids and of the text decoded from them."""
    coded = bpe.encode_decode(docs, tokenizer_path("byte_bpe_50k.json"))
    return coded.select("doc_id", "n_tokens", "ids", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [("quality classifier", quality), ("MinHash near-dedup", near_duplicates), ("benchmark decontamination", decontamination), ("PII", personal_data), ("BPE encoding and decoding", tokens)]

#: SQL can't express the classifier; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stored(stage(spark, docs, sf_dir), f"stage-{k}")
    return docs
