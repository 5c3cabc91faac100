"""Word lists from the delimited clauses of the statistics split."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def word_counts(clauses: DataFrame) -> DataFrame:
    """term, len, df: every word of the clauses with its count."""
    words = clauses.select(F.explode(F.split("clause", " ")).alias("term"))
    return words.groupBy("term").agg(F.count("*").alias("df")).select("term", F.length("term").alias("len"), "df")


def build(clauses: DataFrame, size: int = 100, min_df: int = 1) -> DataFrame:
    """The `size` most frequent words of two letters and more; ties by term."""
    return top(word_counts(clauses), size, min_df)


def top(words: DataFrame, size: int = 100, min_df: int = 1) -> DataFrame:
    """build, from counted words."""
    return words.filter((F.col("len") >= 2) & (F.col("df") >= min_df)).orderBy(F.desc("df"), "term").limit(size)


def matching(clauses: DataFrame, min_df: int = 2) -> DataFrame:
    """Words of the matching baselines: all that occur min_df times."""
    return word_counts(clauses).filter(F.col("df") >= min_df)


def inner_bigrams(lexicon: DataFrame) -> DataFrame:
    """x, y of every pair of neighbours inside a term."""
    u = F.split("term", "")
    pair = F.arrays_zip(F.slice(u, F.lit(1), F.size(u) - 1).alias("x"), F.slice(u, F.lit(2), F.size(u) - 1).alias("y"))
    return lexicon.filter("len >= 2").select(F.explode(pair).alias("p")).select(F.col("p")["x"].alias("x"), F.col("p")["y"].alias("y")).distinct()
