"""Segmentations read off the cut tree, at any granularity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cut_units(units: Column, cuts: Column, n: Column) -> Column:
    """Segments of the units between ascending cut positions."""
    ends = F.concat(cuts, F.array(n))
    starts = F.concat(F.array(F.lit(0)), cuts)
    return F.when(n == 0, F.array().cast("array<string>")).otherwise(F.transform(F.arrays_zip(starts.alias("a"), ends.alias("b")), lambda p: F.array_join(F.slice(units, p["a"] + 1, p["b"] - p["a"]), "")))


def _segments(spans: DataFrame, keep) -> DataFrame:
    cuts = F.transform(F.filter("spans", keep), lambda s: s["ix"])
    return spans.select("sent_id", "units", "n", F.array_sort(cuts).alias("cuts")).select("sent_id", "cuts", cut_units(F.col("units"), F.col("cuts"), F.col("n")).alias("segments"))


def by_length(spans: DataFrame, stop: int = 2) -> DataFrame:
    """Cut every node longer than `stop` units."""
    return _segments(spans, lambda s: s["span_len"] > stop)


def by_depth(spans: DataFrame, levels: int) -> DataFrame:
    """Cut the upper `levels` levels of the tree."""
    return _segments(spans, lambda s: s["depth"] < levels)


def by_cuts(collected: DataFrame, k: int | str) -> DataFrame:
    """Cut the k weakest gaps of every sentence; k may name a column."""
    order = F.slice(F.array_sort(F.transform("g", lambda x: F.struct(x["ias"].alias("ias"), x["ix"].alias("ix")))), F.lit(1), F.col(k) if isinstance(k, str) else F.lit(k))
    cuts = F.array_sort(F.transform(order, lambda x: x["ix"]))
    return collected.select("sent_id", "units", "n", cuts.alias("cuts")).select("sent_id", "cuts", cut_units(F.col("units"), F.col("cuts"), F.col("n")).alias("segments"))


def by_threshold(collected: DataFrame, bound: float) -> DataFrame:
    """Cut the gaps weaker than `bound`."""
    cuts = F.transform(F.filter("g", lambda x: x["ias"] < bound), lambda x: x["ix"])
    return collected.select("sent_id", "units", "n", cuts.alias("cuts")).select("sent_id", "cuts", cut_units(F.col("units"), F.col("cuts"), F.col("n")).alias("segments"))


def levels(spans: DataFrame, stops: list[int]) -> DataFrame:
    """sent_id, levels: a map from stop length to segments, all from one tree."""
    cuts = lambda stop: F.array_sort(F.transform(F.filter("spans", lambda s: s["span_len"] > stop), lambda s: s["ix"]))
    return spans.select("sent_id", F.map_from_arrays(F.array(*map(F.lit, stops)), F.array(*(cut_units(F.col("units"), cuts(s), F.col("n")) for s in stops))).alias("levels"))


def novel_words(segments: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Distinct segments of two units and more that the lexicon lacks, with their counts."""
    words = segments.select(F.explode("segments").alias("term")).filter(F.length("term") >= 2).groupBy("term").agg(F.count("*").alias("n"))
    return words.join(lexicon.select("term"), "term", "left_anti")
