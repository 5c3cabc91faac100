"""Functions for SQL users: gap_spans, cut_segments, segment_levels (a table function), rank_precision_agg."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.tree import nodes

_NODE = "array<struct<ix:int,span_lo:int,span_hi:int,span_len:int,depth:int>>"


def _spans(ias: list[float]) -> list[dict]:
    return [{"ix": i + 1, "span_lo": a, "span_hi": b, "span_len": b - a, "depth": d} for i, (a, b, d) in enumerate(nodes(list(ias), len(ias) + 1))]


def gap_spans(ias: pd.Series) -> pd.Series:
    """Cut-tree nodes of an array of strengths; null gives an empty array."""
    return ias.map(lambda x: [] if x is None else _spans(x))


class SegmentLevels:
    """segment_levels(units, strengths): the segments of every stop length from 1 to the sentence's."""

    def eval(self, units: list, ias: list):
        units = list(units or [])
        found = _spans(list(ias or []))
        for stop in range(1, len(units) + 1):
            cuts = [0, *(s["ix"] for s in found if s["span_len"] > stop), len(units)]
            for k, (a, b) in enumerate(zip(cuts, cuts[1:])):
                yield stop, k, "".join(units[a:b])


def rank_precision_agg(ias: pd.Series, grade: pd.Series) -> float:
    """Rank precision of one group of gaps (strict ties): for groups of a sentence's size."""
    s, g = ias.to_numpy(), grade.to_numpy()
    over = g[:, None] > g[None, :]
    return float(1 - (over & (s[:, None] < s[None, :])).sum() / max(1, over.sum()))


#: SQL text of the pure-SQL function: units, ascending cuts, and the segment wanted (from 1).
CUT_SEGMENTS = "CREATE OR REPLACE TEMPORARY FUNCTION cut_segments(units ARRAY<STRING>, cuts ARRAY<INT>, k INT) RETURNS STRING RETURN array_join(slice(units, coalesce(get(cuts, k - 2), 0) + 1, coalesce(get(cuts, k - 1), size(units)) - coalesce(get(cuts, k - 2), 0)), '')"


def register(spark: SparkSession) -> None:
    spark.udf.register("gap_spans", pandas_udf(gap_spans, _NODE))
    spark.udf.register("rank_precision_agg", pandas_udf(rank_precision_agg, "double"))
    spark.udtf.register("segment_levels", udtf(SegmentLevels, returnType="level: int, ix: int, segment: string"))
    spark.sql(CUT_SEGMENTS)


def views(gaps: DataFrame, bigrams: DataFrame, scores: DataFrame, segments: DataFrame) -> None:
    """The engine's tables under fixed names, for spark.sql."""
    for name, df in (("gaps", gaps), ("bigram_stats", bigrams), ("gap_scores", scores), ("segments", segments)):
        df.createOrReplaceTempView(name)


def dot(a, b):
    """Dot product of two array columns."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
