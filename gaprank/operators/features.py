"""The four features of a gap: mutual information, difference of t-scores, dictionary bit, frequency.

Everything that depends on a pair of units only is computed once for each distinct pair; a gap then needs
three look-ups of that table, for the pairs left of it, across it and right of it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import sizing
from .text import BEGIN, END

UNSEEN = 0.5
NAMES = ("mi", "dts", "dict", "freq")


def _marked(c: str) -> Column:
    return F.col(c).isin(BEGIN, END)


def totals(unigrams: DataFrame, bigrams: DataFrame) -> DataFrame:
    """One row: n1 units and n2 pairs without sentence marks."""
    n1 = unigrams.filter(~_marked("x")).agg(F.sum("r_x").alias("n1"))
    n2 = bigrams.filter(~_marked("x") & ~_marked("y")).agg(F.sum("r_xy").alias("n2"))
    return n1.join(F.broadcast(n2))  # one row each


def mutual_information(r_xy: Column, r_x: Column, r_y: Column, n1: Column, n2: Column) -> Column:
    return F.log2((r_xy / n2) / ((r_x / n1) * (r_y / n1)))


def bigram_table(unigrams: DataFrame, bigrams: DataFrame, inner: DataFrame | None = None) -> DataFrame:
    """x, y, r_xy, mi, ratio, var, dict of every counted pair; pairs with a sentence mark have no mi.

    inner: pairs inside dictionary terms; those that were never counted join the table with r_xy 0.
    """
    left, right = unigrams.select("x", "r_x"), unigrams.select(F.col("x").alias("y"), F.col("r_x").alias("r_y"))
    pairs = bigrams
    if inner is not None:
        pairs = bigrams.join(inner.withColumn("dict", F.lit(1)), ["x", "y"], "full").select("x", "y", F.coalesce("r_xy", F.lit(0)).alias("r_xy"), F.coalesce("dict", F.lit(0)).alias("dict"))
    else:
        pairs = bigrams.withColumn("dict", F.lit(0))
    few = sizing.bytes_of(unigrams, ("x",)) <= sizing.BROADCAST_BYTES
    hint = F.broadcast if few else (lambda df: df)
    both = pairs.join(hint(left), "x", "left").join(hint(right), "y", "left").join(F.broadcast(totals(unigrams, bigrams)))
    count = lambda c: F.when(F.coalesce(F.col(c), F.lit(0)) > 0, F.col(c)).otherwise(F.lit(UNSEEN))
    mi = F.when(~_marked("x") & ~_marked("y"), mutual_information(count("r_xy"), count("r_x"), count("r_y"), F.col("n1"), F.col("n2")))
    r_x = F.coalesce("r_x", F.lit(0)).cast("double")
    return both.select(
        "x", "y", "r_xy", mi.alias("mi"), F.when(r_x > 0, F.col("r_xy") / r_x).otherwise(F.lit(0.0)).alias("ratio"), F.when(r_x > 0, F.col("r_xy") / (r_x * r_x)).otherwise(F.lit(0.0)).alias("var"), "dict"
    )


def t_score(ratio_l: Column, var_l: Column, ratio_r: Column, var_r: Column) -> Column:
    """Which neighbour binds the middle unit: above 0 the right one, below 0 the left one; 0 where nothing was counted."""
    spread = var_l + var_r
    return F.when(spread > 0, (ratio_r - ratio_l) / F.sqrt(F.when(spread > 0, spread).otherwise(F.lit(1.0)))).otherwise(F.lit(0.0))


def binding_side(t: Column) -> Column:
    return F.when(t > 0, "right").when(t < 0, "left").otherwise("none")


def looked_up(gaps: DataFrame, table: DataFrame, limit: int | None = None) -> DataFrame:
    """gaps with the table's columns for the pairs (v, x), (x, y) and (y, w), prefixed l_, m_ and r_; unseen pairs are 0.

    The table is broadcast for each of the three look-ups if all three stay within the limit of bytes together. A larger
    table (open token vocabularies) is joined by shuffles.
    """
    hint = F.broadcast if 3 * sizing.bytes_of(table, ("x", "y")) <= (sizing.BROADCAST_BYTES if limit is None else limit) else (lambda df: df)
    sides, across = hint(table.select("x", "y", "ratio", "var", "r_xy")), hint(table.select("x", "y", "ratio", "var", "r_xy", "mi", "dict"))
    out = gaps
    for p, a, b, pairs in (("l_", "v", "x", sides), ("m_", "x", "y", across), ("r_", "y", "w", sides)):
        met = out.alias("g").join(pairs.alias("t"), (F.col(f"g.{a}") == F.col("t.x")) & (F.col(f"g.{b}") == F.col("t.y")), "left")
        named = {"r_xy": "n"}
        out = met.select("g.*", *(F.col(f"t.{c}").alias(p + named.get(c, c)) for c in pairs.columns[2:]))
    zero = {c: 0.0 for c in ("l_ratio", "l_var", "m_ratio", "m_var", "r_ratio", "r_var")}
    return out.fillna(zero)


def dts(boundary: str = "sentinel") -> Column:
    """Difference of t-scores of a looked-up gap. boundary: 'sentinel' counts sentence marks like units; 'absent' takes a
    missing neighbour as never counted; 'zero' sets the t-score next to it to 0."""
    l_r, l_v, r_r, r_v = F.col("l_ratio"), F.col("l_var"), F.col("r_ratio"), F.col("r_var")
    if boundary == "absent":
        l_r, l_v = (F.when(_marked("v"), F.lit(0.0)).otherwise(c) for c in (l_r, l_v))
        r_r, r_v = (F.when(_marked("w"), F.lit(0.0)).otherwise(c) for c in (r_r, r_v))
    left, right = t_score(l_r, l_v, F.col("m_ratio"), F.col("m_var")), t_score(F.col("m_ratio"), F.col("m_var"), r_r, r_v)
    if boundary == "zero":
        left, right = F.when(_marked("v"), F.lit(0.0)).otherwise(left), F.when(_marked("w"), F.lit(0.0)).otherwise(right)
    return left - right


def assemble(gaps: DataFrame, table: DataFrame, unigrams: DataFrame, bigrams: DataFrame, boundary: str = "sentinel", limit: int | None = None) -> DataFrame:
    """sent_id, ix, mi, dts, dict, freq. A pair that was never counted gets the mi of UNSEEN occurrences."""
    at = looked_up(gaps, table, limit)
    hint = F.broadcast if sizing.bytes_of(unigrams, ("x",)) <= (sizing.BROADCAST_BYTES if limit is None else limit) else (lambda df: df)
    left, right = unigrams.select(F.col("x").alias("ux"), F.col("r_x").alias("rx")), unigrams.select(F.col("x").alias("uy"), F.col("r_x").alias("ry"))
    at = at.join(hint(left), F.col("x") == F.col("ux"), "left").join(hint(right), F.col("y") == F.col("uy"), "left").join(F.broadcast(totals(unigrams, bigrams)))
    count = lambda c: F.coalesce(F.col(c).cast("double"), F.lit(UNSEEN))
    unseen = mutual_information(F.lit(UNSEEN), count("rx"), count("ry"), F.col("n1"), F.col("n2"))
    return at.select(
        "sent_id", "ix", F.round(F.coalesce("m_mi", unseen), 6).alias("mi"), F.round(dts(boundary), 6).alias("dts"), F.coalesce("m_dict", F.lit(0)).cast("int").alias("dict"), F.coalesce("m_n", F.lit(0)).cast("long").alias("freq")
    )
