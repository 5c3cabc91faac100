"""Sentences, their units, and the gaps between neighbouring units."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Marks of the sentence ends.
BEGIN, END = "^", "$"
#: Letters of a slice of sentences that a worker takes at once; a longer sentence is a slice of its own.
SLICE = 1 << 20
BREAKS = r"[.!?,;:\n|]+"
#: Possessive, so that a clause of any length is matched by a loop and not by recursion.
CLAUSE = r"^\p{L}++(?: \p{L}++)++$"


def clauses(df: DataFrame, text_col: str = "text", lang_col: str | None = "lang") -> DataFrame:
    """sent_id, clause, lang: distinct clauses of two words and more and of any length, lower-cased. One shuffle, on the clause."""
    lang = F.col(lang_col) if lang_col else F.lit(None).cast("string")
    cut = df.select(lang.alias("lang"), F.explode(F.split(F.lower(F.col(text_col)), BREAKS)).alias("c")).select("lang", F.trim("c").alias("clause"))
    good = cut.filter(F.col("clause").rlike(CLAUSE))
    return good.groupBy("clause").agg(F.min("lang").alias("lang")).select(F.md5("clause").alias("sent_id"), "clause", "lang")


def sentences(df: DataFrame, id_col: str = "sent_id", col: str = "clause", unit: str = "char") -> DataFrame:
    """sent_id, units, n. unit 'char': code points without white space; 'token': words between spaces."""
    text = F.coalesce(F.col(col), F.lit(""))
    if unit == "char":
        units = F.filter(F.split(F.regexp_replace(text, r"\s+", ""), ""), lambda c: c != "")
    else:
        units = F.filter(F.split(text, r"\s+"), lambda c: c != "")
    return df.select(F.col(id_col).alias("sent_id"), units.alias("units")).withColumn("n", F.size("units"))


def apply_stoplist(df: DataFrame, stop: list[str]) -> DataFrame:
    """Stop units act as white space: pieces of each sentence as sentences of their own (sent_id, piece, units, n)."""
    marked = F.transform("units", lambda u: F.when(u.isin(stop), F.lit(" ")).otherwise(u))
    pieces = F.filter(F.split(F.array_join(marked, ""), " +"), lambda p: p != "")
    out = df.select("sent_id", F.posexplode(pieces).alias("piece", "text"))
    return out.select("sent_id", "piece", F.split("text", "").alias("units")).withColumn("n", F.size("units"))


def split_long(df: DataFrame, max_units: int) -> DataFrame:
    """Sentences longer than max_units in pieces that overlap by two units."""
    step = max_units - 2
    starts = F.sequence(F.lit(1), F.greatest(F.col("n") - 2, F.lit(1)), F.lit(step))
    out = df.select("sent_id", "units", F.posexplode(starts).alias("piece", "start"))
    return out.select("sent_id", "piece", F.slice("units", F.col("start"), F.lit(max_units)).alias("units")).withColumn("n", F.size("units"))


def ends(pieces: Column) -> Column:
    """Where each string of an array ends if they stand one after the other; linear in their length."""
    line = F.array_join(F.transform(pieces, lambda p: F.repeat(F.lit("x"), F.length(p))), "/")
    marks = F.filter(F.transform(F.split(line, ""), lambda c, i: F.when(c == "/", i)), lambda i: i.isNotNull())
    return F.when(F.size(pieces) == 0, F.array().cast("array<int>")).otherwise(F.transform(F.concat(marks, F.array(F.length(line))), lambda i, k: i - k))


def gap_structs(units: Column, n: Column) -> Column:
    """ix, v, x, y, w of each gap: the units on both sides and theirs, sentence ends marked."""
    at = lambda i: F.get(units, i)
    return F.when(n < 2, F.array().cast("array<struct<ix:int,v:string,x:string,y:string,w:string>>")).otherwise(
        F.transform(
            F.sequence(F.lit(1), F.greatest(n - 1, F.lit(1))),
            lambda i: F.struct(i.alias("ix"), F.coalesce(at(i - 2), F.lit(BEGIN)).alias("v"), at(i - 1).alias("x"), at(i).alias("y"), F.coalesce(at(i + 1), F.lit(END)).alias("w")),
        )
    )


def gaps(sents: DataFrame) -> DataFrame:
    """One row per gap (sent_id, ix, v, x, y, w); a sentence of n units has n - 1. No window, no shuffle."""
    return sents.select("sent_id", F.explode(gap_structs(F.col("units"), F.col("n"))).alias("g")).select("sent_id", "g.*")


def slices(lens, most: int = SLICE) -> Iterator[tuple[int, int]]:
    """Ranges of sentences of `most` letters together, or of one sentence."""
    lo, size = 0, 0
    for i, n in enumerate(lens):
        if i > lo and size + n > most:
            yield lo, i
            lo, size = i, 0
        size += n
    if lo < len(lens):
        yield lo, len(lens)


def lists(values, lens):
    """An Arrow array of lists of the given lengths, one after the other."""
    import numpy as np
    import pyarrow as pa

    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(lens))).astype(np.int32)), values)
