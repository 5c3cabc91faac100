"""Counts of units and of neighbouring pairs: the one large shuffle, of no more keys than distinct pairs a task."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import BEGIN, END, slices

#: Distinct words that a task holds before it passes on their counts.
HELD = 200_000


def _framed(sents: DataFrame) -> DataFrame:
    return sents.filter("n > 0").select(F.concat(F.array(F.lit(BEGIN)), "units", F.array(F.lit(END))).alias("u"))


def unigrams(sents: DataFrame) -> DataFrame:
    """x, r_x; the sentence marks count too."""
    return _framed(sents).select(F.explode("u").alias("x")).groupBy("x").agg(F.count("*").alias("r_x"))


def bigrams(sents: DataFrame, min_count: int = 1) -> DataFrame:
    """x, y, r_xy; pairs with a sentence mark count too. min_count prunes an open vocabulary of tokens."""
    pair = F.arrays_zip(F.slice("u", F.lit(1), F.size("u") - 1).alias("x"), F.slice("u", F.lit(2), F.size("u") - 1).alias("y"))
    out = _framed(sents).select(F.explode(pair).alias("p")).groupBy(F.col("p")["x"].alias("x"), F.col("p")["y"].alias("y")).agg(F.count("*").alias("r_xy"))
    return out.filter(F.col("r_xy") >= min_count) if min_count > 1 else out


def counted(clauses: DataFrame) -> DataFrame:
    """x, y, n: the words of clauses (y null) and the pairs of neighbouring units, marks included, with their counts. Both
    from one pass: equal to lexicon.word_counts and to bigrams of the sentences, for clauses of letters and spaces."""

    def run(batches: Iterator) -> Iterator:
        from collections import Counter

        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        words, pairs = Counter(), Counter()

        def passed_on():
            for table in (words, pairs):
                rows = list(table.items())
                xs, ys = ([k for k, _ in rows], [None] * len(rows)) if table is words else ([chr(k >> 21) for k, _ in rows], [chr(k & 0x1FFFFF) for k, _ in rows])
                yield pa.RecordBatch.from_arrays([pa.array(xs, pa.string()), pa.array(ys, pa.string()), pa.array([n for _, n in rows], pa.int64())], names=["x", "y", "n"])
                table.clear()

        for whole in batches:
            for lo, hi in slices(pc.binary_length(whole.column(0)).to_pylist()):
                said = whole.column(0).slice(lo, hi - lo).to_pylist()
                for c in said:
                    words.update(c.split(" "))
                line = "".join(f"{BEGIN}{c}{END}" for c in said if c.strip(" ")).replace(" ", "")
                u = np.frombuffer(line.encode("utf-32-le"), np.uint32).astype(np.int64)
                every = (u[:-1] << 21 | u[1:])[~((u[:-1] == ord(END)) & (u[1:] == ord(BEGIN)))]
                names, n = np.unique(every, return_counts=True)
                for k, m in zip(names.tolist(), n.tolist()):
                    pairs[k] += m
                if len(words) > HELD:
                    yield from passed_on()
        yield from passed_on()

    return clauses.select("clause").mapInArrow(run, "x string, y string, n bigint").groupBy("x", "y").agg(F.sum("n").alias("n"))


def unigrams_of(bigrams: DataFrame) -> DataFrame:
    """unigrams from unpruned bigrams, without a second pass over the text: every unit but the end mark begins one
    pair each time it occurs, and there are as many end marks as begin marks."""
    firsts = bigrams.groupBy("x").agg(F.sum("r_xy").alias("r_x"))
    ends = bigrams.filter(F.col("x") == BEGIN).agg(F.sum("r_xy").alias("r_x")).filter("r_x IS NOT NULL").select(F.lit(END).alias("x"), "r_x")
    return firsts.unionByName(ends)


def merge(tables: list[DataFrame], keys: list[str], value: str) -> DataFrame:
    """Counts add: tables of days, or of batches of a stream, are summed."""
    every = tables[0]
    for t in tables[1:]:
        every = every.unionByName(t)
    return every.groupBy(*keys).agg(F.sum(value).alias(value))
