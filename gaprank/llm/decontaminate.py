"""Benchmark decontamination by spaced-seed hashing, in DataFrame operations only.

A fixed mask ignores some positions of a window of words, so a window still matches where a word at an
ignored position was substituted. Masked windows of texts and items are joined on their hash, hits on one
diagonal (text position less item position) become one candidate, and a candidate counts once the aligned
words around its hits agree in enough places.
"""

from __future__ import annotations

from itertools import combinations, groupby

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import sent, stored

#: Fixed masks: 1 compares a word, 0 ignores it.
MASKS = ("1110100101", "1101011001", "1011011010")
#: With it, at least one mask fits in every WINDOW of words whichever two of them differ.
COMPLETING = ("1100111001",)
#: Aligned words looked at together, and the least share of them that agree.
WINDOW, AGREE_PERCENT = 13, 80


def whole_masks(n: int) -> list[list[str]]:
    """Masks over all words of an item of n words, by weight; whichever words the verifier lets differ, one mask ignores them all."""
    differ = n * (100 - AGREE_PERCENT) // 100
    parts = min(n, differ + 3)
    masks = ["".join("0" if t * parts // n in out else "1" for t in range(n)) for out in combinations(range(parts), differ)]
    by_weight = groupby(sorted(masks, key=lambda m: m.count("1")), lambda m: m.count("1"))
    return [list(g) for _, g in by_weight]


def tokens(text: Column) -> Column:
    """Lower-cased runs of letters and digits."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def _hashed(words: Column) -> Column:
    return F.transform(words, lambda x: F.xxhash64(x))


def _masked(df: DataFrame, carry: list[str], masks: tuple[str, ...] | list[str]) -> DataFrame:
    """carry, at (first position, from 0) and h of every masked window of the array column w of word hashes.

    The masks have one length and one weight, so a single hash expression serves them all; the generated code stays
    below the size up to which the JVM compiles a method.
    """
    span, m = len(masks[0]), len(masks)
    places = [[o for o, bit in enumerate(mask) if bit == "1"] for mask in masks]
    if any(len(mask) != span or len(p) != len(places[0]) for mask, p in zip(masks, places)):
        raise ValueError("masks need one length and one weight")
    last = F.size("w") * m - (span - 1) * m - 1
    at = df.select(*carry, "w", F.explode(F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))).alias("x"))
    at = at.select(*carry, "w", F.expr(f"cast(x div {m} as int)").alias("at"), (F.col("x") % m).alias("k"))
    place = lambda j: F.col("at") + F.get(F.array(*(F.lit(p[j]) for p in places)), F.col("k"))
    return at.select(*carry, "at", F.xxhash64(F.lit(span), "k", *(F.get("w", place(j)) for j in range(len(places[0])))).alias("h"))


def matches(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", masks: tuple[str, ...] = MASKS) -> DataFrame:
    """doc, item, agree, compared: for each pair of a text and an item that overlap, the best aligned window.

    Texts and items may be null or empty (no match), repeated (each row counts as its id says) and of any
    length; items of fewer than WINDOW words are matched as a whole, those of fewer than five exactly; columns
    other than the four named are not read. Every window that the verifier accepts shares a seed.
    """
    items = stored(benchmark.select(F.col(item_col).alias("item"), tokens(F.col(item_text_col)).alias("q")).filter(F.size("q") > 0), "items")
    masks = tuple(masks) + COMPLETING
    span = max(map(len, masks))
    short = sorted(r[0] for r in items.filter(F.size("q") < WINDOW).select(F.size("q")).distinct().collect())  # below the window: a few lengths
    hashed = items.select("item", _hashed(F.col("q")).alias("w"))
    keys = _masked(hashed, ["item"], masks)
    for n in short:
        for group in whole_masks(n):
            keys = keys.unionByName(_masked(hashed.filter(F.size("w") == n), ["item"], group))
    keys = sent(stored(keys.select("h", "item", F.col("at").alias("item_at")).distinct(), "item-hashes"))
    texts = docs.select(F.col(id_col).alias("doc"), _hashed(tokens(F.col(text_col))).alias("w"))
    hits = _masked(texts, ["doc"], masks)
    for n in short:
        for group in whole_masks(n):
            hits = hits.unionByName(_masked(texts, ["doc"], group))
    hits = hits.join(keys, "h").select("doc", "item", (F.col("at") - F.col("item_at")).alias("diagonal"), "item_at")
    found = stored(hits.groupBy("doc", "item", "diagonal").agg(F.min("item_at").alias("first"), F.max("item_at").alias("last")), "hits")

    # texts of the candidates only are taken up again, and their words compared along the diagonal
    sets = stored(found.groupBy("doc").agg(F.collect_set(F.struct("item", "diagonal", "first", "last")).alias("c")), "candidates")
    both = docs.select(F.col(id_col).alias("doc"), F.col(text_col).alias("t")).join(sent(sets), "doc").select("doc", F.explode("c").alias("c"), tokens(F.col("t")).alias("w"))
    both = both.select("doc", "c.*", "w").join(sent(items), "item")
    lo, hi = F.greatest(F.lit(0), -F.col("diagonal"), F.col("first") - WINDOW), F.least(F.size("q") - 1, F.size("w") - 1 - F.col("diagonal"), F.col("last") + span + WINDOW)
    both = both.withColumn("lo", lo).withColumn("hi", hi).withColumn("compared", F.least(F.lit(WINDOW), F.size("q"))).filter("hi - lo + 1 >= compared")
    agree = F.transform(F.sequence("lo", "hi"), lambda t: F.when(F.get("q", t) == F.get("w", t + F.col("diagonal")), 1).otherwise(0))
    both = both.select("doc", "item", "compared", agree.alias("e"))
    sums = F.transform(F.sequence(F.lit(1), F.size("e") - F.col("compared") + 1), lambda s: F.aggregate(F.slice("e", s, F.col("compared")), F.lit(0), lambda a, x: a + x))
    both = both.select("doc", "item", "compared", F.array_max(sums).alias("agree")).filter(100 * F.col("agree") >= AGREE_PERCENT * F.col("compared"))
    return both.groupBy("doc", "item").agg(F.max(F.struct("agree", "compared")).alias("b")).select("doc", "item", "b.agree", "b.compared")


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **names) -> DataFrame:
    """One row per row of docs: id, contaminated, n_items, item (smallest), agree (most words in a window), kept.

    Rows that share an id are judged together: if one overlaps an item, all go. A null id can't be joined and is never flagged.
    """
    per = matches(docs, benchmark, id_col, text_col, **names).groupBy("doc").agg(F.count("*").alias("n_items"), F.min("item").alias("item"), F.max("agree").cast("long").alias("agree"))
    out = docs.select(F.col(id_col).alias("doc")).join(per, "doc", "left")
    bad = F.col("n_items").isNotNull()
    return out.select(F.col("doc").alias(id_col), bad.alias("contaminated"), F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"), F.col("item").alias("item_id"), F.coalesce("agree", F.lit(0)).cast("long").alias("agree"), (~bad).alias("kept"))


def clean(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **names) -> DataFrame:
    """The rows of docs, all columns, whose id no match has flagged."""
    bad = matches(docs, benchmark, id_col, text_col, **names).select(F.col("doc").alias(id_col)).distinct()
    return docs.join(sent(stored(bad, "flagged")), id_col, "left_anti").select(*docs.columns)
