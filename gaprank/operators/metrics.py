"""Accuracy measures: rank agreement, boundaries, crossing spans, words, agreement of assessors, retrieval."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import text

#: Units of a block in which overlapping spans are looked for.
BLOCK = 32


def inversions(graded: DataFrame) -> DataFrame:
    """sent_id, inversions, tied, comparable, tau from sent_id, ix, ias, grade (1..3).

    Counts of the lower grades at or below a gap's strength come from a range frame, so no pair of gaps is ever formed.
    """
    s = W.partitionBy("sent_id")
    upto, peers = s.orderBy("ias").rangeBetween(W.unboundedPreceding, W.currentRow), s.orderBy("ias").rangeBetween(W.currentRow, W.currentRow)
    is_ = lambda g: (F.col("grade") == g).cast("long")
    cols = graded.select("sent_id", "grade", "ias", *(F.sum(is_(g)).over(w).alias(f"{n}{g}") for g in (1, 2) for n, w in (("all", s), ("upto", upto), ("peer", peers))))
    lower = lambda n: F.when(F.col("grade") == 3, F.col(f"{n}1") + F.col(f"{n}2")).when(F.col("grade") == 2, F.col(f"{n}1")).otherwise(F.lit(0))
    per = cols.groupBy("sent_id").agg(F.sum(lower("all") - lower("upto")).alias("inversions"), F.sum(lower("peer")).alias("tied"), F.sum(lower("all")).alias("comparable"))
    return with_tau(per)


def with_tau(per: DataFrame) -> DataFrame:
    tau = F.when(F.col("comparable") > 0, F.round(1 - (2 * F.col("inversions") + F.col("tied")) / F.col("comparable"), 6))
    return per.withColumn("tau", tau)


def rank_precision(graded: DataFrame, by: list[str] = (), ties: str = "strict") -> DataFrame:
    """inversions, comparable, tied_pairs, value over all sentences (one row, or one for each value of `by`).

    ties: a tied pair counts 0 ('strict'), one half ('half') or 1 ('pessimistic') as an inversion.
    """
    keys = list(by)
    per = inversions(graded)
    if keys:
        per = per.join(graded.select("sent_id", *keys).distinct(), "sent_id")
    return precision(per, keys, ties)


def precision(per: DataFrame, by: list[str] = (), ties: str = "strict") -> DataFrame:
    """rank_precision from the counts of sentences, as inversions gives them."""
    cost = {"strict": 0.0, "half": 0.5, "pessimistic": 1.0}[ties]
    out = per.groupBy(*by).agg(F.sum("inversions").alias("inversions"), F.sum("comparable").alias("comparable"), F.sum("tied").alias("tied_pairs"))
    return out.withColumn("value", F.when(F.col("comparable") > 0, F.round(1 - (F.col("inversions") + cost * F.col("tied_pairs")) / F.col("comparable"), 6)))


def boundary_precision(spans: DataFrame, gold: DataFrame, stops: list[int], by: list[str] = ()) -> DataFrame:
    """stop, cuts, right_strict (grade 1), right_lenient (grade 1 or 2), strict, lenient for each stop length; `by` names
    columns of gold to part the counts by."""
    at = spans.select("sent_id", F.explode("spans").alias("s")).select("sent_id", "s.ix", "s.span_len").join(gold.select("sent_id", "ix", "grade", *by), ["sent_id", "ix"])
    return boundaries(at, stops, by)


def boundaries(at: DataFrame, stops: list[int], by: list[str] = ()) -> DataFrame:
    """boundary_precision from gaps with span_len and grade. Gaps are counted before stop lengths are told apart: nodes longer than
    all of them count alike."""
    size = F.least("span_len", F.lit(max(stops, default=0) + 1)).alias("span_len")
    counted = at.groupBy(*by, "grade", size).agg(F.count("*").alias("n"))
    cut = counted.select(*by, "grade", "n", F.explode(F.filter(F.array(*map(F.lit, stops)), lambda x: x < F.col("span_len"))).alias("stop"))
    of = lambda keep: F.sum(F.when(keep, F.col("n")).otherwise(F.lit(0)))
    out = cut.groupBy(*by, "stop").agg(F.sum("n").alias("cuts"), of(F.col("grade") == 1).alias("right_strict"), of(F.col("grade") <= 2).alias("right_lenient"))
    return out.select("*", F.round(F.col("right_strict") / F.col("cuts"), 6).alias("strict"), F.round(F.col("right_lenient") / F.col("cuts"), 6).alias("lenient"))


def segment_spans(segments: DataFrame) -> DataFrame:
    """sent_id, a, b of every segment (units a+1..b)."""
    has = segments.filter(F.size("segments") > 0)
    out = has.select("sent_id", F.explode(F.arrays_zip(F.col("segments").alias("w"), text.ends(F.col("segments")).alias("b"))).alias("p"))
    return out.select("sent_id", (F.col("p")["b"] - F.length(F.col("p")["w"])).alias("a"), F.col("p")["b"].alias("b"))


def gold_segments(clauses: DataFrame) -> DataFrame:
    return clauses.select("sent_id", F.split("clause", " ").alias("segments"))


def _pairs(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """Overlapping predicted and gold spans. Spans meet in blocks of units, a pair in the first that both touch, so
    a long sentence doesn't join all its segments with all its words."""
    first = lambda a: F.floor(F.col(a) / BLOCK)
    blocks = lambda a, b: F.explode(F.sequence(first(a), F.floor((F.col(b) - 1) / BLOCK))).alias("block")
    p = segment_spans(pred).select("sent_id", "a", "b", blocks("a", "b"))
    g = segment_spans(gold).select("sent_id", F.col("a").alias("ga"), F.col("b").alias("gb")).select("sent_id", "ga", "gb", blocks("ga", "gb"))
    met = (F.col("a") < F.col("gb")) & (F.col("ga") < F.col("b")) & (F.col("block") == F.greatest(first("a"), first("ga")))
    return p.join(g, ["sent_id", "block"]).filter(met).drop("block")


def crossings(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """sent_id, cuts, crossings (overlapping spans, neither inside the other) of every predicted sentence."""
    crossing = ((F.col("a") < F.col("ga")) & (F.col("b") < F.col("gb"))) | ((F.col("ga") < F.col("a")) & (F.col("gb") < F.col("b")))
    per = _pairs(pred, gold).filter(crossing).groupBy("sent_id").agg(F.count("*").alias("crossings"))
    cuts = pred.select("sent_id", F.greatest(F.size("segments") - 1, F.lit(0)).cast("long").alias("cuts"))
    return cuts.join(per, "sent_id", "left").select("sent_id", "cuts", F.coalesce("crossings", F.lit(0)).alias("crossings"))


def overlaps(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """One row: cuts, crossings, sentences with a crossing."""
    return summed(crossings(pred, gold))


def summed(per: DataFrame, *by: str) -> DataFrame:
    """cuts, crossings and sentences with a crossing, over all sentences or for each value of `by`."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c)
    return per.groupBy(*by).agg(total("cuts"), total("crossings"), F.count_if(F.col("crossings") > 0).alias("sentences"))


def combinatory(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """One row: split (gold words that hold a smaller segment), joined (segments that hold a smaller gold word)."""
    inside = (F.col("ga") <= F.col("a")) & (F.col("b") <= F.col("gb"))
    around = (F.col("a") <= F.col("ga")) & (F.col("gb") <= F.col("b"))
    same = inside & around
    return _pairs(pred, gold).agg(F.count_if(inside & ~same).alias("split"), F.count_if(around & ~same).alias("joined"))


def novel_boundary(pred: DataFrame, clauses: DataFrame, lexicon: DataFrame) -> DataFrame:
    """One row: gold words absent from the lexicon, and those whose two ends are cut with nothing cut inside."""
    gold = gold_segments(clauses)
    words = gold.select("sent_id", F.explode(F.arrays_zip(F.col("segments").alias("term"), text.ends(F.col("segments")).alias("b"))).alias("p")).select("sent_id", "p.term", "p.b")
    new = words.join(lexicon.select("term"), "term", "left_anti").select("sent_id", (F.col("b") - F.length("term")).alias("a"), "b")
    exact = new.join(segment_spans(pred), ["sent_id", "a", "b"], "left_semi").agg(F.count("*").alias("found"))
    return new.agg(F.count("*").alias("words")).join(F.broadcast(exact)).withColumn("value", F.when(F.col("words") > 0, F.round(F.col("found") / F.col("words"), 6)))


def word_prf(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """One row: predicted, gold and matching spans, precision, recall, f."""
    p, g = segment_spans(pred), segment_spans(gold)
    hit = p.join(g, ["sent_id", "a", "b"], "left_semi").agg(F.count("*").alias("hits"))
    out = p.agg(F.count("*").alias("predicted")).join(F.broadcast(g.agg(F.count("*").alias("gold")))).join(F.broadcast(hit))
    prec, rec = F.col("hits") / F.col("predicted"), F.col("hits") / F.col("gold")
    return out.select("predicted", "gold", "hits", F.round(prec, 6).alias("precision"), F.round(rec, 6).alias("recall"), F.round(2 * F.col("hits") / (F.col("predicted") + F.col("gold")), 6).alias("f"))


def agreement(annotations: DataFrame) -> DataFrame:
    """One row: sentences, agreed (all assessors give equal grades to all gaps), rate."""
    gap = annotations.groupBy("sent_id", "ix").agg((F.min("grade") == F.max("grade")).alias("same"))
    sent = gap.groupBy("sent_id").agg(F.bool_and("same").alias("same"))
    return sent.agg(F.count("*").alias("sentences"), F.count_if("same").alias("agreed")).withColumn("rate", F.round(F.col("agreed") / F.col("sentences"), 6))


def agreement_of(rows: DataFrame, names: list[str]) -> DataFrame:
    """agreement from rows of sentences with an array of grades for each assessor."""
    same = [F.col(names[0]) == F.col(n) for n in names[1:]]
    sent = rows.filter(F.size(names[0]) > 0).select(reduce(lambda a, b: a & b, same).alias("same"))
    return sent.agg(F.count("*").alias("sentences"), F.count_if("same").alias("agreed")).withColumn("rate", F.round(F.col("agreed") / F.col("sentences"), 6))


def average_precision(run: DataFrame, qrels: DataFrame) -> DataFrame:
    """qid, relevant, ap, r_precision of topics with a relevant document. run: qid, doc_id, rk; qrels: qid, doc_id."""
    total = qrels.groupBy("qid").agg(F.count("*").alias("relevant"))
    hits = run.join(qrels.select("qid", "doc_id"), ["qid", "doc_id"])
    w = W.partitionBy("qid").orderBy("rk")
    hits = hits.select("qid", "rk", F.row_number().over(w).alias("found")).join(total, "qid")
    per = hits.groupBy("qid").agg(F.sum(F.col("found") / F.col("rk")).alias("s"), F.count_if(F.col("rk") <= F.col("relevant")).alias("early"))
    out = total.join(per, "qid", "left")
    return out.select("qid", "relevant", F.round(F.coalesce("s", F.lit(0.0)) / F.col("relevant"), 6).alias("ap"), F.round(F.coalesce("early", F.lit(0)) / F.col("relevant"), 6).alias("r_precision"))


def summary(ap: DataFrame, eps: float = 1e-5, by: list = ()) -> DataFrame:
    """One row, or one for each value of `by`: topics, map, r_precision, gmap (geometric mean, values below eps taken as eps)."""
    return ap.groupBy(*by).agg(
        F.count("*").alias("topics"), F.round(F.avg("ap"), 6).alias("map"), F.round(F.avg("r_precision"), 6).alias("r_precision"), F.round(F.exp(F.avg(F.log(F.greatest("ap", F.lit(eps))))), 6).alias("gmap")
    )
