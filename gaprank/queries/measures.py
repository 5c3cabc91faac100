"""Queries of the accuracy measures and of the experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import metrics, ranker, text
from ..operators import baselines
from ..plans import workloads
from ..plans.workloads import Data, shared
from . import base, query
from .base import with_

STOPS = list(range(2, 13))
_GRADED = ",\n".join([base.scored("test"), base.grades_cte("test"), "tg AS (SELECT * FROM scored JOIN grade USING (sent_id, ix))"])
_INV = "inv AS (SELECT a.sent_id, count(*) FILTER (a.ias < b.ias) AS inversions, count(*) FILTER (a.ias = b.ias) AS tied, count(*) AS comparable FROM tg a JOIN tg b ON a.sent_id = b.sent_id AND a.grade > b.grade GROUP BY a.sent_id)"


@query("inversions", with_(_GRADED + ",\n" + _INV, "SELECT s.sent_id, coalesce(inversions, 0) AS inversions, coalesce(tied, 0) AS tied, coalesce(comparable, 0) AS comparable, CASE WHEN comparable > 0 THEN round(1 - (2 * inversions + tied) / comparable::DOUBLE, 6) END AS tau FROM (SELECT DISTINCT sent_id FROM tg) s LEFT JOIN inv USING (sent_id)"))
def inversions(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return d.inverted(d.sample("A"))


@query("rank_precision", with_(_GRADED + ",\n" + _INV, "SELECT sum(inversions)::BIGINT AS inversions, sum(comparable)::BIGINT AS comparable, sum(tied)::BIGINT AS tied_pairs, round(1 - (sum(inversions) + 0.5 * sum(tied)) / sum(comparable), 6) AS value FROM inv"))
def rank_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return metrics.precision(d.inverted(d.sample("A")), ties="half")


@query(
    "boundary_precision",
    with_(
        ",\n".join([base.scored("test"), base.grades_cte("test"), base.TREE]),
        "SELECT stop, count(*) AS cuts, count(*) FILTER (grade = 1) AS right_strict, count(*) FILTER (grade <= 2) AS right_lenient, round(count(*) FILTER (grade = 1) / count(*)::DOUBLE, 6) AS strict, round(count(*) FILTER (grade <= 2) / count(*)::DOUBLE, 6) AS lenient FROM tree JOIN grade USING (sent_id, ix) JOIN (SELECT unnest(range(2, 13))::INTEGER AS stop) ON span_len > stop GROUP BY stop",
        True,
    ),
)
def boundary_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return metrics.boundaries(d.bounded(d.sample("A")), STOPS)


_SEG = ",\n".join([base.scored("test"), base.TREE, base.segments_cte("span_len > 2", "test"), base.spans_cte("seg", "pred"), base.spans_cte("(SELECT sent_id, replace(clause, ' ', '/') AS segments FROM test)", "gold")])
_WALK = ",\n".join([base.COUNTS, base.MATCHING, base.matching_walk("test"), base.spans_cte("seg", "pred"), base.spans_cte("(SELECT sent_id, replace(clause, ' ', '/') AS segments FROM test)", "gold")])
_OVER = "SELECT (SELECT sum(len(string_split(segments, '/')) - 1)::BIGINT FROM seg) AS cuts, count(*) AS crossings, count(DISTINCT p.sent_id) AS sentences FROM pred p JOIN gold g ON p.sent_id = g.sent_id AND ((p.a < g.a AND g.a < p.b AND p.b < g.b) OR (g.a < p.a AND p.a < g.b AND g.b < p.b))"
_COMB = "SELECT count(*) FILTER (g.a <= p.a AND p.b <= g.b AND NOT (g.a = p.a AND g.b = p.b)) AS split, count(*) FILTER (p.a <= g.a AND g.b <= p.b AND NOT (g.a = p.a AND g.b = p.b)) AS joined FROM pred p JOIN gold g ON p.sent_id = g.sent_id AND p.a < g.b AND g.a < p.b"
_PRF = "SELECT predicted, gold, hits, round(hits / predicted::DOUBLE, 6) AS precision, round(hits / gold::DOUBLE, 6) AS recall, round(2 * hits / (predicted + gold)::DOUBLE, 6) AS f FROM (SELECT (SELECT count(*) FROM pred) AS predicted, (SELECT count(*) FROM gold) AS gold, (SELECT count(*) FROM pred JOIN gold USING (sent_id, a, b)) AS hits)"
_NOVEL = "SELECT words, found, CASE WHEN words > 0 THEN round(found / words::DOUBLE, 6) END AS value FROM (SELECT count(*) AS words, count(p.sent_id) AS found FROM (SELECT g.*, substr(replace(c.clause, ' ', ''), g.a + 1, g.b - g.a) AS term FROM gold g JOIN test c USING (sent_id)) w LEFT JOIN pred p ON p.sent_id = w.sent_id AND p.a = w.a AND p.b = w.b WHERE w.term NOT IN (SELECT term FROM word WHERE df >= 2))"


def predicted(d: Data, method: str) -> DataFrame:
    test = d.sample("A")
    if method == "ranker":
        return d.cut(test, {"segments": ("span_len", 2)})
    return baselines.segment(text.sentences(test), d.matching, method)


def _measure(method: str, measure):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = shared(spark, sf_dir)
        return measure(predicted(d, method), d.sample("A"), d)

    return run


for _method, _ctes in (("ranker", _SEG), ("fmm", _WALK)):
    query(f"overlap_ambiguity_{_method}", with_(_ctes, _OVER, True))(_measure(_method, lambda p, c, d: metrics.overlaps(p, metrics.gold_segments(c))))
    query(f"combinatory_ambiguity_{_method}", with_(_ctes, _COMB, True))(_measure(_method, lambda p, c, d: metrics.combinatory(p, metrics.gold_segments(c))))
    query(f"word_prf_{_method}", with_(_ctes, _PRF, True))(_measure(_method, lambda p, c, d: metrics.word_prf(p, metrics.gold_segments(c))))
    query(f"novel_boundary_{_method}", with_(_ctes, _NOVEL, True))(_measure(_method, lambda p, c, d: metrics.novel_boundary(p, c, d.matching)))



def _single(feature: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = shared(spark, sf_dir)
        one = ranker.GapModel({feature: 1.0})
        return metrics.precision(d.inverted(d.sample("A"), one), ties="strict")

    return run


_STRICT = "SELECT sum(inversions)::BIGINT AS inversions, sum(comparable)::BIGINT AS comparable, sum(tied)::BIGINT AS tied_pairs, round(1 - sum(inversions) / sum(comparable), 6) AS value FROM inv"
for _f in ("mi", "dts", "freq", "dict"):
    _by_one = ",\n".join([base.COUNTS, base.gaps_cte("test"), base.features_cte(), base.grades_cte("test"), f"tg AS (SELECT sent_id, ix, grade, {_f} AS ias FROM feat JOIN grade USING (sent_id, ix))", _INV])
    query(f"rank_precision_{_f}", with_(_by_one, _STRICT))(_single(_f))


@query("rank_precision_strict", with_(_GRADED + ",\n" + _INV, _STRICT))
def rank_precision_strict(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equation 7 as it stands: tied pairs aren't discordant."""
    d = shared(spark, sf_dir)
    return metrics.precision(d.inverted(d.sample("A")), ties="strict")


@query("rank_precision_by_set")
def rank_precision_by_set(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The trained ranker on the training sentences and the three test sets, with ties counted in all three ways."""
    d = shared(spark, sf_dir)
    scored = ranker.score(d.graded(d.tests(workloads.SETS)), d.trained()).withColumn("set", workloads.set_of())
    out = None
    for ties in ("strict", "half", "pessimistic"):
        one = metrics.rank_precision(scored, ["set"], ties).select("set", F.lit(ties).alias("ties"), "value", "tied_pairs")
        out = one if out is None else out.unionByName(one)
    return out


@query("ablation_grid")
def ablation_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.ablation(shared(spark, sf_dir))


@query("size_sweep")
def size_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.size_sweep(shared(spark, sf_dir))


@query("stop_lengths")
def stop_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.stop_lengths(shared(spark, sf_dir))


@query("overlap_counts")
def overlap_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.overlap_counts(shared(spark, sf_dir))
