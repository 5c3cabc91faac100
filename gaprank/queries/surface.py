"""Queries through SQL: registered functions, views, subqueries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import registered
from ..operators import ranker, segment, text
from ..plans.workloads import FIXED, shared
from . import base, query
from .base import with_

_TREE_C = base.scored("set_c") + ",\n" + base.TREE


def _titles(spark: SparkSession, sf_dir: str):
    """The topics' clauses, their scored gaps with the two units, and the tables of the engine as views."""
    d = shared(spark, sf_dir)
    gaps = text.gaps(text.sentences(d.set_c))
    scored = ranker.score(d.features(d.set_c), FIXED).select("sent_id", "ix", "ias")
    segments = segment.by_length(d.spans(d.set_c), 2).select("sent_id", F.posexplode("segments").alias("k", "segment"))
    registered.register(spark)
    registered.views(gaps, d.bigrams, scored, segments)
    return d


@query("sql_gap_spans", with_(_TREE_C, "SELECT * FROM tree", True))
def sql_gap_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cut tree by the registered function gap_spans."""
    _titles(spark, sf_dir)
    return spark.sql(
        """WITH lines AS (SELECT sent_id, transform(array_sort(collect_list(struct(ix, ias))), x -> x.ias) AS ias FROM gap_scores GROUP BY sent_id),
        nodes AS (SELECT sent_id, explode(gap_spans(ias)) AS s FROM lines)
        SELECT sent_id, s.ix, s.span_lo, s.span_hi, s.span_len, s.depth FROM nodes"""
    )


@query("sql_cut_segments", with_(_TREE_C + ",\n" + base.segments_cte("span_len > 2", "set_c"), "SELECT sent_id, k::INTEGER AS k, segment FROM (SELECT sent_id, unnest(string_split(segments, '/')) AS segment, generate_subscripts(string_split(segments, '/'), 1) AS k FROM seg)", True))
def sql_cut_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Segments by the SQL function cut_segments from the cuts that gap_spans gives."""
    d = _titles(spark, sf_dir)
    text.sentences(d.set_c).createOrReplaceTempView("topic_units")
    return spark.sql(
        """WITH lines AS (SELECT sent_id, transform(array_sort(collect_list(struct(ix, ias))), x -> x.ias) AS ias FROM gap_scores GROUP BY sent_id),
        cuts AS (SELECT sent_id, transform(filter(gap_spans(ias), s -> s.span_len > 2), s -> s.ix) AS cuts FROM lines),
        every AS (SELECT t.sent_id, t.units, coalesce(c.cuts, cast(array() AS array<int>)) AS cuts FROM topic_units t LEFT JOIN cuts c ON c.sent_id = t.sent_id),
        numbered AS (SELECT sent_id, units, cuts, explode(sequence(1, size(cuts) + 1)) AS k FROM every)
        SELECT sent_id, k, cut_segments(units, cuts, k) AS segment FROM numbered"""
    )


@query(
    "sql_views",
    with_(
        _TREE_C + ",\n" + base.segments_cte("span_len > 2", "set_c") + ",\npart AS (SELECT sent_id, unnest(string_split(segments, '/')) AS segment FROM seg)",
        "SELECT b.x, b.y, b.r_xy, (SELECT count(*) FROM part WHERE segment = b.x || b.y) AS alone, (SELECT count(*) FROM gap g WHERE g.x = b.x AND g.y = b.y) AS seen FROM bi b WHERE r_xy > (SELECT avg(r_xy) FROM bi) AND EXISTS (SELECT 1 FROM gap g WHERE g.x = b.x AND g.y = b.y)",
        True,
    ),
)
def sql_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent pairs that the topics hold, by scalar, correlated and EXISTS subqueries over the engine's views."""
    _titles(spark, sf_dir)
    return spark.sql(
        """SELECT b.x, b.y, b.r_xy, coalesce((SELECT count(*) FROM segments s WHERE s.segment = concat(b.x, b.y)), 0) AS alone, coalesce((SELECT count(*) FROM gaps g WHERE g.x = b.x AND g.y = b.y), 0) AS seen
        FROM bigram_stats b WHERE r_xy > (SELECT avg(r_xy) FROM bigram_stats) AND EXISTS (SELECT 1 FROM gaps g WHERE g.x = b.x AND g.y = b.y)"""
    )


_GRADED_C = ",\n".join([base.scored("set_c"), base.grades_cte("set_c"), "tg AS (SELECT * FROM scored JOIN grade USING (sent_id, ix))"])


@query("sql_rank_precision", with_(_GRADED_C, "SELECT s.sent_id, round(1 - coalesce(wrong, 0) / greatest(1, coalesce(n, 0))::DOUBLE, 6) AS value FROM (SELECT DISTINCT sent_id FROM tg) s LEFT JOIN (SELECT a.sent_id, count(*) AS n, count(*) FILTER (a.ias < b.ias) AS wrong FROM tg a JOIN tg b ON a.sent_id = b.sent_id AND a.grade > b.grade GROUP BY a.sent_id) p ON p.sent_id = s.sent_id"))
def sql_rank_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rank precision of every topic's clause by the registered aggregate."""
    d = _titles(spark, sf_dir)
    ranker.score(d.graded(d.set_c), FIXED).createOrReplaceTempView("graded_gaps")
    return spark.sql("SELECT sent_id, round(rank_precision_agg(ias, grade), 6) AS value FROM graded_gaps GROUP BY sent_id")
