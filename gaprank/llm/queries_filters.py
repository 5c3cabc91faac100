"""Queries of the native filters (1, 2 and 10)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, outlier_rules, url_rules
from .common import table


def op1_spaced_seed_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_mcd_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return outlier_rules.judge(table(spark, sf_dir, "documents")).drop("distance")


def op10_url_association_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge(table(spark, sf_dir, "pages")).drop("mined")


QUERIES = {"op1_spaced_seed_decontamination": op1_spaced_seed_decontamination, "op2_mcd_outliers": op2_mcd_outliers, "op10_url_association_rules": op10_url_association_rules}

_W, _PERCENT = decontaminate.WINDOW, decontaminate.AGREE_PERCENT
#: Without hashes and masks: equal words of a text and an item, by diagonal, and the best window of every diagonal. A best window can be moved
#: to the right until it begins with an equal word or can't be moved any more.
OP1_SQL = rf"""WITH t AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '') AS w FROM documents),
q AS (SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '') AS q FROM benchmark),
tw AS (SELECT doc_id, len(w) AS tn, unnest(w) AS word, generate_subscripts(w, 1) - 1 AS tp FROM t WHERE len(w) > 0),
qw AS (SELECT item_id, len(q) AS qn, unnest(q) AS word, generate_subscripts(q, 1) - 1 AS qp FROM q WHERE len(q) > 0),
m AS (SELECT doc_id, item_id, tp - qp AS d, qp, least({_W}, qn) AS n, greatest(0, qp - tp) AS lo, least(qn, tn - (tp - qp)) - least({_W}, qn) AS hi FROM tw JOIN qw USING (word)),
c AS (SELECT doc_id, item_id, n, CASE WHEN qp <= hi THEN count(*) OVER (PARTITION BY doc_id, item_id, d ORDER BY qp RANGE BETWEEN CURRENT ROW AND n - 1 FOLLOWING) ELSE count(*) FILTER (qp >= hi) OVER (PARTITION BY doc_id, item_id, d) END AS agree FROM m WHERE hi >= lo),
b AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, min(item_id) AS item_id, max(agree)::BIGINT AS agree FROM c WHERE 100 * agree >= {_PERCENT} * n GROUP BY doc_id)
SELECT doc_id, n_items IS NOT NULL AS contaminated, coalesce(n_items, 0) AS n_items, item_id, coalesce(agree, 0) AS agree, n_items IS NULL AS kept FROM documents LEFT JOIN b USING (doc_id)"""

ORACLES: dict[str, str] = {"op1_spaced_seed_decontamination": OP1_SQL}
