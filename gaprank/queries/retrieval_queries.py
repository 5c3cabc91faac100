"""Queries of retrieval: clique scores, best documents, and the summary measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import metrics, retrieval
from ..plans import workloads
from ..plans.workloads import shared
from ..sources.tables import table
from . import query
from .base import TITLE, with_

#: Queries as the words of the first clause (level 0), so that SQL needs no cut tree.
_TOPIC = r"""coll AS (SELECT doc_id, body, length(body) AS len FROM (SELECT doc_id, regexp_replace(lower(text), '[^\p{L}]+', '', 'g') AS body FROM documents)),
topic AS (SELECT item_id AS qid, string_split(trim(regexp_split_to_array(lower(text), '[.!?,;:\n|]+')[1]), ' ') AS s, regexp_replace(lower(text), '[^\p{L}]+', '', 'g') AS whole FROM benchmark WHERE trim(regexp_split_to_array(lower(text), '[.!?,;:\n|]+')[1]) <> '')"""
_PAIRS = {
    "fi": "",
    "sd": " UNION SELECT qid, unnest(['O', 'U']) AS kind, s[i] AS a, s[i + 1] AS b FROM (SELECT qid, s, unnest(range(1, len(s))) AS i FROM topic)",
    "fd": " UNION SELECT qid, 'O' AS kind, s[i] AS a, s[i + 1] AS b FROM (SELECT qid, s, unnest(range(1, len(s))) AS i FROM topic) UNION SELECT qid, 'U' AS kind, s[i] AS a, s[j] AS b FROM (SELECT qid, s, i, unnest(range(i + 1, len(s) + 1)) AS j FROM (SELECT qid, s, unnest(range(1, len(s))) AS i FROM topic))",
}


def _weights(model: str) -> str:
    t, o, u = retrieval.VARIANTS[model]
    return f"CASE c.kind WHEN 'T' THEN {t} WHEN 'O' THEN {o} ELSE {u} END"


def _scored(model: str, cliques: str | None = None, hits: str | None = None, weight: str | None = None, sizes: str = "coll") -> str:
    """Scores from a clique table (by default of the topic's words), counted in the bodies unless hits are given."""
    w, mu = retrieval.WINDOW, retrieval.MU
    cliques = cliques or f"clique AS (SELECT DISTINCT qid, 'T' AS kind, a, NULL::VARCHAR AS b, 1.0 AS beta FROM (SELECT qid, unnest(s) AS a FROM topic){_PAIRS[model].replace(' AS b FROM', ' AS b, 1.0 AS beta FROM')})"
    hits = hits or f"""tf AS (SELECT kind, a, b, doc_id, len, CASE kind WHEN 'T' THEN (len - length(replace(body, a, ''))) // length(a) WHEN 'O' THEN (len - length(replace(body, a || b, ''))) // length(a || b)
    ELSE len(regexp_extract_all(body, a || '.{{0,{w}}}' || b || '|' || b || '.{{0,{w}}}' || a)) END AS tf
  FROM (SELECT DISTINCT kind, a, b FROM clique) c JOIN coll ON contains(body, a)),
hit AS (SELECT * FROM tf WHERE tf > 0)"""
    return f"""{_TOPIC},
{cliques},
{hits},
cf AS (SELECT kind, a, b, sum(tf)::DOUBLE AS cf FROM hit GROUP BY ALL),
wc AS (SELECT qid, kind, a, b, sum(w) AS w FROM (SELECT qid, kind, a, b, {weight or _weights(model)} * beta AS w FROM clique c) GROUP BY ALL),
w AS (SELECT qid, c.kind, c.a, c.b, c.w, {mu} * coalesce(cf, 0.5) / (SELECT sum(len) FROM {sizes}) AS m
  FROM wc c LEFT JOIN cf ON cf.kind = c.kind AND cf.a = c.a AND cf.b IS NOT DISTINCT FROM c.b),
wq AS (SELECT * FROM w WHERE w > 0),
base AS (SELECT qid, sum(w * ln(m)) AS base, sum(w) AS sum_w FROM wq GROUP BY qid),
score AS (SELECT q.qid, h.doc_id, round(any_value(base) + sum(w * (ln(tf + m) - ln(m))) - any_value(sum_w) * ln(any_value(len) + {mu}), 4) AS score
  FROM wq q JOIN hit h ON h.kind = q.kind AND h.a = q.a AND h.b IS NOT DISTINCT FROM q.b JOIN base USING (qid) GROUP BY q.qid, h.doc_id),
run AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score DESC, doc_id) AS rk FROM score)"""


_AP = """,
rel AS (SELECT qid, doc_id FROM topic JOIN coll ON contains(body, whole)),
ap AS (SELECT r.qid, r.n AS relevant, round(coalesce(sum(found / rk::DOUBLE), 0) / r.n, 6) AS ap, round(coalesce(count(*) FILTER (rk <= r.n), 0) / r.n::DOUBLE, 6) AS r_precision
  FROM (SELECT qid, count(*) AS n FROM rel GROUP BY qid) r LEFT JOIN (SELECT qid, rk, row_number() OVER (PARTITION BY qid ORDER BY rk) AS found FROM run JOIN rel USING (qid, doc_id) WHERE rk <= 1000) h ON h.qid = r.qid GROUP BY r.qid, r.n)"""


def _scores(model: str):
    return lambda spark, sf_dir: workloads.scores(shared(spark, sf_dir), "gold", model)


for _model in ("sd", "fi", "fd"):
    query(f"{_model}_scores", with_(_scored(_model), "SELECT qid, doc_id, score FROM score"))(_scores(_model))


@query("topk_docs", with_(_scored("sd"), "SELECT qid, doc_id, rk::INTEGER AS rk FROM run WHERE rk <= 10"))
def topk_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.search(shared(spark, sf_dir), "gold", "sd", 10).select("qid", "doc_id", "rk")


@query("average_precision", with_(_scored("sd") + _AP, "SELECT * FROM ap"))
def average_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    coll = retrieval.collection(table(spark, sf_dir, "documents"))
    return metrics.average_precision(workloads.search(d, "gold", "sd"), retrieval.relevance(coll, workloads.topics(d).filter("clause <> ''")))


@query("retrieval_summary", with_(_scored("sd") + _AP, "SELECT count(*) AS topics, round(avg(ap), 6) AS map, round(avg(r_precision), 6) AS r_precision, round(exp(avg(ln(greatest(ap, 0.00001)))), 6) AS gmap FROM ap"))
def retrieval_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.summary(average_precision(spark, sf_dir))


#: Two granularities of a topic: words (level 0) and pieces of three letters (level 3), with their weights.
_MIX = {0: 0.7, 3: 0.3}
_LEVELS = """lines AS (SELECT qid, 0 AS level, s FROM topic UNION ALL
  SELECT qid, 3 AS level, list_transform(range(1, length(u) + 1, 3), lambda i: substr(u, i, 3)) AS s FROM (SELECT qid, array_to_string(s, '') AS u FROM topic)),
clique AS (SELECT DISTINCT qid, level, kind, a, b, CASE level WHEN 0 THEN 0.7 ELSE 0.3 END AS beta FROM (
  SELECT qid, level, 'T' AS kind, unnest(s) AS a, NULL::VARCHAR AS b FROM lines
  UNION ALL SELECT qid, level, unnest(['O', 'U']) AS kind, s[i] AS a, s[i + 1] AS b FROM (SELECT qid, level, s, unnest(range(1, len(s))) AS i FROM lines)))"""


@query("mixed_scores", with_(_scored("sd", _LEVELS), "SELECT qid, doc_id, score FROM score"))
def mixed_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Queries at two granularities with given weights of the levels."""
    d = shared(spark, sf_dir)
    words = workloads.queries_of(d, "gold")
    u = F.array_join("segments", "")
    pieces = F.transform(F.sequence(F.lit(1), F.length(u), F.lit(3)), lambda i: F.substring(u, i, F.lit(3)))
    wanted = retrieval.cliques(words.unionByName(words.select("qid", F.lit(3).alias("level"), pieces.alias("segments"))), "sd")
    coll = workloads.collection(d)
    return retrieval.score(retrieval.match_scan(coll, wanted), wanted, coll, "sd", mix=_MIX)


_POSTED = rf"""line AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '[^\p{{L}}]+'), lambda x: x <> '') AS ws FROM documents),
size AS (SELECT doc_id, len(ws) AS len FROM line),
post AS (SELECT doc_id, unnest(ws) AS term, generate_subscripts(ws, 1) AS p FROM line),
hit AS (
  SELECT kind, a, b, doc_id, tf, len FROM (
    SELECT c.kind, c.a, c.b, doc_id, count(*) AS tf FROM (SELECT DISTINCT kind, a, b FROM clique WHERE kind = 'T') c JOIN post ON term = c.a GROUP BY ALL
    UNION ALL SELECT c.kind, c.a, c.b, x.doc_id, count(DISTINCT x.p) AS tf FROM (SELECT DISTINCT kind, a, b FROM clique WHERE kind <> 'T') c JOIN post x ON x.term = c.a JOIN post y ON y.term = c.b AND y.doc_id = x.doc_id
      AND CASE c.kind WHEN 'O' THEN y.p = x.p + 1 ELSE y.p <> x.p AND abs(y.p - x.p) <= {retrieval.WINDOW} END GROUP BY ALL) JOIN size USING (doc_id))"""


def _index_scores(model: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Scores from positions of the documents' words, indexed document by document for the stated topics."""
        d = shared(spark, sf_dir)
        words = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda x: x != "")
        lines = table(spark, sf_dir, "documents").select("doc_id", words.alias("segments"))
        sizes = lines.select("doc_id", F.size("segments").alias("len"))
        wanted = retrieval.cliques(workloads.queries_of(d, "gold"), model)
        return retrieval.score(retrieval.match_lines(lines, wanted), wanted, sizes, model)

    return run


for _model in ("sd", "fd"):
    query(f"index_scores_{_model}", with_(_scored(_model, hits=_POSTED, sizes="size"), "SELECT qid, doc_id, score FROM score"))(_index_scores(_model))


@query("retrieval_table")
def retrieval_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The comparison of segmenters: matching, mixed granularity, words, single units."""
    return workloads.retrieval_table(shared(spark, sf_dir))


@query("page_titles", f"SELECT page_id, {TITLE} AS title FROM pages")
def page_titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.tables import titles

    return titles(table(spark, sf_dir, "pages"))


@query("postings", with_(r"""words AS (SELECT doc_id, unnest(w) AS term FROM (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '[^\p{L}]+'), lambda x: x <> '') AS w FROM documents))""", "SELECT term, count(DISTINCT doc_id) AS docs, count(*) AS n FROM words GROUP BY term"))
def postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda x: x != "")
    idx = retrieval.index(table(spark, sf_dir, "documents").select("doc_id", words.alias("segments")))
    return idx.groupBy("term").agg(F.count("*").alias("docs"), F.sum("tf").alias("n"))
