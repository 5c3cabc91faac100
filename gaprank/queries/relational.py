"""Queries of the surrounding operators: joins, aggregates, windows, sets, time, JSON, vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.registered import dot
from ..operators import gold, text
from ..plans.workloads import shared
from ..sources.tables import table
from ..streaming import streams
from . import base, query
from .base import with_


@query("quality_docs", "SELECT doc_id, lang, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def quality_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").filter("quality = 1"), "doc_id", "left_semi").select("doc_id", "lang", "source")


@query("anti_unlabelled", "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def anti_unlabelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id", "lang")


@query("query_sample", with_(base.SPLIT, "SELECT sent_id, clause FROM train ORDER BY sent_id LIMIT 900"))
def query_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).sample("train").select("sent_id", "clause")


@query("star_join", "SELECT r_name, n_name, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def star_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: table(spark, sf_dir, n)
    j = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    j = j.join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    money = (F.col("l_extendedprice") * (1 - F.col("l_discount"))).cast("decimal(20,6)")
    return j.groupBy("r_name", "n_name").agg(F.count("*").alias("n"), F.round(F.sum(money).cast("double"), 2).alias("revenue"))


@query("revenue_rollup", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def revenue_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: table(spark, sf_dir, n)
    j = t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("stats_cube", "SELECT lang, source, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY CUBE (lang, source)")
def stats_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").cube("lang", "source").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


@query("stats_by_lang_rollup", with_(base.CLAUSES, "SELECT lang, substr(sent_id, 1, 1) AS digit, count(*) AS n, sum(length(replace(clause, ' ', '')))::BIGINT AS units FROM clause GROUP BY ROLLUP (lang, substr(sent_id, 1, 1))"))
def stats_by_lang_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = shared(spark, sf_dir).clauses.withColumn("digit", F.substring("sent_id", 1, 1))
    return c.rollup("lang", "digit").agg(F.count("*").alias("n"), F.sum(F.length(F.replace("clause", F.lit(" "), F.lit("")))).alias("units"))


@query("running_revenue", "SELECT o_orderkey, o_custkey, round(sum(o_totalprice::DECIMAL(18,2)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)::DOUBLE, 2) AS running FROM orders")
def running_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, W.currentRow)
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.round(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(w).cast("double"), 2).alias("running"))


@query("top_bigrams", with_(base.COUNTS, "SELECT x, y, r_xy FROM bi ORDER BY r_xy DESC, x, y LIMIT 50"))
def top_bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).bigrams.orderBy(F.desc("r_xy"), "x", "y").limit(50)


@query("vocab_distinct", with_(base.CLAUSES, "SELECT lang, count(DISTINCT term) AS words FROM (SELECT lang, unnest(string_split(clause, ' ')) AS term FROM clause) GROUP BY lang"))
def vocab_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).clauses.select("lang", F.explode(F.split("clause", " ")).alias("term")).groupBy("lang").agg(F.count_distinct("term").alias("words"))


@query("vocab_approximate")
def vocab_approximate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).clauses.select("lang", F.explode(F.split("clause", " ")).alias("term")).groupBy("lang").agg(F.approx_count_distinct("term", 0.01).alias("words"))


_SETS = ",\n".join([base.clause_cte("set_b", base.SET_B), base.clause_cte("set_c", base.SET_C)])
_W = "SELECT DISTINCT unnest(string_split(clause, ' ')) AS term FROM "


@query("vocab_intersect", with_(_SETS, f"{_W} set_b INTERSECT {_W} set_c"))
def vocab_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    words = lambda c: c.select(F.explode(F.split("clause", " ")).alias("term"))
    return words(d.set_b).intersect(words(d.set_c))


@query("vocab_except", with_(_SETS, f"{_W} set_c EXCEPT {_W} set_b"))
def vocab_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    words = lambda c: c.select(F.explode(F.split("clause", " ")).alias("term"))
    return words(d.set_c).subtract(words(d.set_b))


@query("clauses_union", with_(_SETS + ",\n" + base.clause_cte("set_t", base.TITLES), "SELECT sent_id, clause FROM set_b UNION SELECT sent_id, clause FROM set_c UNION SELECT sent_id, clause FROM set_t"))
def clauses_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return d.set_b.union(d.set_c).union(d.set_titles).select("sent_id", "clause").distinct()


@query("split_disjoint", with_(base.SPLIT, "SELECT (SELECT count(*) FROM stat) AS statistics, (SELECT count(*) FROM train) AS training, (SELECT count(*) FROM test) AS test, (SELECT count(*) FROM stat JOIN test USING (sent_id)) AS shared"))
def split_disjoint(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    n = lambda df, name: df.agg(F.count("*").alias(name))
    stat, test = d.parts["statistics"], d.parts["test"]
    return n(stat, "statistics").join(n(d.parts["training"], "training")).join(n(test, "test")).join(n(stat.join(test, "sent_id", "left_semi"), "shared"))


@query("event_lag", "SELECT event_id, user_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, round(date_diff('second', lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id), ts), 0)::BIGINT AS waited FROM events")
def event_lag(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    second = lambda c: F.unix_timestamp(c.cast("timestamp"))
    return table(spark, sf_dir, "events").select("event_id", "user_id", F.lag("event_type").over(w).alias("before"), (second(F.col("ts")) - second(F.lag("ts").over(w))).cast("long").alias("waited"))


@query("asof_events", "SELECT e.event_id, p.event_id AS purchase_before FROM (SELECT * FROM events WHERE event_type <> 'purchase') e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts")
def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The latest purchase of the user at or before each other event: a window, no range join."""
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    w = W.partitionBy("user_id").orderBy("ts").rangeBetween(W.unboundedPreceding, W.currentRow)
    last = F.max_by(bought, F.when(bought.isNotNull(), F.struct("ts", "event_id"))).over(w)
    return table(spark, sf_dir, "events").withColumn("purchase_before", last).filter("event_type <> 'purchase'").select("event_id", "purchase_before")


@query("events_daily", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def events_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"), "event_type").agg(F.count("*").alias("n"))


@query("event_props", "SELECT event_id, json_extract_string(props, '$.' || json_keys(props)[1]) AS first_value, len(json_keys(props))::INTEGER AS n_keys FROM events")
def event_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    keys = F.json_object_keys("props")
    m = F.from_json("props", "map<string,string>")
    return table(spark, sf_dir, "events").select("event_id", F.element_at(m, keys[0]).alias("first_value"), F.size(keys).alias("n_keys"))


@query("embedding_rank", "SELECT vec_id, label, rank() OVER (PARTITION BY label ORDER BY s DESC)::INTEGER AS rk FROM (SELECT vec_id, label, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS s FROM embeddings)")
def embedding_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").withColumn("s", F.round(dot(F.col("embedding"), F.col("embedding")), 6))
    return e.select("vec_id", "label", F.rank().over(W.partitionBy("label").orderBy(F.desc("s"))).alias("rk"))


@query("tumbling_events", "SELECT time_bucket(INTERVAL 1 HOUR, ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def tumbling_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.tumbling(table(spark, sf_dir, "events")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("sliding_events", "SELECT (time_bucket(INTERVAL 1 HOUR, ts) - k * INTERVAL 1 HOUR)::TIMESTAMP AS start, count(*) AS n FROM (SELECT ts, unnest([0, 1]) AS k FROM events) GROUP BY ALL")
def sliding_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.sliding(table(spark, sf_dir, "events")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("session_events", "SELECT user_id, min(ts)::TIMESTAMP AS start, (max(ts) + INTERVAL 30 MINUTE)::TIMESTAMP AS stop, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def session_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.sessions(table(spark, sf_dir, "events")).withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "stop")})


@query("late_events", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events WHERE ts < TIMESTAMP '2024-01-15' GROUP BY ALL")
def late_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.late_rows(table(spark, sf_dir, "events"), "2024-01-15").withColumn("day", F.col("day").cast("timestamp_ntz"))


@query("bigram_stream", rf"""WITH c AS (SELECT trim(unnest(regexp_split_to_array(lower(text), '[.!?,;:\n|]+'))) AS clause FROM conversations),
f AS (SELECT '^' || replace(clause, ' ', '') || '$' AS s FROM c WHERE regexp_matches(clause, '^\p{{L}}+( \p{{L}}+)+$'))
SELECT substr(s, i, 1) AS x, substr(s, i + 1, 1) AS y, count(*) AS r_xy FROM (SELECT s, unnest(range(1, length(s))) AS i FROM f) GROUP BY ALL""")
def bigram_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The batch twin of the streamed counts: the same plan over the same rows."""
    return streams.bigram_counts(table(spark, sf_dir, "conversations"))


@query("token_bigrams", "SELECT x, y, count(*) AS n FROM (SELECT lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS x, event_type AS y FROM events) WHERE x IS NOT NULL GROUP BY x, y")
def token_bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token mode: a user's events as a sentence; windows keep an open-ended history out of one array."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    pairs = table(spark, sf_dir, "events").select(F.lag("event_type").over(w).alias("x"), F.col("event_type").alias("y"))
    return pairs.filter("x IS NOT NULL").groupBy("x", "y").agg(F.count("*").alias("n"))


@query("long_sentences", with_(base.CLAUSES, "SELECT sent_id, (row_number() OVER (PARTITION BY sent_id ORDER BY b) - 1)::INTEGER AS piece, substr(u, b::BIGINT, 20) AS text FROM (SELECT sent_id, u, unnest(range(1, greatest(length(u) - 2, 1) + 1, 18)) AS b FROM (SELECT sent_id, replace(clause, ' ', '') AS u FROM clause))"))
def long_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = text.split_long(text.sentences(shared(spark, sf_dir).clauses), 20)
    return out.select("sent_id", "piece", F.array_join("units", "").alias("text"))


@query("gold_by_lang", with_(base.COUNTS + ",\n" + base.grades_cte("clause"), "SELECT lang, grade, count(*) AS n FROM grade JOIN clause USING (sent_id) GROUP BY lang, grade"))
def gold_by_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    spoken = d.clauses.select(F.col("lang").alias("sent_id"), "clause")  # a gap needs its clause's language only, so that names its clause
    return gold.grades(spoken, d.words).groupBy(F.col("sent_id").alias("lang"), "grade").agg(F.count("*").alias("n"))
