"""Readers, sinks and SQL functions."""

import tempfile

import pytest
from pyspark.sql import functions as F

from gaprank.functions import registered
from gaprank.operators import gold, stats, text
from gaprank.operators.tree import nodes
from gaprank.sources import tables


def test_every_table_is_read_with_its_schema(spark, sf):
    for name in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        assert tables.table(spark, sf, name).count() > 0, name
    for name, ddl in tables.SCHEMAS.items():
        assert [f.name for f in tables.table(spark, sf, name).schema] == [c.split()[0] for c in ddl.split(", ")]


def test_lines_and_dictionary(spark):
    with tempfile.TemporaryDirectory() as d:
        with open(f"{d}/terms.txt", "w", encoding="utf-8") as f:
            f.write("Alpha\nbeta \n\nALPHA\n中文\n")
        assert tables.text_lines(spark, f"file://{d}/terms.txt").count() == 5
        assert {tuple(r) for r in tables.dictionary(spark, f"file://{d}/terms.txt").collect()} == {("alpha", 5), ("beta", 4), ("中文", 2)}


def test_partitioned_sink_prunes(spark, sf):
    with tempfile.TemporaryDirectory() as d:
        docs = tables.table(spark, sf, "documents").select("doc_id", "lang")
        tables.write_partitioned(docs, f"file://{d}/out")
        back = spark.read.parquet(f"file://{d}/out")
        assert back.count() == docs.count()
        one = back.filter("lang = 'en'")
        assert one.count() == docs.filter("lang = 'en'").count() and "PartitionFilters: [isnotnull(lang" in one._jdf.queryExecution().executedPlan().toString()


def test_bucketed_sink_needs_no_shuffle(spark, sf):
    bigrams = stats.bigrams(text.sentences(text.clauses(tables.table(spark, sf, "benchmark"), lang_col=None)))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        tables.write_bucketed(bigrams, "kept_bigrams", "x", 4)
        kept = spark.table("kept_bigrams")
        both = kept.join(kept.select("x", F.col("r_xy").alias("other")), "x")
        assert both.count() > kept.count() == bigrams.count()
        assert "Exchange hashpartitioning" not in both._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.sql("DROP TABLE IF EXISTS kept_bigrams")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_sql_functions(spark):
    registered.register(spark)
    ias = [5.0, 2.0, 1.0, 6.0, 3.0, 7.0]
    row = spark.sql(f"SELECT gap_spans(array({', '.join(f'{x}D' for x in ias)})) AS s, gap_spans(cast(null AS array<double>)) AS none").first()
    assert [(s.span_lo, s.span_hi, s.depth) for s in row.s] == nodes(ias, 7) and row.none == []
    assert [r[0] for r in spark.sql("SELECT cut_segments(array('a','b','c','d'), array(1, 3), k) FROM (SELECT explode(array(1, 2, 3)) AS k)").collect()] == ["a", "bc", "d"]
    got = spark.sql("SELECT * FROM segment_levels(array('A','B','C','D','E','F','G'), array(5D, 2D, 1D, 6D, 3D, 7D))").collect()
    at = lambda level: "·".join(r.segment for r in sorted(got, key=lambda r: r.ix) if r.level == level)
    assert at(7) == "ABCDEFG" and at(4) == "ABC·DEFG" and at(2) == "AB·C·DE·FG" and at(1) == "A·B·C·D·E·F·G"
    p = spark.sql("SELECT rank_precision_agg(s, g) AS p FROM VALUES (1D, 3), (2D, 1), (3D, 2) AS t(s, g)").first().p
    assert p == pytest.approx(1 - 2 / 3)


def test_samples(spark, sf):
    c = text.clauses(tables.table(spark, sf, "benchmark"), lang_col=None)
    assert [r.sent_id for r in gold.first(c, 5).collect()] == sorted(r.sent_id for r in c.collect())[:5]
    docs = tables.table(spark, sf, "documents")
    one = docs.sampleBy("lang", {"en": 1.0, "fr": 0.0}, seed=1)
    assert {r.lang for r in one.select("lang").distinct().collect()} == {"en"} and one.count() == docs.filter("lang = 'en'").count()
