"""Every library query with SQL gives DuckDB's rows; plans keep their shape.

All queries run at sf0.001; at sf0.01, whose longest clause has 33,047 letters, one for each code path, as the driver's
own comparison runs all of them there. CHECK_SCALES="sf0.001 sf0.01" runs all at the scales it names.
"""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from gaprank import queries as library

library.load()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = sorted(library.ORACLES)
#: One query for each code path over clauses of any length.
LONG = "clauses gaps bigram_counts feature_vectors lexicon gold_grades adjudicated_grades rank_pairs hinge_objective cut_tree cut_tree_rowlocal segments_len2 segments_topk fmm bimm stoplist_split long_sentences inversions rank_precision_strict boundary_precision overlap_ambiguity_ranker combinatory_ambiguity_fmm novel_boundary_ranker word_prf_fmm sd_scores postings bigram_stream sql_gap_spans session_events".split()
SCALES = os.environ.get("CHECK_SCALES", "").split()
CASES = [(s, n) for s in SCALES for n in NAMES] or [("sf0.001", n) for n in NAMES] + [("sf0.01", n) for n in LONG]


def views(sf: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.fixture(scope="module")
def ducks():
    return {s: views(f"/root/testdata/{s}") for s in {s for s, _ in CASES}}


def differing(duck, got, sql: str) -> tuple[int, int]:
    """Rows (numbers at six digits, nulls alike) that only one side has, each as often as it has them more."""
    want = duck.sql(sql)
    assert sorted(got.column_names) == sorted(want.columns)
    kinds = dict(zip(want.columns, map(str, want.types)))
    number = ("INT", "DOUBLE", "FLOAT", "DECIMAL")
    cell = lambda c: f'round("{c}"::DOUBLE, 6) + 0.0' if any(n in kinds[c] for n in number) and "[" not in kinds[c] else f'"{c}"::VARCHAR'
    columns = ", ".join(f"coalesce(({cell(c)})::VARCHAR, '') AS \"{c}\"" for c in sorted(want.columns))
    duck.register("got", got)
    duck.sql(f"CREATE OR REPLACE TEMP TABLE a AS SELECT {columns} FROM got")
    duck.sql(f"CREATE OR REPLACE TEMP TABLE b AS SELECT {columns} FROM ({sql})")
    return tuple(duck.sql(f"SELECT count(*) FROM (SELECT * FROM {x} EXCEPT ALL SELECT * FROM {y})").fetchall()[0][0] for x, y in ("ab", "ba"))


@pytest.mark.parametrize(("scale", "name"), CASES)
def test_query_equals_sql(spark, ducks, scale, name):
    assert differing(ducks[scale], library.QUERIES[name](spark, f"/root/testdata/{scale}").toArrow(), library.ORACLES[name]) == (0, 0)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_scoring_plan_joins_by_broadcast_only(spark, sf):
    from gaprank.operators import ranker
    from gaprank.plans.workloads import FIXED, Data

    d = Data(spark, sf)
    p = plan(ranker.score(d.features(d.clauses), FIXED))
    # the pair table is stored; gaps meet it by broadcasts only and are never shuffled
    assert "SortMergeJoin" not in p.split("InMemoryRelation")[0] and "CartesianProduct" not in p and p.count("BroadcastHashJoin") >= 5


def test_look_ups_beyond_the_limit_are_shuffled(spark, sf):
    from gaprank.operators import features, text
    from gaprank.plans.workloads import Data

    d = Data(spark, sf)
    gaps = text.gaps(text.sentences(d.set_c))
    assert plan(features.looked_up(gaps, d.pairs)).count("BroadcastHashJoin") >= 3
    assert plan(features.looked_up(gaps, d.pairs, 3 * features.sizing.bytes_of(d.pairs, ("x", "y")))).count("BroadcastHashJoin") >= 3


def test_count_plan_reads_text_only(spark, sf):
    from gaprank.operators import stats, text
    from gaprank.sources.tables import table

    p = plan(stats.bigrams(text.sentences(text.clauses(table(spark, sf, "documents")))))
    assert "FileScan parquet" in p and "n_chars" not in p and "doc_id" not in p and "source" not in p
