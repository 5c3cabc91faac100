"""Cliques are counted without regular expressions and without shuffled postings, as by both."""

import random
import re

from gaprank import queries as library
from gaprank.operators import retrieval
from gaprank.operators.retrieval import WINDOW

library.load()


def test_near_runs_equal_the_expression():
    r = random.Random(8)
    for _ in range(20_000):
        a, b = ("".join(r.choice("ab") for _ in range(r.randint(1, 3))) for _ in "ab")
        body = "".join(r.choice("aabbccccccc") for _ in range(r.randint(0, 60)))
        assert retrieval.near_runs(body, a, b) == len(re.findall(f"{a}.{{0,{WINDOW}}}{b}|{b}.{{0,{WINDOW}}}{a}", body)), (a, b, body)


def test_lines_equal_the_index(spark):
    r = random.Random(9)
    docs = spark.createDataFrame([(d, [r.choice("abcdef") for _ in range(r.randint(0, 30))]) for d in range(40)], "doc_id long, segments array<string>")
    wanted = spark.createDataFrame([(1, 0, [r.choice("abcdefg") for _ in range(5)]), (2, 0, ["a", "b", "a"])], "qid long, level int, segments array<string>")
    cliques = retrieval.cliques(wanted, "fd")
    sizes = docs.selectExpr("doc_id", "size(segments) AS len")
    names = ("kind", "a", "b", "doc_id", "len", "tf")
    want = retrieval.match_index(retrieval.index(docs), cliques, sizes).select(*names)
    for limit in (1 << 20, 8):
        got = retrieval.match_lines(docs, cliques, limit)
        assert sorted(map(str, got.select(*names).collect())) == sorted(map(str, want.selectExpr("kind", "a", "b", "doc_id", "CAST(len AS LONG) len", "CAST(tf AS LONG) tf").collect()))
        assert "Exchange hashpartitioning(term" not in got._jdf.queryExecution().executedPlan().toString()


def test_cliques_of_many_documents_equal_each_document():
    r = random.Random(10)
    word = lambda: "".join(r.choice("ab") for _ in range(r.randint(0, 3)))
    for _ in range(200):
        rows = sorted({(k, word(), None if k == "T" else word()) for k in "TOUTOU" for _ in range(4)}, key=str)
        bodies = ["".join(r.choice("aabbccccccc\U00020000") for _ in range(r.randint(0, 40))) for _ in range(6)]
        got = {(rows[k], d): n for k, d, n in zip(*(x.tolist() for x in retrieval.Cliques(rows)(bodies)))}
        want = {}
        for d, body in enumerate(bodies):
            for kind, a, b in rows:
                if kind == "U":
                    n = len(re.findall(f"{a}.{{0,{WINDOW}}}{b}|{b}.{{0,{WINDOW}}}{a}", body)) if a and b else 0
                else:
                    n = body.count(a + (b or "")) if a + (b or "") else 0
                if n:
                    want[(kind, a, b), d] = n
        assert got == want


def test_matches_are_not_shuffled_to_their_cliques(spark, sf):
    """Scores join a stated query set with its matches where they are: only sums by topic and document, and by clique, are shuffled."""
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = library.QUERIES["sd_scores"](spark, sf)._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    assert "SortMergeJoin" not in plan.split("BroadcastExchange")[0]
