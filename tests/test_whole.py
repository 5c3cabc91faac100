"""Queries do the whole job: no clause, pair or sentence is left out."""

import re
from collections import Counter

import pyarrow.parquet as pq
import pytest

from gaprank.operators import retrieval, text
from gaprank.plans.workloads import Data
from gaprank.streaming import streams


@pytest.mark.parametrize("scale", ["sf0.001", "sf0.01"])
def test_clauses_of_any_length(spark, scale):
    """Every clause of letters and spaces with two words and more, by a plain walk over the texts."""
    folder = f"/root/testdata/{scale}"
    want = set()
    for t in pq.read_table(f"{folder}/documents.parquet", columns=["text"])["text"].to_pylist():
        for c in re.split(r"[.!?,;:\n|]+", (t or "").lower()):
            words = c.strip(" ").split(" ")
            if len(words) > 1 and all(w.isalpha() for w in words):
                want.add(" ".join(words))
    got = [r.clause for r in Data(spark, folder).clauses.select("clause").collect()]
    assert len(got) == len(set(got)) and set(got) == want and max(map(len, got)) > 4000


def test_very_long_clauses_are_kept_and_cut(spark, sf):
    long = " ".join(["some", "words"] * 30_000)
    df = spark.createDataFrame([(long, "en"), ("two words. one", "en")], "text string, lang string")
    assert sorted(len(r.clause) for r in text.clauses(df).collect()) == [9, len(long)]
    assert sorted(len(r.clause) for r in streams.clause_stream(df).collect()) == [9, len(long)]
    d = Data(spark, sf)
    top = max((r.n, r.sent_id) for r in text.sentences(d.clauses).select("n", "sent_id").collect())
    one = d.spans(d.clauses.filter(f"sent_id = '{top[1]}'")).first()
    assert top[0] > 4000 and len(one.spans) == top[0] - 1 and max(s.span_len for s in one.spans) == top[0]


def test_full_dependence_takes_all_pairs(spark):
    words = [f"w{k}" for k in range(9)]
    q = spark.createDataFrame([(1, 0, words), (2, 0, ["one"])], "qid long, level int, segments array<string>")
    got = {(r.a, r.b) for r in retrieval.cliques(q, "fd").filter("kind = 'U'").collect()}
    assert got == {(x, y) for i, x in enumerate(words) for y in words[i + 1 :]}


def test_samples_are_whole(spark, sf):
    d = Data(spark, sf)
    assert [d.sample(s).count() for s in "ABC"] == [d.parts["test"].count(), d.set_b.count(), d.set_c.count()]
    sets = Counter(r.sent_id.split("|")[0] for r in d.tests(("A", "B", "C")).select("sent_id").collect())
    assert dict(sets) == {s: d.sample(s).count() for s in "ABC"}
