"""Features, grades, trees and segments in a sentence's own row equal those of the joined plans, and no gap is shuffled."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from gaprank import queries as library
from gaprank.operators import features, gold, lexicon, metrics, ranker, segment, sizing, stats, text, tree
from gaprank.plans import rowlocal
from gaprank.plans.workloads import FIXED, Data

library.load()


@pytest.fixture(scope="module")
def data(spark, sf):
    return Data(spark, sf)


@pytest.fixture(scope="module")
def odd(spark, data):
    more = spark.createDataFrame([("1", "a"), ("2", "ab"), ("3", "中文 𠀀é"), ("4", "a中b c"), ("5", "x" * 3000 + " y")], "sent_id string, clause string")
    return data.set_c.select("sent_id", "clause").union(more)


def rows_of(df):
    return sorted(map(str, df.select(*sorted(df.columns)).collect()))


def test_trees_equal_the_stack(monkeypatch):
    r = random.Random(3)
    for rounds in (64, 1):
        monkeypatch.setattr(rowlocal, "ROUNDS", rounds)
        for _ in range(60):
            gaps = np.array([r.choice((0, 1, 2, 9, 40)) for _ in range(8)])
            ias = np.array([r.randint(0, 6) / 2 for _ in range(gaps.sum())])
            got = list(zip(*(x.tolist() for x in rowlocal.trees(ias, gaps)))) if gaps.sum() else []
            ends = np.cumsum(gaps)
            assert got == [x for e, g in zip(ends, gaps) for x in tree.nodes(ias[e - g : e].tolist(), int(g) + 1)]
    falling = np.array([0.0, *range(5000, 0, -1)])
    assert list(zip(*(x.tolist() for x in rowlocal.trees(falling, np.array([5001]))))) == tree.nodes(falling.tolist(), 5002)


def test_a_run_of_equal_gaps_holds_up_its_own_sentence_only(monkeypatch):
    seen, nodes = [], tree.nodes
    monkeypatch.setattr(tree, "nodes", lambda ias, n: seen.append(n) or nodes(ias, n))
    ias, gaps = np.array([3.0, 1.0, 2.0, *[5.0] * 500, 4.0, 2.0, 1.0]), np.array([3, 501, 2])
    got = list(zip(*(x.tolist() for x in rowlocal.trees(ias, gaps))))
    assert seen == [502] and got == [x for a, g in ((0, 3), (3, 501), (504, 2)) for x in nodes(ias[a : a + g].tolist(), g + 1)]


def test_rounding_is_that_of_sql():
    assert rowlocal.rounded(np.array([0.0078125, -0.0078125, 0.0])).tolist() == [0.007813, -0.007813, 0.0]


def test_lines_equal_joins(data, odd):
    rows = data.lines(odd, (*features.NAMES, "ias", "spans", "inversions", "tied", "comparable"), FIXED, {"grade": 5}, {"two": ("span_len", 2), "deep": ("depth", 2)})
    feats = features.assemble(text.gaps(text.sentences(odd)), data.pairs, data.unigrams, data.bigrams)
    at = rows.select("sent_id", F.posexplode(F.arrays_zip(*features.NAMES, "ias")).alias("ix", "g")).select("sent_id", (F.col("ix") + 1).alias("ix"), "g.*")
    assert rows_of(at) == rows_of(ranker.score(feats, FIXED).select("sent_id", "ix", *features.NAMES, "ias"))
    spans = tree.spans(tree.collect(ranker.score(feats, FIXED), text.sentences(odd)), "arrow")
    assert rows_of(rows.select("sent_id", "spans")) == rows_of(spans.select("sent_id", "spans"))
    for name, want in (("two", segment.by_length(spans, 2)), ("deep", segment.by_depth(spans, 2))):
        assert rows_of(rows.select("sent_id", F.col(name).alias("segments"))) == rows_of(want.select("sent_id", "segments"))
    want = metrics.inversions(ranker.score(data.graded(odd), FIXED)).select("sent_id", "inversions", "tied", "comparable")
    assert rows_of(rows.filter(F.size("grade") > 0).select(*want.columns)) == rows_of(want)


@pytest.mark.parametrize("common", [1, 5])
def test_grades_in_rows(data, odd, common):
    got, want = gold.grades(odd, data.words, common), gold.grades(odd, data.words, common, limit=-1)
    assert rows_of(got) == rows_of(want) and got.dtypes == want.dtypes


def test_assessors_in_rows(data, odd):
    every = gold.assess(odd, data.words)
    assert rows_of(gold.adjudicated(odd, data.words)) == rows_of(gold.adjudicate(every))
    assert metrics.agreement_of(gold.grade_rows(odd, data.words, gold.ASSESSORS), list(gold.ASSESSORS)).first() == metrics.agreement(every).first()


@pytest.mark.parametrize("held", [200_000, 3])
def test_counts_of_one_pass(monkeypatch, data, odd, held):
    monkeypatch.setattr(stats, "HELD", held)
    got = stats.counted(odd.union(odd))
    assert rows_of(got.filter("y IS NOT NULL").withColumnRenamed("n", "r_xy")) == rows_of(stats.bigrams(text.sentences(odd.union(odd))))
    assert rows_of(got.filter("y IS NULL").select("x", "n")) == rows_of(lexicon.word_counts(odd.union(odd)).select(F.col("term").alias("x"), F.col("df").alias("n")))
    assert data.words.dtypes == lexicon.word_counts(odd).dtypes and data.bigrams.dtypes == stats.bigrams(text.sentences(odd)).dtypes


def test_tables_beyond_the_limit(monkeypatch, data, odd):
    cuts = {"a": ("span_len", 2), "b": ("depth", 2)}
    make = lambda: [data.graded(odd), data.inverted(odd), data.cut(odd, cuts), metrics.boundaries(data.bounded(odd), [2, 5]), data.nodes(odd)]
    want = [rows_of(x) for x in make()]
    monkeypatch.setattr(sizing, "BROADCAST_BYTES", -1)
    assert [rows_of(x) for x in make()] == want


def test_hinge_in_rows(data, odd):
    w, use = {"mi": 0.5, "dict": 0.5}, ("mi", "dict")
    got, want = ranker.hinge_of(data.lines(odd, use, common={"grade": 5}), w, use), ranker.hinge(data.graded(odd), w, use)
    assert got["pairs"] == want["pairs"] and got["objective"] == pytest.approx(want["objective"])
    assert got["gradient"] == pytest.approx(want["gradient"]) and ranker.hinge_of(data.lines(odd.limit(0), use, common={"grade": 5}), w, use)["pairs"] == 0


#: Queries that shuffled gaps before: keyed by their place, by the parts of words, or to collect them again.
NARROW = "gold_grades adjudicated_grades annotator_agreement boundary_precision gold_by_lang rank_precision_dict rank_precision_mi rank_precision_strict cut_tree cut_tree_arrow gold_two_class granularity_levels novel_words rank_precision rank_precision_dts rank_precision_freq segments_depth segments_len2 segments_len3".split()


@pytest.mark.parametrize("name", NARROW)
def test_gaps_are_not_shuffled(spark, sf, name):
    plan = library.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0]
    assert not any(k in plan for k in ("head#", "tail#", "collect_list", "Window ["))
    assert not any("Exchange hashpartitioning" in x and "ix#" in x for x in plan.splitlines())


def test_languages_travel_with_their_clauses(spark, sf):
    plan = library.QUERIES["gold_by_lang"](spark, sf)._jdf.queryExecution().optimizedPlan().toString().split("InMemoryRelation")[0]
    assert "Join" not in plan


def test_held_out_ids_are_broadcast(spark, sf):
    """The clauses themselves aren't shuffled a second time to leave the other test sets out, however small Spark's own limit is."""
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = Data(spark, sf).parts["training"]._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def _words(counts):
    import pyarrow as pa

    return gold.Words(pa.array(list(counts), pa.string()), np.array(list(counts.values()), np.int64))


def test_known_words_take_a_few_bytes_a_term():
    """They are sent to every worker, and stand in the driver once: no string object, no dict entry for each."""
    import pickle
    import tracemalloc

    kept = pickle.dumps(_words({f"word{i}": i for i in range(100_000)}))
    tracemalloc.start()
    words = pickle.loads(kept)
    got = words(["word7", "word99999", "word", ""])
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert got.tolist() == [7, 99999, 0, 0] and held < 40 * 100_000


def test_terms_of_one_hash_stay_apart(monkeypatch):
    monkeypatch.setattr(gold, "hash", lambda w: len(w) % 2, raising=False)
    counts = {"a": 1, "bc": 2, "d": 3, "efg": 4, "中文": 5}
    assert _words(counts)(["d", "中文", "a", "x", "bc", "efg", "efgh", "", "bc"]).tolist() == [3, 5, 1, 0, 2, 4, 0, 0, 2]
    assert _words({})(["d"]).tolist() == [0]


@pytest.mark.parametrize("letters", [1 << 22, 5])
def test_grades_equal_a_walk_of_words(monkeypatch, letters):
    monkeypatch.setattr(gold.Grader, "LETTERS", letters)
    r = random.Random(5)
    some = lambda n: "".join(r.choice("ab中") for _ in range(n))
    counts = {some(r.randint(1, 4)): r.randint(1, 9) for _ in range(60)}
    said = [" ".join(some(r.randint(1, 9)) for _ in range(r.randint(1, 6))) for _ in range(80)] + ["", "a", "a  b", "ab" * 300]
    for known in (counts, {}):
        grader = gold.Grader(_words(known), [5, 3, 8])
        for _ in range(2):
            got, n = grader(said)
            for least, grades in zip((5, 3, 8), got):
                want = []
                for c in said:
                    line = [g for w in c.split(" ") if w for g in [*(2 if known.get(w[:k], 0) >= least and known.get(w[k:], 0) >= least else 3 for k in range(1, len(w))), 1]]
                    want.append(line[:-1])
                assert grades.tolist() == [g for x in want for g in x] and n.tolist() == [len(x) for x in want]
