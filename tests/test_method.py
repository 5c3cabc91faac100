"""Worked cases, invariants and brute force for the method."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from gaprank.operators import baselines, features, gold, lexicon, metrics, ranker, segment, stats, text, tree

#: The worked example's printed features and grades (fixed values).
DTS = [1985.26, -1447.6, 822.64, -844.05, 931.25, -471.24]
MI = [6.67, 2.59, 8.67, 5.94, 9.22, 2.29]
GRADES = [3, 1, 3, 2, 3, 1]


def recursive(ias, lo, hi, depth, out):
    if hi - lo < 2:
        return
    i = min(range(lo + 1, hi), key=lambda g: (ias[g - 1], g))
    out[i] = (lo, hi, depth)
    recursive(ias, lo, i, depth + 1, out)
    recursive(ias, i, hi, depth + 1, out)


def test_tree_equals_recursion():
    random.seed(1)
    for _ in range(3000):
        n = random.randint(0, 14)
        ias = [random.randint(0, 5) for _ in range(max(0, n - 1))]
        out = {}
        recursive(ias, 0, n, 0, out)
        assert [out[i + 1] for i in range(len(ias))] == tree.nodes(ias, n)


def collected(spark, words_and_scores):
    rows = [(str(k), list(w), len(w), [(i + 1, float(s)) for i, s in enumerate(ss)]) for k, (w, ss) in enumerate(words_and_scores)]
    return spark.createDataFrame(rows, "sent_id string, units array<string>, n int, g array<struct<ix:int,ias:double>>")


def test_expressions_equal_arrow(spark):
    random.seed(2)
    cases = [("abcdefghijkl"[: (n := random.randint(0, 12))], [random.randint(0, 4) for _ in range(max(0, n - 1))]) for _ in range(200)]
    c = collected(spark, cases)
    a = {r.sent_id: r.spans for r in tree.spans(c).collect()}
    b = {r.sent_id: r.spans for r in tree.spans(c, "arrow").collect()}
    assert a == b


def segments(df):
    return {r.sent_id: "·".join(r.segments) for r in df.collect()}


def test_worked_segmentations(spark):
    c = collected(spark, [("ABCDEFG", MI), ("ABCD", [3, 1, 2]), ("ABCDEFG", [5, 2, 1, 6, 3, 7]), ("", []), ("A", []), ("AB", [1]), ("ABC", [1, 1])])
    s = tree.spans(c)
    two = segments(segment.by_length(s, 2))
    assert two["0"] == "AB·CD·EF·G"
    assert two["1"] == "AB·CD"
    assert two["3"] == "" and two["4"] == "A" and two["5"] == "AB" and two["6"] == "A·BC"
    assert segments(segment.by_depth(s, 1))["2"] == "ABC·DEFG"
    assert segments(segment.by_depth(s, 2))["2"] == "AB·C·DE·FG"
    assert segments(segment.by_cuts(c, 1))["0"] == "ABCDEF·G"
    assert segments(segment.by_threshold(c, 3.0))["0"] == "AB·CDEF·G"


def test_boundaries_are_nested_and_leaves_short(spark):
    random.seed(3)
    cases = [("abcdefghijklmnop"[: (n := random.randint(2, 16))], [random.random() for _ in range(n - 1)]) for _ in range(50)]
    s = tree.spans(collected(spark, cases))
    levels = segment.levels(s, [1, 2, 3, 5]).collect()
    for r in levels:
        cuts = {k: set(itertools.accumulate(map(len, v))) for k, v in r.levels.items()}
        assert cuts[1] >= cuts[2] >= cuts[3] >= cuts[5]
        assert all(len(x) <= k for k, v in r.levels.items() for x in v)
        assert "".join(r.levels[1]) == "".join(r.levels[5])


def clauses(spark, *texts):
    df = spark.createDataFrame([(t, "en") for t in texts], "text string, lang string")
    return text.clauses(df)


def test_units_and_gaps(spark):
    c = spark.createDataFrame([("1", "中文 𠀀é"), ("2", ""), ("3", None), ("4", "a")], "sent_id string, clause string")
    got = {r.sent_id: (r.units, r.n) for r in text.sentences(c).collect()}
    assert got["1"] == (["中", "文", "𠀀", "é"], 4) and got["2"] == ([], 0) == got["3"] and got["4"] == (["a"], 1)
    g = [tuple(r) for r in text.gaps(text.sentences(c)).collect()]
    assert g == [("1", 1, "^", "中", "文", "𠀀"), ("1", 2, "中", "文", "𠀀", "é"), ("1", 3, "文", "𠀀", "é", "$")]


def test_t_score_bounds_and_telescoping(spark):
    c = clauses(spark, "the cat sat on the mat. a cat ran to the tap", "at the top the pot sat. no cat can act")
    s = text.sentences(c)
    uni, bi = stats.unigrams(s), stats.bigrams(s)
    table = features.bigram_table(uni, bi)
    at = features.looked_up(text.gaps(s), table)
    t = features.t_score(F.col("l_ratio"), F.col("l_var"), F.col("m_ratio"), F.col("m_var"))
    rows = at.select(t.alias("t"), "l_n", "m_n").collect()
    assert rows and all(-(r.l_n**0.5) - 1e-9 <= r.t <= r.m_n**0.5 + 1e-9 for r in rows)
    last = features.t_score(F.col("m_ratio"), F.col("m_var"), F.col("r_ratio"), F.col("r_var"))
    per = at.select("sent_id", "ix", t.alias("t"), last.alias("u"), features.dts().alias("d")).orderBy("sent_id", "ix").collect()
    for _, g in itertools.groupby(per, key=lambda r: r.sent_id):
        g = list(g)
        assert sum(r.d for r in g) == pytest.approx(g[0].t - g[-1].u)
    assert round(sum(DTS), 2) == 976.26


def test_rank_precision_and_ties(spark):
    def value(ias, grades, ties="strict"):
        df = spark.createDataFrame([("s", i, float(a), g) for i, (a, g) in enumerate(zip(ias, grades))], "sent_id string, ix int, ias double, grade int")
        r = metrics.rank_precision(df, ties=ties).first()
        return r.value, r.tied_pairs

    assert value(GRADES, GRADES) == (1.0, 0)
    assert value([-g for g in GRADES], GRADES)[0] == 0.0
    assert value([1, 1, 1], [3, 1, 2]) == (1.0, 3)
    assert value([1, 1, 1], [3, 1, 2], "half")[0] == 0.5
    assert value([1, 1, 1], [3, 1, 2], "pessimistic")[0] == 0.0
    random.seed(4)
    for _ in range(5):
        n = 12
        ias, gr = [random.randint(0, 4) for _ in range(n)], [random.randint(1, 3) for _ in range(n)]
        pairs = [(i, j) for i in range(n) for j in range(n) if gr[i] > gr[j]]
        if pairs:
            assert value(ias, gr)[0] == pytest.approx(1 - sum(ias[i] < ias[j] for i, j in pairs) / len(pairs), abs=1e-6)


def test_overlaps_of_worked_cases(spark):
    mk = lambda *segs: spark.createDataFrame([("s", list(segs))], "sent_id string, segments array<string>")
    assert metrics.overlaps(mk("AB", "CD"), mk("AB", "CD")).first().crossings == 0
    assert metrics.overlaps(mk("ABC", "D"), mk("AB", "CD")).first().crossings == 1
    assert metrics.overlaps(mk("AB", "C", "DE", "F"), mk("AB", "CD", "EF")).first().crossings == 2
    r = metrics.word_prf(mk("AB", "C", "D"), mk("AB", "CD")).first()
    assert (r.predicted, r.gold, r.hits) == (3, 2, 1)


def test_grades_and_assessors(spark):
    c = clauses(spark, *["sunflower field"] + ["sun flower"] * 1)
    counts = spark.createDataFrame([("sun", 9), ("flower", 9)], "term string, df long")
    got = {(r.ix): r.grade for r in gold.grades(c.filter("clause = 'sunflower field'"), counts).collect()}
    assert got[3] == 2 and got[9] == 1 and got[1] == 3 and len(got) == 13
    a = gold.assess(c, counts)
    assert {tuple(r) for r in gold.adjudicate(a).collect()} == {tuple(r) for r in gold.grades(c, counts, 5).collect()}
    assert gold.two_class(gold.grades(c, counts), 1).filter("grade = 2").count() == 0


def test_solvers_agree_and_order_a_separable_toy(spark):
    random.seed(5)
    rows = []
    for s in range(30):
        for ix in range(1, 9):
            g = random.randint(1, 3)
            rows.append((f"s{s}", ix, g * 2.0 + random.random() * 0.5, random.random(), g % 2, g * 10, g))
    df = spark.createDataFrame(rows, "sent_id string, ix int, mi double, dts double, dict int, freq long, grade int").cache()
    for solver in ("svc", "local", "planes"):
        m = ranker.fit(df, ("mi", "dts"), solver=solver)
        assert metrics.rank_precision(ranker.score(df, m)).first().value == 1.0, solver
        assert ranker.GapModel.from_json(m.to_json()) == m
    w = {"mi": 0.2, "dts": -0.1}
    h = ranker.hinge(df, w, ("mi", "dts"))
    f = lambda r: w["mi"] * r[2] + w["dts"] * r[3]
    loss = [max(0.0, 1 - (f(a) - f(b))) for a in rows for b in rows if a[0] == b[0] and a[6] > b[6]]
    assert h["pairs"] == len(loss) and h["objective"] == pytest.approx(0.5 * (0.04 + 0.01) + sum(loss) / len(loss))


def test_matching_baselines():
    words = {"ab": 3, "abc": 2, "cd": 5, "d": 1}
    assert baselines.forward(list("abcd"), words, 3) == ["abc", "d"]
    assert baselines.backward(list("abcd"), words, 3) == ["ab", "cd"]
    assert baselines.both_ways(list("abcd"), words, 3) == ["ab", "cd"]
    assert baselines.best_path(list("abcd"), words, 3) == ["ab", "cd"]
    for m in baselines.METHODS.values():
        assert m([], words, 3) == [] and "".join(m(list("xyz"), words, 3)) == "xyz"


def test_tagger_and_lexicon(spark):
    c = clauses(spark, "the cat sat on the mat. the cat ran", "the mat is on the cat")
    out = baselines.tagger(text.sentences(c), c).collect()
    src = {r.sent_id: "".join(r.units) for r in text.sentences(c).collect()}
    assert all("".join(r.segments) == src[r.sent_id] for r in out)
    lex = lexicon.build(c, 2)
    assert [r.term for r in lex.collect()] == ["the", "cat"]
    assert {(r.x, r.y) for r in lexicon.inner_bigrams(lex).collect()} == {("t", "h"), ("h", "e"), ("c", "a"), ("a", "t")}


def test_average_precision_by_hand(spark):
    run = spark.createDataFrame([(1, 10, 1), (1, 11, 2), (1, 12, 3), (2, 10, 1)], "qid long, doc_id long, rk int")
    rel = spark.createDataFrame([(1, 10), (1, 12), (2, 99)], "qid long, doc_id long")
    got = {r.qid: (r.ap, r.r_precision) for r in metrics.average_precision(run, rel).collect()}
    assert got[1] == (round((1 + 2 / 3) / 2, 6), 0.5) and got[2] == (0.0, 0.0)
    s = metrics.summary(metrics.average_precision(run, rel)).first()
    assert s.topics == 2 and s.gmap == pytest.approx((got[1][0] * 1e-5) ** 0.5, abs=1e-5)
