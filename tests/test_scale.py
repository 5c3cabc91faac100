"""Paths for tables too large to broadcast give the same rows; solvers, sums and scans equal brute force."""

import itertools
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from gaprank.operators import baselines, features, metrics, ranker, retrieval, segment, sizing, stats, text, tree
from gaprank.plans import rowlocal, workloads
from gaprank.plans.workloads import FIXED, Data


@pytest.fixture(scope="module")
def data(spark, sf):
    return Data(spark, sf)


def same(a, b):
    return sorted(map(str, a.collect())) == sorted(map(str, b.collect()))


def test_looked_up_by_shuffles(spark, data):
    gaps = text.gaps(text.sentences(data.set_c))
    a, b = (features.assemble(gaps, data.pairs, data.unigrams, data.bigrams, limit=n) for n in (None, 0))
    assert same(a, b) and a.count() > 1000


@pytest.mark.parametrize("boundary", ["sentinel", "zero", "absent"])
def test_row_local_scoring(spark, data, boundary):
    odd = spark.createDataFrame([("0", ""), ("1", "a"), ("2", "ab"), ("3", "中文 𠀀é"), ("4", "a中b")], "sent_id string, clause string")
    sents = text.sentences(data.set_c.select("sent_id", "clause").union(odd))
    feats = features.assemble(text.gaps(sents), data.pairs, data.unigrams, data.bigrams, boundary)
    want = tree.spans(tree.collect(ranker.score(feats, FIXED), sents), "arrow")
    for limit in (None, 0):
        assert same(rowlocal.spans(sents, data.pairs, data.unigrams, data.bigrams, FIXED, boundary, limit), want.withColumn("n", F.col("n").cast("int")))


@pytest.mark.parametrize("method", list(baselines.METHODS))
def test_matching_with_a_joined_dictionary(spark, data, method):
    empty = spark.createDataFrame([("0", "")], "sent_id string, clause string")
    sents = text.sentences(data.set_c.select("sent_id", "clause").union(empty))
    assert same(baselines.segment(sents, data.matching, method), baselines.segment(sents, data.matching, method, limit=0))


def test_tagger_with_joined_counts(spark, data):
    sents = text.sentences(data.set_c)
    assert same(baselines.tagger(sents, data.statistics), baselines.tagger(sents, data.statistics, limit=0))


def test_lattice_equals_enumeration():
    random.seed(1)
    for _ in range(200):
        words = {"".join(random.choice("ab") for _ in range(random.randint(1, 3))): random.randint(1, 9) for _ in range(4)}
        units = [random.choice("abc") for _ in range(random.randint(1, 8))]
        total = sum(words.values()) + 1
        best = -np.inf
        for cuts in itertools.product([0, 1], repeat=len(units) - 1):
            parts, now = [], units[0]
            for c, u in zip(cuts, units[1:]):
                if c:
                    parts.append(now)
                    now = u
                else:
                    now += u
            parts.append(now)
            counts = [words.get(p, 0.1 if len(p) == 1 else 0) for p in parts]
            if all(counts):
                best = max(best, sum(np.log(n / total) for n in counts))
        got = baselines.best_path(units, words, 3)
        assert "".join(got) == "".join(units)
        assert sum(np.log(words.get(p, 0.1) / total) for p in got) == pytest.approx(best)


def test_viterbi_equals_enumeration():
    random.seed(2)
    follows = {"B": "ME", "M": "ME", "E": "BS", "S": "BS"}
    for _ in range(100):
        emit = {(t, u): random.randint(1, 9) for t in "BMES" for u in "ab"}
        move = {(a, b): random.randint(1, 9) for a in "BMES" for b in follows[a]}
        seen = {t: sum(n for (x, _), n in emit.items() if x == t) for t in "BMES"}
        units = [random.choice("abc") for _ in range(random.randint(1, 6))]
        e = lambda t, u: np.log((emit.get((t, u), 0) + 1) / (seen[t] + 3))  # noqa: E731, B023
        m = lambda a, b: np.log((move.get((a, b), 0) + 1) / (seen[a] + 4))  # noqa: E731, B023
        legal = [t for t in itertools.product("BMES", repeat=len(units)) if t[0] in "BS" and t[-1] in "ES" and all(b in follows[a] for a, b in zip(t, t[1:]))]
        cost = lambda t: sum(e(a, u) for a, u in zip(t, units)) + sum(m(a, b) for a, b in zip(t, t[1:]))  # noqa: E731, B023
        best = max(map(cost, legal))
        parts = baselines.viterbi(units, emit, move, seen, 2)
        tags = "".join("S" if len(p) == 1 else "B" + "M" * (len(p) - 2) + "E" for p in parts)
        assert "".join(parts) == "".join(units) and cost(tags) == pytest.approx(best)


def test_unigrams_from_bigrams(spark, data):
    sents = text.sentences(data.set_c)
    assert same(stats.unigrams(sents), stats.unigrams_of(stats.bigrams(sents)))
    assert stats.unigrams_of(stats.bigrams(sents.limit(0))).count() == 0


def test_pair_sums_equal_pairs(spark, data):
    graded = data.graded(data.set_c).cache()
    want = ranker.pairs(graded).groupBy("sent_id").agg(F.count("*").alias("n"), *(F.sum(f"d_{f}").alias(f"d_{f}") for f in features.NAMES))
    got, want = ({r.sent_id: r for r in df.collect()} for df in (ranker.pair_sums(graded), want))
    assert got.keys() == want.keys()
    for k, r in got.items():
        assert r.n == want[k].n and all(r[f"d_{f}"] == pytest.approx(want[k][f"d_{f}"], abs=1e-4) for f in features.NAMES)


def toy(spark, n=24, seed=5):
    r = random.Random(seed)
    rows = [(f"s{s}", ix, g + r.random() * 2, r.choice([0.0, 0.5, 1.0]), g % 2, g * 3 + r.randint(0, 9), g) for s in range(n) for ix in range(1, r.randint(2, 9)) for g in [r.randint(1, 3)]]
    return rows, spark.createDataFrame(rows, "sent_id string, ix int, mi double, dts double, dict int, freq long, grade int").cache()


@pytest.mark.parametrize("scope", ["sentence", "all"])
def test_hinge_equals_pairs(spark, scope):
    rows, df = toy(spark)
    w = {"mi": 0.3, "dts": -0.4}
    f = lambda r: w["mi"] * r[2] + w["dts"] * r[3]
    pairs = [(a, b) for a in rows for b in rows if a[6] > b[6] and (scope == "all" or a[0] == b[0])]
    loss = [max(0.0, 1 - (f(a) - f(b))) for a, b in pairs]
    slope = [sum(b[k] - a[k] for a, b in pairs if 1 - (f(a) - f(b)) > 0) / len(pairs) for k in (2, 3)]
    h = ranker.hinge(df, w, ("mi", "dts"), scope)
    assert h["pairs"] == len(pairs) and h["objective"] == pytest.approx(0.125 + sum(loss) / len(pairs))
    assert [h["gradient"]["mi"], h["gradient"]["dts"]] == pytest.approx([0.3 + slope[0], -0.4 + slope[1]])
    if scope == "sentence":
        t = ranker.Tagged.of(df)
        risk, own = t.risk(np.stack([t.x["mi"], t.x["dts"]], 1))(np.array([0.3, -0.4]))
        assert risk == pytest.approx(sum(loss) / len(pairs)) and own.tolist() == pytest.approx(slope)


def test_solvers_reach_one_minimum(spark):
    _, df = toy(spark, 40, 6)
    t = ranker.Tagged.of(df)
    scale = {f: t.x[f].std() for f in ("mi", "dts", "freq")}
    found = {s: t.objective(ranker.fit(df, tuple(scale), solver=s), scale) for s in ("local", "planes", "svc")}
    assert found["planes"] == pytest.approx(found["local"], rel=1e-3) and found["local"] <= found["svc"] * 1.001
    rng = np.random.default_rng(1)
    best = ranker.fit(df, tuple(scale), solver="local")
    for _ in range(300):  # no model near by is better
        other = ranker.GapModel({f: w + rng.normal(0, 0.05) / scale[f] for f, w in best.weights.items()})
        assert t.objective(other, scale) >= found["local"] * (1 - 2e-4)


def test_svc_hands_over_beyond_its_pairs(spark, monkeypatch):
    _, df = toy(spark)
    monkeypatch.setattr(ranker, "SVC_PAIRS", 10)
    assert ranker.fit(df, ("mi",), solver="svc").params["solver"] == "planes"


@pytest.mark.parametrize("limit", [1 << 20, 40])
def test_scan_equals_counting(spark, limit):
    random.seed(3)
    body = lambda n: "".join(random.choice("abc") for _ in range(n))
    docs = [(i, body(random.randint(0, 60))) for i in range(40)] + [(99, None)]
    coll = retrieval.collection(spark.createDataFrame(docs, "doc_id long, text string"))
    words = ["a", "ab", "abc", "ca", "bb", "zz"]
    wanted = [("T", w, None) for w in words] + [(k, a, b) for k in "OU" for a in words for b in words[:3]]
    got = {tuple(r)[:4]: r.tf for r in retrieval.match_scan(coll, spark.createDataFrame(wanted, "kind string, a string, b string"), limit).collect()}
    want = {}
    for kind, a, b in wanted:
        for d, t in docs:
            what = a if kind == "T" else a + b if kind == "O" else f"{a}.{{0,8}}{b}|{b}.{{0,8}}{a}"
            if n := len(re.findall(what, t or "")):
                want[kind, a, b, d] = n
    assert got == want
    topics = spark.createDataFrame([(1, "ab"), (2, "abc"), (3, ""), (4, "ab")], "qid long, whole string")
    assert {tuple(r) for r in retrieval.relevance(coll, topics, limit).collect()} == {(q, d) for q, w in ((1, "ab"), (2, "abc"), (4, "ab")) for d, t in docs if t and w in t}


def measured(rows):
    """Rank precision of (sent, ias, grade) rows, pair by pair."""
    wrong = every = 0
    for _, own in itertools.groupby(sorted(rows), key=lambda r: r[0]):
        own = list(own)
        for a in own:
            for b in own:
                if a[2] > b[2]:
                    every += 1
                    wrong += a[1] < b[1]
    return round(1 - wrong / every, 6)


def test_experiments_equal_brute_force(spark, data):
    """Feature sets, training sizes, stop lengths and overlaps of set C with the trained ranker, from its weights by hand."""
    graded = [r for r in data.graded(data.tests(("C",))).collect()]
    by_hand = lambda m: [(r.sent_id, round(sum((w * r[f] for f, w in sorted(m.weights.items())), 0.0), 6), r.grade) for r in graded]
    got = {r.features: r.value for r in workloads.ablation(data, ("C",), 200).collect()}
    for name, use in workloads.FEATURE_SETS.items():
        m = data.trained(use, 200) if len(use) > 1 else ranker.GapModel({use[0]: 1.0})
        assert got[name] == pytest.approx(measured(by_hand(m)), abs=2e-6), name
    got = {r["size"]: r.value for r in workloads.size_sweep(data, (100, 200), ("C",)).collect()}
    assert got == {n: pytest.approx(measured(by_hand(data.trained(n=n))), abs=2e-6) for n in (100, 200)}

    model = data.trained(n=200)
    scored = {}
    for r, (_, ias, grade) in zip(graded, by_hand(model)):
        scored.setdefault(r.sent_id, {})[r.ix] = (ias, grade)
    clauses = {r.sent_id: r.clause for r in data.tests(("C",)).collect()}

    def cut(s, lo, hi, stop):
        if hi - lo <= stop or hi - lo < 2:
            return []
        at = min(range(lo + 1, hi), key=lambda i: (scored[s][i][0], i))
        return cut(s, lo, at, stop) + [at] + cut(s, at, hi, stop)

    n = {s: len(c.replace(" ", "")) for s, c in clauses.items()}
    for r in workloads.stop_lengths(data, model, ("C",), (2, 5)).collect():
        cuts = [scored[s][i][1] for s in clauses for i in cut(s, 0, n[s], r.stop)]
        assert (r.cuts, r.right_strict, r.right_lenient) == (len(cuts), sum(g == 1 for g in cuts), sum(g <= 2 for g in cuts))

    spans = lambda ends: list(zip([0, *ends], ends))

    def crossing(ends_by):
        per = []
        for s, c in clauses.items():
            gold = spans(list(itertools.accumulate(map(len, c.split(" ")))))
            per.append(sum(a < x < b < y or x < a < y < b for a, b in spans([*ends_by[s], n[s]]) for x, y in gold))
        return sum(per), sum(x > 0 for x in per)

    got = {r.method: r for r in workloads.overlap_counts(data, model, ("C",), ("fmm",)).collect()}
    ranked = {s: cut(s, 0, n[s], 2) for s in clauses}
    assert (got["ranker"].crossings, got["ranker"].sentences) == crossing(ranked) and got["ranker"].cuts == sum(map(len, ranked.values()))
    words = {r.term: r.df for r in data.matching.collect()}
    fmm = {s: list(itertools.accumulate(map(len, baselines.forward(list(c.replace(" ", "")), words, max(map(len, words))))))[:-1] for s, c in clauses.items()}
    assert (got["fmm"].crossings, got["fmm"].sentences) == crossing(fmm)
    weakest = {s: sorted(sorted(scored.get(s, {}), key=lambda i: (scored[s][i][0], i))[: len(fmm[s])]) for s in clauses}
    assert (got["ranker@fmm"].crossings, got["ranker@fmm"].sentences) == crossing(weakest) and got["ranker@fmm"].cuts == got["fmm"].cuts


def test_shared_data_is_released(spark, sf):
    d = workloads.shared(spark, sf)
    assert workloads.shared(spark, sf) is d and d.words.storageLevel.useMemory
    kept = d.words
    workloads.forget()
    assert not kept.storageLevel.useMemory and workloads.shared(spark, sf) is not d


def test_bytes_are_counted(spark):
    df = spark.createDataFrame([("ab", "é"), (None, "c")], "x string, y string")
    assert sizing.bytes_of(df, ("x", "y")) == 2 * sizing.ROW_BYTES + 2 + 2 + 1
    assert sizing.bytes_of(df.limit(0), ("x",)) == 0


def test_ends_of_pieces(spark):
    df = spark.createDataFrame([(["ab", "c", "def"],), (["𠀀é"],), ([],)], "s array<string>")
    assert [r.e for r in df.select(text.ends(F.col("s")).alias("e")).collect()] == [[2, 3, 6], [2], []]


def test_cuts_by_a_column(spark):
    rows = [("a", list("abcd"), 4, [(1, 3.0), (2, 1.0), (3, 2.0)], 2), ("b", list("abcd"), 4, [(1, 3.0), (2, 1.0), (3, 2.0)], 0)]
    df = spark.createDataFrame(rows, "sent_id string, units array<string>, n int, g array<struct<ix:int,ias:double>>, k int")
    assert {r.sent_id: r.segments for r in segment.by_cuts(df, "k").collect()} == {"a": ["ab", "c", "d"], "b": ["abcd"]}


def test_summaries_by_group(spark):
    ap = spark.createDataFrame([("a|1", 1, 0.5, 0.5), ("a|2", 1, 1.0, 0.0), ("b|1", 1, 0.25, 1.0)], "qid string, relevant long, ap double, r_precision double")
    got = {r.m: r for r in metrics.summary(ap, by=[workloads.set_of("qid").alias("m")]).collect()}
    assert got["a"].map == 0.75 and got["a"].gmap == pytest.approx(0.5**0.5, abs=1e-6) and got["b"].r_precision == 1.0
