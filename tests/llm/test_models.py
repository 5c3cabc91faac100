"""Models against brute force: exact covariance determinants, likelihoods and gradients, enumerated rules, sorted suffixes."""

import collections
import itertools
import math
import random

import numpy as np
import pytest

from gaprank.llm import language_id, ordinal_quality, outlier_rules, suffix_dedup, url_rules

from tests.llm.test_llm import WORDS, table


def exact_mcd(x, h, floors, scale):
    """Mean and covariance of the h rows with the smallest determinant, over all choices; floors on the diagonal as in the operator."""
    best = None
    for own in itertools.combinations(range(len(x)), h):
        part = x[list(own)]
        c = np.cov(part.T, bias=True) * scale + np.diag(np.square(floors))
        d = np.linalg.det(c)
        if best is None or d < best[0]:
            best = (d, part.mean(axis=0), c, set(own))
    return best


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_estimates_equal_the_exact_minimum(spark, seed):
    rng = np.random.default_rng(seed)
    p, n = 4, 16
    x = rng.normal(0, 1, (n, p)) * [0.4, 0.8, 0.6, 0.5] + [1.5, 1.0, 0.7, 0.9]
    x[13:] += [[9, 0, 7, 0], [8, 9, 0, 0], [0, 9, 9, 6]]
    x = np.round(x * outlier_rules.UNIT) / outlier_rules.UNIT
    rows = spark.createDataFrame([("g", *map(int, np.round(r * outlier_rules.UNIT))) for r in x], "g string, " + ", ".join(f"{f} long" for f in outlier_rules.FEATURES))
    fit = outlier_rules.concentrate(rows, ["g"]).first()
    scale = outlier_rules.HALF / outlier_rules.chi_square(outlier_rules.chi_square_quantile(outlier_rules.HALF, p), p + 2)
    det, mean, cov, own = exact_mcd(x, 12, outlier_rules.FLOORS, scale)
    low = np.array([[fit[f"l_{i}_{j}"] if j <= i else 0.0 for j in range(p)] for i in range(p)])
    assert fit.n == 12 and np.linalg.det(low @ low.T) <= det * 2  # one start ends in the best choice or in one like it
    far = lambda m, c: np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(c), x - m)
    cutoff = outlier_rules.chi_square_quantile(1 - outlier_rules.TAIL, p)
    ours, exact = far(np.array([fit[f"m_{i}"] for i in range(p)]), low @ low.T) > cutoff, far(mean, cov) > cutoff
    assert ours[13:].all() and exact[13:].all() and not own & {13, 14, 15}
    nearest = np.argsort(far(np.array([fit[f"m_{i}"] for i in range(p)]), low @ low.T))[:12]  # a further step would change nothing
    assert np.allclose(x[nearest].mean(axis=0), [fit[f"m_{i}"] for i in range(p)])
    assert np.allclose(np.cov(x[nearest].T, bias=True) * scale + np.diag(np.square(outlier_rules.FLOORS)), low @ low.T)


def test_steps_never_raise_the_determinant_but_for_a_bin(spark):
    rng = np.random.default_rng(5)
    x = rng.normal(0, 1, (400, 4)) @ rng.normal(0, 1, (4, 4))
    x[:60] += 12
    rows = spark.createDataFrame([("g", *map(int, r * 1000)) for r in x], "g string, " + ", ".join(f"{f} long" for f in outlier_rules.FEATURES)).cache()
    det = []
    for steps in (1, 2, 3, 6):
        fit = outlier_rules.concentrate(rows, ["g"], steps=steps).first()
        det.append(sum(math.log(fit[f"l_{i}_{i}"]) for i in range(4)))
    assert all(b <= a + 0.02 for a, b in zip(det, det[1:]))


def test_groups_of_any_number_get_the_same_verdicts(spark, monkeypatch):
    r = random.Random(3)
    rows = [(i, "\n".join(" ".join(r.choice(WORDS) + str(r.randint(0, 99)) for _ in range(8)) for _ in range(r.randint(8, 14))), r.choice(["en", "de"]), f"s{r.randrange(3)}") for i in range(150)]
    rows.append((900, "x " * 300_000, "en", "s1"))
    df = table(spark, rows)
    broadcast = {x.doc_id: (x.kept, x.distance) for x in outlier_rules.judge(df).collect()}
    monkeypatch.setattr(outlier_rules, "small", lambda fit: False)
    assert {x.doc_id: (x.kept, x.distance) for x in outlier_rules.judge(df).collect()} == broadcast and len(broadcast) == 151


def test_ordinal_scores_equal_the_likelihood_by_hand(spark):
    r = random.Random(4)
    rows = [(i, " ".join(r.choice(WORDS) for _ in range(40)) + " vile bad" * (i % 3), "en", "a") for i in range(240)]
    df = table(spark, [*rows, (900, "word " * 200_000, "en", "a")])
    ratings = spark.createDataFrame([(i, 2 - i % 3) for i in range(240)], "doc_id long, grade int")
    m = ordinal_quality.train(df, ratings, 3)
    got = {x.doc_id: x for x in ordinal_quality.score(df, m).collect()}
    features = ordinal_quality.Features()
    for i, t, *_ in rows:
        s = sum(float(m.weights[k]) for k in features(t))
        tails = [1 / (1 + math.exp(k - s)) for k in m.thresholds]
        assert got[i].expected_grade == pytest.approx(sum(tails), abs=1e-4) and got[i].tail_probability == pytest.approx(tails[-1], abs=1e-4)
    assert len(got) == 241


def test_ordinal_slopes_equal_numeric_ones():
    rng = np.random.default_rng(6)
    thresholds, score, y = np.array([-0.7, 0.4, 1.1]), rng.normal(0, 1, 50), rng.integers(0, 4, 50)

    def loss(t, s):
        edge = np.concatenate([[-np.inf], t, [np.inf]])
        cdf = lambda z: 1 / (1 + np.exp(-z))
        return -np.log(cdf(edge[y + 1] - s) - cdf(edge[y] - s)).sum()

    value, by_score, by_threshold = ordinal_quality.slopes(thresholds, score, y)
    assert value == pytest.approx(loss(thresholds, score))
    e = 1e-6
    for i in range(0, 50, 7):
        up, down = score.copy(), score.copy()
        up[i], down[i] = up[i] + e, down[i] - e
        assert by_score[i] == pytest.approx((loss(thresholds, up) - loss(thresholds, down)) / (2 * e), abs=1e-5)
    for k in range(3):
        up, down = thresholds.copy(), thresholds.copy()
        up[k], down[k] = up[k] + e, down[k] - e
        assert by_threshold[k] == pytest.approx((loss(up, score) - loss(down, score)) / (2 * e), abs=1e-4)


def test_network_gradients_equal_numeric_ones():
    net = language_id.ByteNet.fresh(["a", "b", "c"], seed=2)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    rng = np.random.default_rng(7)
    x = rng.integers(0, 256, (6, 32))
    x[2, 20:] = 256
    y = np.array([0, 1, 2, 0, 1, 2])
    loss, g = net.gradients(x, y)
    assert loss == pytest.approx(-net.log_probabilities(x)[np.arange(6), y].mean())
    e = 1e-6
    for name, values in net.p.items():
        for at in rng.choice(values.size, min(12, values.size), replace=False):
            if name == "embed" and at // language_id.EMBED == 256:
                continue
            flat, old = values.reshape(-1), values.reshape(-1)[at]
            flat[at] = old + e
            up = -net.log_probabilities(x)[np.arange(6), y].mean()
            flat[at] = old - e
            down = -net.log_probabilities(x)[np.arange(6), y].mean()
            flat[at] = old
            assert g[name].reshape(-1)[at] == pytest.approx((up - down) / (2 * e), abs=1e-5), name


def test_language_of_one_learnt_none_learnt_and_long_texts(spark):
    rows = [(i, "some text of words", "en", "a") for i in range(5)] + [(7, None, "en", "a"), (None, "no id", "en", "a"), (8, "ab cd " * 100_000, "en", "a")]
    df = table(spark, rows)
    got = {x.doc_id: x.lang_pred for x in language_id.predict(df, language_id.learn(df)).collect()}
    assert got == {**{i: "en" for i in range(5)}, 7: "und", None: "en", 8: "en"}
    none = language_id.predict(df, language_id.learn(df.limit(0))).collect()
    assert len(none) == 8 and all(x.lang_pred == "und" and x.score == 0 for x in none)


def test_training_rows_are_those_with_the_smallest_hashes(spark):
    df = spark.range(20_000).selectExpr("id AS doc_id", "CASE WHEN id % 10 = 0 THEN 'b' ELSE 'a' END AS lang")
    got = language_id.chosen(df, "doc_id", "lang", 100)
    every = [(r.lang, r.h, r.doc_id) for r in df.selectExpr("doc_id", "lang", "xxhash64(doc_id, 5) AS h").collect()]
    want = {k for g in "ab" for _, _, k in sorted(x for x in every if x[0] == g)[:100]}
    assert {r.key for r in got.collect()} == want


def test_rules_equal_enumerated_ones(spark):
    r = random.Random(8)
    baskets = []
    for _ in range(80):
        own = sorted({r.choice("abcdef") for _ in range(r.randint(1, 4))})
        baskets.append((own, "block" if ("a" in own and "b" in own) or ("c" in own and r.random() < 0.9) else "allow"))
    support, confidence = 0.05, 0.8
    n = len(baskets)
    rules = {}
    for size in range(1, 7):
        for own in itertools.combinations("abcdef", size):
            held = [v for t, v in baskets if set(own) <= set(t)]
            for v in ("block", "allow"):
                both = held.count(v)
                if held and both >= math.ceil(support * n) and both / len(held) >= confidence:
                    rules[own, v] = both / len(held)
    kept = {(own, v) for (own, v), c in rules.items() if not any(v == w and set(o) < set(own) and d >= c for (o, w), d in rules.items())}
    got = url_rules.mine(spark.createDataFrame(baskets, "tokens array<string>, verdict string"), support, confidence).collect()
    assert {(tuple(x.antecedent), x.verdict) for x in got} == kept and kept
    assert all(x.confidence == pytest.approx(rules[tuple(x.antecedent), x.verdict]) for x in got)


def test_the_best_of_several_rules_wins_and_ties_block(spark):
    rules = spark.createDataFrame([(["a"], "allow", 0.9, 0.1), (["a", "b"], "block", 0.9, 0.1), (["c"], "allow", 0.95, 0.1), (["d"], "allow", 0.9, 0.1), (["e"], "block", 0.9, 0.1)], "antecedent array<string>, verdict string, confidence double, support double")
    urls = spark.createDataFrame([("1", ["a"]), ("2", ["a", "b"]), ("3", ["a", "b", "c"]), ("4", ["d", "e"]), ("5", ["z"])], "key string, tokens array<string>")
    assert {x.key: x.verdict for x in url_rules.matched(urls, rules).collect()} == {"1": "allow", "2": "block", "3": "allow", "4": "block"}


def test_multikey_quicksort_and_tries_equal_sorting():
    rng = np.random.default_rng(9)
    for _ in range(100):
        n = int(rng.integers(0, 60))
        texts = rng.integers(97, 99, (8, 40)).astype(np.uint8)
        row, start, group = rng.integers(0, 8, n), rng.integers(0, 16, n), rng.integers(0, 3, n)
        key = lambda k, d: (group[k], texts[row[k], start[k] : start[k] + d].tobytes())  # noqa: B023, E731
        order, same = suffix_dedup.multikey_quicksort(texts, row, start, group, 16)
        assert [key(k, 16) for k in order] == sorted(key(k, 16) for k in range(n))
        assert [bool(x) for x in same] == [i > 0 and key(order[i], 16) == key(order[i - 1], 16) for i in range(n)]
        want = collections.defaultdict(list)
        for k in range(n):
            want[key(k, 24)].append(k)
        got = list(suffix_dedup.deep_shallow_groups(texts, row, start, 24, group))
        assert [tuple(sorted(g.tolist())) for g in got] == [tuple(want[k]) for k in sorted(want) if len(want[k]) > 1]
