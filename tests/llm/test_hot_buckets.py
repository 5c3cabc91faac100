"""Buckets beyond HOT give the links of whole buckets: parting them loses none."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gaprank.llm import minhash_dedup
from gaprank.llm.minhash_dedup import near_duplicates


def near_pair():
    """Two texts at a similarity of at least 0.85 and 0.8 that share one band in the tests' table and no second one."""
    shared = [f"w{i}" for i in range(200)]
    return " ".join([*shared, *(f"a{i}" for i in range(8))]), " ".join([*shared, *(f"b{i}" for i in range(8))])


@pytest.fixture
def members(spark):
    """Two sets that reach 0.85 in a bucket of strangers, with not one further band in common."""
    a = [*range(100), 1000, 1001]
    b = [*range(100), 2000, 2001]
    strangers = [[10_000 * k + i for i in range(100)] for k in range(3, 33)]
    sets = spark.createDataFrame([(k, s) for k, s in enumerate([a, b, *strangers])], "key long, set array<long>")
    mixed = sets.select(F.lit(7).cast("long").alias("bucket"), "key", F.col("key").alias("component"))
    return mixed, sets


@pytest.mark.parametrize("percent", [85, 80])
def test_parts_keep_pairs_without_a_second_band(monkeypatch, members, percent):
    monkeypatch.setattr(minhash_dedup, "HOT", 2)
    mixed, sets = members
    got = minhash_dedup._parted(mixed, sets, percent)
    together = [sorted(r.keys) for r in got.groupBy("bucket").agg(F.collect_set("key").alias("keys")).collect()]
    assert [0, 1] in together and max(map(len, together)) == 2  # parted, and the pair still meets


def test_exact_prefixes_meet_at_the_threshold(spark, monkeypatch):
    monkeypatch.setattr(minhash_dedup, "HOT", 1)
    for n in (1, 2, 7, 20, 34, 101):
        inter = next(i for i in range(n, -1, -1) if 100 * (i - 1) < 85 * (2 * n - i + 1))  # the least that links sets of n
        sets = spark.createDataFrame([(0, list(range(n))), (1, list(range(n - inter, 2 * n - inter)))] + [(k, [k * 1000]) for k in range(2, 9)], "key long, set array<long>")
        mixed = sets.select(F.lit(7).cast("long").alias("bucket"), "key", F.col("key").alias("component"))
        groups = minhash_dedup._parted(mixed, sets, 85).groupBy("bucket").agg(F.collect_set("key").alias("k")).collect()
        assert any({0, 1} <= set(r.k) for r in groups), n


def rows(spark, n=40):
    a, b = near_pair()
    head = " ".join(f"w{i}" for i in range(60))
    return spark.createDataFrame([(1, a), (2, b), *((k, head + " " + " ".join(f"x{k}y{i}" for i in range(40))) for k in range(3, n))], "doc_id long, text string")


@pytest.mark.parametrize(("shingle", "percent", "bands"), [(3, 85, 24), (5, 80, 32)])
def test_near_duplicates_do_not_depend_on_hot(spark, monkeypatch, shingle, percent, bands):
    want = sorted(map(tuple, near_duplicates(rows(spark), shingle, percent, bands, 4).collect()))
    monkeypatch.setattr(minhash_dedup, "HOT", 2)
    assert sorted(map(tuple, near_duplicates(rows(spark), shingle, percent, bands, 4).collect())) == want


def test_pipeline_stage_does_not_depend_on_hot(spark, monkeypatch, sf):
    docs = rows(spark)
    want = sorted(map(tuple, corpus_pipeline.near_duplicates(spark, docs, sf).collect()))
    monkeypatch.setattr(minhash_dedup, "HOT", 2)
    assert sorted(map(tuple, corpus_pipeline.near_duplicates(spark, docs, sf).collect())) == want


@pytest.mark.parametrize("hot", [1, 8192])
def test_links_need_a_band_of_their_own(spark, monkeypatch, sf, hot):
    """1 and 3 are alike but share no band; 2 is unlike them, and shares a band and, by chance, a sketch with each. Whether 1 and 3 met
    in one cluster depended on the size of the buckets."""
    monkeypatch.setattr(minhash_dedup, "HOT", hot)
    word = lambda name, n: " ".join(f"{name}{i}" for i in range(n))
    texts = {1: word("a", 100) + " x", 2: word("b", 100), 3: word("a", 100) + " y", 4: word("c", 100), 5: word("d", 100), 6: word("d", 100) + " z"}
    own = {1: [10, 1], 2: [10, 20], 3: [3, 20], 4: [10, 4], 5: [5, 50], 6: [6, 50]}
    far = {k: (1 << 62) - 1 if k == 4 else 0 for k in texts}

    def signed(df, *a):
        rows = [(k, 97 if k in (1, 3, 6) else 96, bytes([k]) * 16, own[k], [far[k]] * minhash_dedup.SKETCH_WORDS) for k in texts]
        return spark.createDataFrame(rows, minhash_dedup.SIGNED)

    monkeypatch.setattr(minhash_dedup, "signatures", signed)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in near_duplicates(docs).collect()}
    assert got == {1: 1, 2: 2, 3: 3, 4: 4, 5: 5, 6: 5}
