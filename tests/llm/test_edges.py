"""Rows without ids, empty tables, clashing names, very long texts and repeated rows, for operators and pipeline stages."""

import random
import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gaprank.llm import decontaminate, minhash_dedup, token_store, url_rules
from gaprank.llm.common import scratch, sent, small
from gaprank.llm.queries_tokens import tokenizer_path
from tests.llm.test_llm import WORDS, table


def say(r, n):
    return " ".join(r.choice(WORDS) + str(r.randint(0, 99)) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Null ids, null and empty texts, a text of 1.2 million characters, copies and a row that is there twice."""
    r = random.Random(21)
    a, b = say(r, 120), say(r, 90)
    rows = [(None, a, "en", "s"), (None, None, None, None), (None, b, "en", "s"), (1, a, "en", "s"), (2, b + " more", "en", None), (2, b + " more", "en", None), (3, "", "en", "s"), (4, "word" * 300_000, "en", "s"), (5, " ".join(WORDS * 8_000), "en", "s"), (6, say(r, 200), "de", "t")]
    return table(spark, rows).cache()


def test_near_duplicates_of_rows_without_ids(odd):
    got = minhash_dedup.near_duplicates(odd).collect()
    assert len(got) == 10 and all(r.kept and r.component_id is None for r in got if r.doc_id is None)
    assert {r.doc_id: r.component_id for r in got if r.doc_id is not None} == {i: i for i in range(1, 7)}


def test_decontamination_of_rows_without_ids(spark, odd):
    item = odd.filter("doc_id = 1").select(F.lit(7).alias("item_id"), "text")
    none = spark.createDataFrame([(None, "some other words that no text has at all in it")], "item_id long, text string")
    got = decontaminate.decontaminate(odd, item.unionByName(none)).collect()
    assert len(got) == 10 and {r.doc_id for r in got if r.contaminated} == {1}
    assert decontaminate.clean(odd, item).count() == 9


def test_token_store_of_rows_without_ids(spark, odd):
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    for wide in (None, True):
        manifest = token_store.write(odd, path, scratch(spark, "t"), end_id=1, wide=wide)
        assert {r.width for r in manifest.collect()} == {32 if wide else 16}
        got = token_store.read(manifest).collect()
        assert len(got) == 10 and sum(r.doc_id is None for r in got) == 3
        got.sort(key=lambda r: r.start)
        assert [r.doc_id for r in got] == [None] * 3 + [1, 2, 2, 3, 4, 5, 6]
        assert all(b.start == a.start + a.n_tokens for a, b in zip(got, got[1:]))
        texts = {r.doc_id: r.text for r in odd.filter("doc_id IS NOT NULL").collect()}
        for r in got:
            if r.doc_id in (1, 2, 3, 6):
                assert r.n_tokens == len(tok.encode(texts[r.doc_id], add_special_tokens=False).ids) + 1


def test_parts_cut_a_hot_id_and_bases_add_up(spark, monkeypatch):
    monkeypatch.setattr(token_store, "LEAST_BYTES", 200)
    monkeypatch.setattr(token_store, "BLOCK_PARTS", 3)
    r = random.Random(22)
    rows = [(5, say(r, 12)) for _ in range(60)] + [(i, say(r, 12)) for i in range(40)]
    manifest = token_store.write(spark.createDataFrame(rows, "doc_id long, text string"), tokenizer_path("word_bpe_49k.json"), scratch(spark, "t"), end_id=1)
    parts = sorted(manifest.collect(), key=lambda m: m.part)
    assert len(parts) > 6 and max(m.n_docs for m in parts) < 60
    assert [m.base for m in parts] == [sum(x.n_ids for x in parts[:k]) for k in range(len(parts))]
    got = sorted(token_store.read(manifest).collect(), key=lambda x: x.start)
    assert len(got) == 100 and [x.doc_id for x in got] == sorted(x.doc_id for x in got)


def test_urls_without_ids(spark):
    df = spark.createDataFrame([(None, "http://a.org/x"), (None, None), (1, "http://a.org/x"), (1, "http://a.org/x"), (2, "http://x.com/de/" + "y" * 500_000)], "page_id long, url string")
    got = url_rules.judge(df).collect()
    assert len(got) == 5 and sum(r.verdict == "block" for r in got) == 1


def test_broadcast_by_bytes(spark):
    df = spark.createDataFrame([("x" * 1000,)] * 10, "a string")
    assert small(df, 20_000) and not small(df, 5_000) and small(df.limit(0), 0)
    assert "BroadcastHashJoin" in df.join(sent(df, 20_000), "a")._jdf.queryExecution().executedPlan().toString()


def test_stages_keep_rows_without_ids_and_columns(spark, sf):
    from gaprank.llm.common import table as read

    docs = read(spark, sf, "documents").withColumn("row", F.lit("r")).withColumn("id", F.lit("i")).withColumn("digest", F.lit("d")).withColumn("spans", F.lit("s")).withColumn("n_entities", F.lit("n"))
    extra = docs.filter("doc_id < 20").withColumn("doc_id", F.lit(None).cast("long"))
    now = docs.unionByName(extra).unionByName(docs.filter("doc_id = 3"))
    before = now.count()
    for name, stage in corpus_pipeline.STAGES[:4]:
        now = stage(spark, now, sf)
        assert now.columns == docs.columns, name
        now.write.mode("overwrite").parquet(path := scratch(spark, "edge"))
        now = spark.read.parquet(path)
        assert 0 < now.count() <= before and now.filter("doc_id IS NULL").count() > 0, name
        assert {tuple(r) for r in now.select("row", "id", "digest", "spans", "n_entities").distinct().collect()} == {("r", "i", "d", "s", "n")}
        before = now.count()
    assert corpus_pipeline.STAGES[4][1](spark, now, sf).count() == before


def test_stages_of_an_empty_table(spark, sf):
    from gaprank.llm.common import table as read

    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, read(spark, sf, "documents").limit(0), sf).count() == 0, name


def test_stages_equal_their_rules(spark, sf):
    """Each stage against a plain walk over its input: what the classifier accepts, one row of each group, no benchmark
    window, no value that the detector finds left, ids that decode to the text."""
    from gaprank.llm import bpe, ordinal_quality, surrogates
    from gaprank.llm.common import table as read
    from gaprank.llm.queries_text import GRADES

    from tests.llm.test_llm import brute_components

    docs = read(spark, sf, "documents")
    (_, quality), (_, near), (_, clean), (_, private), (_, tokens) = corpus_pipeline.STAGES
    model = ordinal_quality.train(docs, ordinal_quality.ratings_of(read(spark, sf, "labels")), GRADES)
    features = ordinal_quality.Features()
    score = lambda t: sum(float(model.weights[k]) for k in features(t))
    accepted = quality(spark, docs, sf).cache()
    rows = {r.doc_id: r.text for r in docs.collect()}
    sure = {i: 1 / (1 + 2.718281828459045 ** (model.thresholds[-1] - score(t))) for i, t in rows.items()}
    kept = {r.doc_id for r in accepted.collect()}
    assert all((sure[i] >= ordinal_quality.ACCEPT) == (i in kept) for i in rows if abs(sure[i] - ordinal_quality.ACCEPT) > 1e-3)
    one = near(spark, accepted, sf).cache()
    groups = brute_components([(r.doc_id, r.text) for r in accepted.collect()], 5, 80)
    assert {r.doc_id for r in one.collect()} == {i for i, (_, g) in groups.items() if g == i}
    fresh = clean(spark, one, sf).cache()
    split = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    items = [split(r.text) for r in read(spark, sf, "benchmark").collect()]

    def overlaps(words):
        at = {}
        for k, w in enumerate(words):
            at.setdefault(w, []).append(k)
        for item in items:
            n = min(13, len(item))
            diagonals = {}
            for j, w in enumerate(item):
                for k in at.get(w, ()):
                    diagonals.setdefault(k - j, set()).add(j)
            for d, hits in diagonals.items():
                if any(100 * sum(j in hits for j in range(s, s + n)) >= 80 * n for s in range(len(item) - n + 1) if s + d >= 0 and s + d + n <= len(words)):
                    return True
        return False

    assert {r.doc_id for r in fresh.collect()} == {r.doc_id for r in one.collect() if not overlaps(split(r.text))}
    safe = private(spark, fresh, sf).cache()
    detect = surrogates.Detector()
    before = {r.doc_id: r.text for r in fresh.collect()}
    real = {v for t in before.values() for _, _, _, v in detect(t or "")}
    for r in safe.collect():
        found = detect(before[r.doc_id] or "")
        assert (r.text == before[r.doc_id]) == (not found) and r.n_chars == len(r.text)
        assert not any(v in real for _, _, _, v in detect(r.text or ""))
    coded = {r.doc_id: r for r in tokens(spark, safe, sf).collect()}
    codec = bpe.Codec(bpe.Vocabulary.read(tokenizer_path("byte_bpe_50k.json")))
    assert all(codec.decode(coded[r.doc_id].ids) == r.text for r in safe.collect()) and len(coded) == safe.count()
