"""Surrogates: scripts, coreference, collisions across types, dense formats, null ids and clashing names."""

import re
import unicodedata

import pytest
from pyspark.sql import functions as F

from gaprank.llm import surrogates
from gaprank.llm.surrogates import Detector, surrogate

KEY = b"a key of the tests"


def replaced(spark, *texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return [r.text for r in surrogates.replace(df, KEY).orderBy("doc_id").collect()]


@pytest.mark.parametrize(("title", "name"), [("Mr.", "小明"), ("מר", "יוסף"), ("السيد", "محمود"), ("श्री", "कमलेश"), ("Mr.", "たろう"), ("Mr.", "민수"), ("г-н", "Иван"), ("Κύριος", "Νίκος"), ("Herr", "Müller")])
def test_names_keep_their_script(title, name):
    text = f"xx {title} {name} yy"
    found = Detector()(text)
    assert [(k, v) for _, _, k, v in found] == [("surname", name)]
    made = surrogate("surname", name, KEY)
    script = lambda s: {unicodedata.name(c).split()[0] for c in s if unicodedata.category(c)[0] == "L"}
    assert made != name and script(made) == script(name)


def test_one_person_has_one_name(spark):
    text = "Dr. Mary Stone came. Mrs. Mary Stone left, and Mary Stone wrote. Stone! Stonewall and mary stay."
    (out,) = replaced(spark, text)
    first, last = re.match(r"Dr\. (\w+) (\w+) came", out).groups()
    assert out == text.replace("Mary", first).replace("Stone ", last + " ").replace("Stone!", last + "!")
    assert first[-2:] in {"na", "la", "ra", "sa"}


def test_numbers_without_a_check_digit_stay(spark):
    text = "order 1234567890123 of 98765432109876, item 40000000000000000001"
    assert replaced(spark, text) == [text]
    (out,) = replaced(spark, "pay 4111 1111 1111 1111 or 5500-0000-0000-0004 now")
    for found in re.findall(r"\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{4}", out):
        digits = [int(c) for c in found if c.isdigit()]
        assert surrogates._luhn(digits[:-1]) == digits[-1] and found[:4] not in ("4111", "5500")


def test_collisions_cross_types_and_dense_formats(spark):
    real = surrogate("surname", "Stone", KEY)
    values = [("surname", "stone"), ("given_f", real.lower())]
    odd = {(r.type, r.value): r.attempt for r in surrogates.collisions(spark.createDataFrame(values, "type string, value string"), KEY).collect()}
    assert odd[("surname", "stone")] > 0  # a given name of the corpus may not become a surname's surrogate
    dense = [("secret", f"{i}abcdefg"[:1]) for i in range(10)]  # every one-digit value occurs
    odd = {r.value: r.attempt for r in surrogates.collisions(spark.createDataFrame(dense, "type string, value string"), KEY).collect()}
    made = [surrogate("secret", str(i), KEY, odd.get(str(i), 0)) for i in range(10)]
    assert len(set(made)) == 10 and not set(made) & {str(i) for i in range(10)}


def test_paths_agree_and_columns_stay(spark, monkeypatch):
    rows = [(None, f"Mrs. Ann{i % 7}a Bell{'abcdefghij'[i % 10]} called +1 (555) 555-0{i:03d}", i, "s", "d", "t") for i in range(40)] + [(1, None, 7, "s", "d", "t"), (1, "", 7, "s", "d", "t")]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_entities int, digest string, doc string, tries string")
    out = {}
    for most in (200_000, -1):
        monkeypatch.setattr(surrogates, "BROADCAST_VALUES", most)
        got = surrogates.replace(df, KEY, count_col="found", spans_col="places")
        assert got.columns == [*df.columns, "found", "places"]
        out[most] = sorted(map(str, got.collect()))
    assert out[200_000] == out[-1] and len(out[-1]) == 42
    assert surrogates.replace(df.withColumn("spans", F.lit(1)), KEY).columns.count("spans") == 1


def test_surrogates_need_a_key_and_depend_on_it(spark):
    with pytest.raises(TypeError):
        surrogates.replace(spark.createDataFrame([(1, "x")], "doc_id long, text string"))
    assert surrogate("ssn", "123-45-6789", b"one") != surrogate("ssn", "123-45-6789", b"two")


def test_a_very_long_text_is_scanned_whole(spark):
    text = "word " * 200_000 + "mail a.b@c1.example.com end"
    (out,) = replaced(spark, text)
    assert len(out) == len(text) and "a.b@c1" not in out and out.startswith("word word")
