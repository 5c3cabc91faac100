"""Training-data operators on the rows, texts and items that were left out or treated by the wrong row."""

import random
from itertools import combinations

import pytest

from gaprank.llm import decontaminate, outlier_rules, suffix_dedup
from tests.llm.test_llm import WORDS, table


def removed_by_row(rows, width=50):
    """Kept bytes by row; ids may be shared or null, a null id is larger than all."""
    least = {}
    key = lambda i: float("inf") if i is None else i
    for i, t in rows:
        b = (t or "").encode()
        for p in range(len(b) - width + 1):
            w = b[p : p + width]
            least[w] = min(least.get(w, key(i)), key(i))
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = {q for p in range(len(b) - width + 1) if least[b[p : p + width]] < key(i) for q in range(p, p + width)}
        out.append((i, bytes(c for q, c in enumerate(b) if q not in gone)))
    return sorted(out, key=str)


@pytest.mark.parametrize(("chunk", "hot"), [(2000, 20_000), (8_000_000, 20_000), (2000, 1), (8_000_000, 1)])
def test_suffix_dedup_of_null_and_shared_ids(spark, monkeypatch, chunk, hot):
    monkeypatch.setattr(suffix_dedup, "CHUNK_BYTES", chunk)
    r = random.Random(11)
    fresh = lambda n: "".join(r.choice("abcdefghij klmnop") for _ in range(n))
    a, b, c = fresh(300), fresh(200), fresh(120)
    rows = [(1, a), (2, b), (None, a), (None, fresh(90)), (None, "short"), (None, fresh(70) + b[20:120] + fresh(40)), (None, b[:80] + fresh(60)), (None, None)]
    rows += [(5, b), (5, fresh(100)), (5, "tiny"), (5, fresh(30) + a[100:180] + c), (5, a[:60] + fresh(150)), (5, a[:60] + fresh(150)), (9, c), (9, c), (7, fresh(260)), (None, c + fresh(10))]
    got = suffix_dedup.remove_repeats(table(spark, [(i, t, "en", "a") for i, t in rows]), hot=hot, busy=min(64, hot)).collect()
    assert sorted(((x.doc_id, bytes(x.kept)) for x in got), key=str) == removed_by_row(rows)
    assert all(x.n_bytes - sum(s.stop - s.start for s in x.spans) == len(x.kept) for x in got)


def test_duplicate_lines_and_repeated_words_alone_are_outliers(spark):
    r = random.Random(17)
    fresh = lambda n: [r.choice(WORDS) + str(r.randint(0, 9999)) for _ in range(n)]
    page = lambda lines: "\n".join(" ".join(x) for x in lines)
    rows = [(i, page(fresh(6) for _ in range(20)), "en", "a") for i in range(120)]
    menu = [x for k in range(40) for x in (["menu%d" % r.randrange(3)], ["home%d" % r.randrange(3)], fresh(2))]
    rows.append((900, page(menu), "en", "a"))
    for i, share in ((901, 40), (902, 48)):
        again, k = fresh(share // 4), 4
        body = [x for _ in range(k) for x in again + fresh(25 - len(again))]
        rows.append((i, page(body[a : a + 7] for a in range(0, len(body), 7)), "en", "a"))
    got = {x.doc_id: x for x in outlier_rules.judge(table(spark, rows)).collect()}
    assert not any(got[i].base_failed for i in (900, 901, 902)) and got[900].n_dup_lines > 60 and got[901].n_repeat_words == 40
    assert not any(got[i].kept for i in (900, 901, 902)) and all(got[i].kept for i in range(120))


def test_decontamination_finds_all_that_the_rule_accepts(spark):
    items, rows = [], []
    pad = lambda k: [f"p{k}x{j}" for j in range(15)]
    for n in (1, 3, 4, 5, 7, 9, 10, 12, 13, 20):
        item = [f"i{n}w{j}" for j in range(n)]
        items.append((n, " ".join(item)))
        part = item[4:17] if n == 20 else item
        for e in range(4):
            for out in combinations(range(len(part)), e):
                rows.append((len(rows), n, len(part), e, " ".join(pad(len(rows)) + ["no" if j in out else w for j, w in enumerate(part)] + pad(len(rows)))))
    bench = spark.createDataFrame(items, "item_id long, text string")
    docs = spark.createDataFrame([(i, t) for i, _, _, _, t in rows], "doc_id long, text string")
    got = {(r.doc, r.item) for r in decontaminate.matches(docs, bench).collect()}
    assert got == {(i, n) for i, n, size, e, _ in rows if 100 * (size - e) >= 80 * size}
