"""The whole scoring path in one narrow stage: sentences in, features, grades, cut trees and segments out, no shuffle.

The pair table is sent to the workers as sorted arrays behind a check of its bytes; look-ups go over the pairs of a slice
of sentences at once. A sentence's gaps stay in its own row, as arrays. Results equal those of the joined plan.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import features, ranker, sizing, text, tree
from ..operators.gold import Grader, Words
from ..operators.ranker import GapModel
from ..operators.text import BEGIN, END, SLICE, lists, slices
from ..operators.tree import SPAN


class Scorer:
    """Features and strengths of the gaps of coded sentences, from the tables of pairs and units."""

    def __init__(self, uni, pairs, n1: float, n2: float, boundary: str):
        import numpy as np

        self.names = sorted({*uni["x"], *pairs["x"], *pairs["y"], BEGIN, END})
        self.ids = {u: i for i, u in enumerate(self.names)}
        self.none, self.n1, self.n2, self.boundary = len(self.names), n1, n2, boundary
        self.counts = np.full(self.none + 1, features.UNSEEN)  # the last one is for units that were never counted
        self.counts[uni["x"].map(self.ids).to_numpy(np.int64)] = uni["r_x"]
        key = pairs["x"].map(self.ids).to_numpy(np.int64) * (self.none + 1) + pairs["y"].map(self.ids).to_numpy(np.int64)
        order = np.argsort(key)
        self.keys = key[order]
        missing = {"mi": np.nan}
        self.columns = {c: np.append(pairs[c].to_numpy(float)[order], missing.get(c, 0.0)) for c in ("ratio", "var", "mi", "dict", "r_xy")}  # the last row is for pairs that were never counted
        self.by_code = None

    def coded(self, codes):
        """Numbers of the units of an array of code points."""
        import numpy as np

        if self.by_code is None:
            self.by_code = np.full(0x110000, self.none, np.int32)
            for u, i in self.ids.items():
                if len(u) == 1:
                    self.by_code[ord(u)] = i
        return self.by_code[codes].astype(np.int64)

    def __call__(self, u, lens) -> dict:
        """mi, dts, dict and freq of the gaps of sentences of units u, one after the other."""
        import numpy as np

        at = np.cumsum(lens + 2) - lens - 2  # where each sentence begins between its marks
        line = np.full(len(u) + 2 * len(lens), self.ids[END], np.int64)
        line[at] = self.ids[BEGIN]
        line[np.arange(len(u)) + np.repeat(2 * np.arange(len(lens)) + 1, lens)] = u
        wanted = line[:-1] * (self.none + 1) + line[1:]
        row = np.minimum(np.searchsorted(self.keys, wanted), max(0, len(self.keys) - 1))
        row = np.where(self.keys[row] == wanted, row, len(self.keys)) if len(self.keys) else np.zeros(len(wanted), np.int64)
        gaps = np.maximum(lens - 1, 0)
        ix = np.arange(gaps.sum()) - np.repeat(np.cumsum(gaps) - gaps, gaps) + 1
        k = ix + np.repeat(at, gaps)
        first, last = ix == 1, ix == np.repeat(gaps, gaps)
        ratio, var = self.columns["ratio"], self.columns["var"]

        def t(a, b, alone_a=None, alone_b=None):
            (ra, va), (rb, vb) = ((np.where(alone, 0.0, ratio[r]), np.where(alone, 0.0, var[r])) if alone is not None else (ratio[r], var[r]) for r, alone in ((a, alone_a), (b, alone_b)))
            spread = va + vb
            return np.where(spread > 0, (rb - ra) / np.sqrt(np.where(spread > 0, spread, 1.0)), 0.0)

        mid = row[k]
        if self.boundary == "absent":
            left, right = t(row[k - 1], mid, first, None), t(mid, row[k + 1], None, last)
        else:
            every = np.append(0.0, t(row[:-1], row[1:]))  # of each pair and the one before
            left, right = every[k], every[k + 1]
            if self.boundary == "zero":
                left, right = np.where(first, 0.0, left), np.where(last, 0.0, right)
        mi = self.columns["mi"][mid]
        new = np.flatnonzero(np.isnan(mi))
        x, y = self.counts[line[k[new]]], self.counts[line[k[new] + 1]]
        mi[new] = np.log2((features.UNSEEN / self.n2) / ((x / self.n1) * (y / self.n1)))
        return {"mi": rounded(mi), "dts": rounded(left - right), "dict": self.columns["dict"][mid], "freq": self.columns["r_xy"][mid]}


def rounded(x):
    """Six digits, halves away from zero, as SQL rounds."""
    import numpy as np

    return np.trunc(x * 1e6 + np.copysign(0.5, x)) / 1e6


def strengths(f: dict, weights: list) -> object:
    total = 0.0
    for name, w in weights:
        total = total + w * f[name]
    return rounded(total)


#: Rounds of jumps after which a stack finishes the sentences that are left.
ROUNDS = 64


def trees(ias, gaps) -> tuple:
    """lo, hi, depth of the nodes of the gaps of sentences, one after the other, as tree.nodes gives them.

    Gaps jump to the nearest weaker ones all at once, along the jumps of those they meet. A gap beside a long run of equal ones
    needs as many jumps: its sentence, and no other of the slice, is finished by a stack.
    """
    import numpy as np

    n = len(ias)
    start = np.repeat(np.cumsum(gaps) - gaps, gaps)
    stop = start + np.repeat(gaps, gaps)
    hi, lo = np.arange(1, n + 1), np.arange(-1, n - 1)

    def jumped(to, inside, further):
        """Gaps that are not there yet."""
        left = np.flatnonzero(inside(to, slice(None)))
        left = left[further(to[left], left)]
        for _ in range(ROUNDS):
            if not len(left):
                break
            to[left] = to[to[left]]
            left = left[inside(to[left], left)]
            left = left[further(to[left], left)]
        return left

    late = jumped(hi, lambda to, i: to < stop[i], lambda to, i: ias[to] >= ias[i]), jumped(lo, lambda to, i: to >= start[i], lambda to, i: ias[to] > ias[i])
    for a, z in sorted({(int(start[i]), int(stop[i])) for i in np.concatenate(late).tolist()}):
        own = np.array(tree.nodes(ias[a:z].tolist(), z - a + 1), np.int64)
        lo[a:z], hi[a:z] = own[:, 0] + a - 1, own[:, 1] + a - 1
    left, right = lo >= start, hi < stop
    up = np.where(left & ~right, lo, np.where(right, hi, -1))
    both = np.flatnonzero(left & right)
    up[both] = np.where(ias[lo[both]] > ias[hi[both]], lo[both], hi[both])
    depth = (up >= 0).astype(np.int32)
    held = np.flatnonzero(up >= 0)
    while len(held):
        depth[held], up[held] = depth[held] + depth[up[held]], up[up[held]]
        held = held[up[held] >= 0]
    return (lo - start + 1).astype(np.int32), (hi - start + 1).astype(np.int32), depth


def inverted(ias, grade, gaps) -> tuple:
    """inversions, tied and comparable pairs of each sentence, from one sort of its gaps by strength."""
    import numpy as np

    sent = np.repeat(np.arange(len(gaps)), gaps)
    order = np.lexsort((ias, sent))
    s, a, g = sent[order], ias[order], grade[order]
    fresh = np.ones(len(s), bool)
    fresh[1:] = (s[1:] != s[:-1]) | (a[1:] != a[:-1])
    at = np.flatnonzero(fresh)
    group = np.cumsum(fresh) - 1
    end = np.append(at[1:], len(s))
    begin = np.repeat(np.cumsum(gaps) - gaps, gaps)
    stop = begin + np.repeat(gaps, gaps)
    run = {k: np.concatenate(([0], np.cumsum(g == k))) for k in (1, 2)}
    among = lambda k, lo, hi: run[k][hi] - run[k][lo]
    lower = lambda lo, hi: np.where(g == 3, among(1, lo, hi) + among(2, lo, hi), np.where(g == 2, among(1, lo, hi), 0)) if len(g) else g
    to, since = (end[group], at[group]) if len(s) else (group, group)
    sums = [np.concatenate(([0], np.cumsum(lower(*span).astype(np.int64)))) for span in ((to, stop), (since, to), (begin, stop))]
    last = np.cumsum(gaps)
    return tuple(x[last] - x[last - gaps] for x in sums)


def scorer_of(table: DataFrame, unigrams: DataFrame, bigrams: DataFrame, boundary: str, limit: int | None) -> Scorer | None:
    """The scorer, if its tables may be sent to every worker and something was counted."""
    if sizing.bytes_of(table, ("x", "y")) + sizing.bytes_of(unigrams, ("x",)) > (sizing.BROADCAST_BYTES if limit is None else limit):
        return None
    size = features.totals(unigrams, bigrams).first()
    if not size or not size["n1"] or not size["n2"]:
        return None
    return Scorer(unigrams.toPandas(), table.select("x", "y", "ratio", "var", "mi", "dict", "r_xy").toPandas(), size["n1"], size["n2"], boundary)


def spans(sents: DataFrame, table: DataFrame, unigrams: DataFrame, bigrams: DataFrame, model: GapModel, boundary: str = "sentinel", limit: int | None = None) -> DataFrame:
    """sent_id, units, n, spans, as tree.spans gives them, from sent_id, units, n. Tables beyond the limit are joined instead."""
    scorer = scorer_of(table, unigrams, bigrams, boundary, limit)
    if scorer is None:
        feats = features.assemble(text.gaps(sents), table, unigrams, bigrams, boundary, limit)
        return tree.spans(tree.collect(ranker.score(feats, model), sents), "arrow")
    sent, weights = sents.sparkSession.sparkContext.broadcast(scorer), sorted(model.weights.items())

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        scorer = sent.value
        for whole in batches:
            for lo, hi in slices(whole.column(2).to_pylist(), SLICE):
                b = whole.slice(lo, hi - lo)
                lens = b.column(1).value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
                coded = b.column(1).flatten().dictionary_encode()
                own = np.array([scorer.ids.get(u, scorer.none) for u in coded.dictionary.to_pylist()] or [0], np.int64)
                u = own[coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)] if len(coded) else np.zeros(0, np.int64)
                gaps = np.maximum(lens - 1, 0)
                made = _span_array(trees(strengths(scorer(u, lens), weights), gaps), gaps)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), made], names=["sent_id", "units", "n", "spans"])

    return sents.select("sent_id", "units", F.col("n").cast("int")).mapInArrow(run, f"sent_id string, units array<string>, n int, spans {SPAN}")


def _span_array(found: tuple, gaps):
    import numpy as np
    import pyarrow as pa

    lo, hi, depth = found
    ix = (np.arange(len(lo)) - np.repeat(np.cumsum(gaps) - gaps, gaps) + 1).astype(np.int32)
    named = zip(("ix", "span_lo", "span_hi", "span_len", "depth"), (ix, lo, hi, hi - lo, depth))
    parts = {k: pa.array(v.astype(np.int32)) for k, v in named}
    return lists(pa.StructArray.from_arrays(list(parts.values()), names=list(parts)), gaps)


#: Columns that `lines` makes, with their types; segments have names of their own.
KINDS = {"mi": "array<double>", "dts": "array<double>", "dict": "array<int>", "freq": "array<bigint>", "ias": "array<double>", "spans": SPAN, "span_len": "array<int>", "inversions": "bigint", "tied": "bigint", "comparable": "bigint"}


def lines(clauses: DataFrame, want: tuple[str, ...], scorer: Scorer | None = None, model: GapModel | None = None, words: Words | None = None, common: dict[str, int] | None = None, cuts: dict[str, tuple[str, int]] | None = None) -> DataFrame:
    """sent_id and the wanted columns of each clause, from sent_id, clause.

    want: of KINDS. common: a name and the least count of known words for each array of grades. cuts: names of arrays of segments, each
    by ('span_len', stop length) or ('depth', levels). Grades beside features are for words parted by spaces only.
    """
    common, cuts = common or {}, cuts or {}
    sent, weights = clauses.sparkSession.sparkContext.broadcast((scorer, words)), sorted(model.weights.items()) if model else []
    fields = [*((w, KINDS[w]) for w in want), *((g, "array<tinyint>") for g in common), *((c, "array<string>") for c in cuts)]
    grade_of = next(iter(common), None)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        scorer, words = sent.value
        grader = Grader(words, list(common.values())) if common else None
        for whole in batches:
            for lo, hi in slices(pc.binary_length(whole.column(1)).to_pylist(), SLICE):
                b = whole.slice(lo, hi - lo)
                said = b.column(1).to_pylist()
                made: dict = {}
                if common:
                    graded, gaps = grader(said)
                    made |= zip(common, graded)
                if scorer:
                    joined = [s.replace(" ", "") for s in said]
                    letters = "".join(joined)
                    if any(c in letters for c in "\t\n\x0b\f\r"):
                        joined = [re.sub(r"[\t\n\x0b\f\r]+", "", s) for s in joined]
                        letters = "".join(joined)
                    lens = np.array([len(s) for s in joined], np.int64)
                    codes = np.frombuffer(letters.encode("utf-32-le"), np.uint32)
                    gaps = np.maximum(lens - 1, 0)
                    made |= scorer(scorer.coded(codes), lens)
                    if weights:
                        made["ias"] = strengths(made, weights)
                    if "spans" in want or "span_len" in want or cuts:
                        found = trees(made["ias"], gaps)
                        made["span_len"] = found[1] - found[0]
                    if "inversions" in want:
                        made |= zip(("inversions", "tied", "comparable"), inverted(made["ias"], made[grade_of], gaps))
                out = []
                for name, kind in fields:
                    if name == "spans":
                        out.append(_span_array(found, gaps))
                    elif name in cuts:
                        by, bound = cuts[name]
                        out.append(_cut(codes, letters, lens, gaps, made["span_len"] > bound if by == "span_len" else found[2] < bound))
                    elif kind == "bigint":
                        out.append(pa.array(made[name].astype(np.int64)))
                    else:
                        of = {"array<double>": np.float64, "array<int>": np.int32, "array<bigint>": np.int64, "array<tinyint>": np.int8}[kind]
                        out.append(lists(pa.array(made[name].astype(of)), gaps))
                yield pa.RecordBatch.from_arrays([b.column(0), *out], names=["sent_id", *(n for n, _ in fields)])

    return clauses.select("sent_id", F.coalesce("clause", F.lit("")).alias("clause")).mapInArrow(run, ", ".join(["sent_id string", *(f"{n} {k}" for n, k in fields)]))


def _cut(codes, letters: str, lens, gaps, keep):
    """Segments of sentences of letters between the gaps that are kept, as lists of strings."""
    import numpy as np
    import pyarrow as pa

    wide = 1 + (codes > 0x7F).astype(np.int64) + (codes > 0x7FF) + (codes > 0xFFFF)
    bytes_at = np.concatenate(([0], np.cumsum(wide)))
    starts = np.zeros(len(codes) + 1, bool)  # where a segment begins
    first = (np.cumsum(lens) - lens)[lens > 0]
    starts[first] = True
    inner = np.ones(len(codes), bool)
    inner[first] = False
    starts[:-1][inner] = keep
    at = np.flatnonzero(starts)
    n = np.zeros(len(lens), np.int64)
    n[lens > 0] = np.add.reduceat(starts[:-1].astype(np.int64), first) if len(first) else 0
    offsets = np.append(bytes_at[at], bytes_at[-1]).astype(np.int32)
    return lists(pa.StringArray.from_buffers(len(at), pa.py_buffer(offsets.tobytes()), pa.py_buffer(letters.encode())), n)
