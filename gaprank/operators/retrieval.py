"""Retrieval with mixed granularity: queries as cliques of segments, scored by a Markov random field.

Single segments, ordered pairs (neighbours as one run of units) and unordered pairs (both within a window)
are counted in the undelimited documents by one pass of a multi-pattern automaton, or in an inverted index.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import reduce
from itertools import chain

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import sizing
from .text import slices

#: Weights of single, ordered and unordered cliques by variant; smoothing; window (published defaults).
VARIANTS = {"fi": (1.0, 0.0, 0.0), "sd": (0.85, 0.10, 0.05), "fd": (0.80, 0.10, 0.10)}
MU, WINDOW = 2500.0, 8
#: Bytes of strings that one scan of the documents looks for; more of them are looked for in several scans.
SCAN_BYTES = 32 << 20


def collection(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, body (letters only, lower-cased), len."""
    body = F.regexp_replace(F.lower(F.coalesce(F.col(text_col), F.lit(""))), r"[^\p{L}]+", "")
    return docs.select(F.col(id_col).alias("doc_id"), body.alias("body")).withColumn("len", F.length("body"))


def cliques(queries: DataFrame, model: str = "sd") -> DataFrame:
    """qid, level, kind (T, O, U), a, b from qid, level, segments. b is null for single segments; full dependence
    takes every pair of a query's segments as an unordered one."""
    s = F.col("segments")
    one = F.transform(s, lambda x: F.struct(F.lit("T").alias("kind"), x.alias("a"), F.lit(None).cast("string").alias("b")))
    if model == "fi":
        every = one
    else:
        near = F.when(F.size(s) < 2, F.array().cast("array<struct<a:string,b:string>>")).otherwise(F.arrays_zip(F.slice(s, F.lit(1), F.size(s) - 1).alias("a"), F.slice(s, F.lit(2), F.size(s) - 1).alias("b")))
        far = F.flatten(F.transform(s, lambda x, i: F.transform(F.filter(s, lambda y, j: j > i), lambda y: F.struct(x.alias("a"), y.alias("b")))))
        pair = lambda kind, src: F.transform(src, lambda p: F.struct(F.lit(kind).alias("kind"), p["a"].alias("a"), p["b"].alias("b")))
        every = F.concat(one, pair("O", near), pair("U", near if model == "sd" else far))
    return queries.select("qid", "level", F.explode(every).alias("c")).select("qid", "level", "c.*").distinct()


class Patterns:
    """Strings looked for in one pass over a text, however many they are."""

    def __init__(self, strings):
        import ahocorasick

        self.short = sorted({s for s in strings if len(s) == 1})
        self.tree = ahocorasick.Automaton()
        for s in strings:
            if len(s) > 1:
                self.tree.add_word(s, s)
        if len(self.tree):
            self.tree.make_automaton()

    def __call__(self, text: str) -> set[str]:
        """The strings that occur in the text."""
        found = {s for s in self.short if s in text}
        if len(self.tree):
            found.update(s for _, s in self.tree.iter(text))
        return found


_patterns: dict[str, tuple] = {}  # of the last scan, built once in a worker


def _blocks(wanted: DataFrame, strings: tuple[str, ...], limit: int) -> Iterator[list]:
    """The distinct rows of a query set in blocks of bounded bytes."""
    n = max(1, -(-sizing.bytes_of(wanted, strings) // limit))
    for k in range(n):
        part = wanted if n == 1 else wanted.filter(F.pmod(F.xxhash64(*strings), F.lit(n)) == k)
        if rows := [tuple(r) for r in part.collect()]:
            yield rows


def _scan(coll: DataFrame, rows: list, fields: tuple, build, found) -> DataFrame:
    """What `found` yields for batches of the bodies (doc_id, body, len); what `build` makes of the rows is kept by the worker."""
    name = uuid.uuid4().hex
    sent = coll.sparkSession.sparkContext.broadcast(rows)

    def run(batches: Iterator) -> Iterator:
        if name not in _patterns:
            _patterns.clear()
            _patterns[name] = build(sent.value)
        made = _patterns[name]
        for b in batches:
            yield from found(made, b)

    return coll.select(F.col("doc_id").cast("long"), "body", F.col("len").cast("long")).mapInArrow(run, _ddl(fields))


def _each(fields: tuple, matches):
    """For _scan: the rows that `matches` yields for one document after the other."""

    def found(made, b) -> Iterator:
        import pyarrow as pa

        kinds = {"string": pa.string(), "long": pa.int64()}
        got = [x for d, body, n in zip(*(b.column(i).to_pylist() for i in range(3))) if body for x in matches(made, d, body, n)]
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in got], kinds[k]) for i, (_, k) in enumerate(fields)], names=[f for f, _ in fields])

    return found


def _ddl(fields: tuple) -> str:
    return ", ".join(f"{f} {k}" for f, k in fields)


def _in_blocks(coll: DataFrame, wanted: DataFrame, strings: tuple[str, ...], limit: int, fields: tuple, build, found) -> DataFrame:
    out = coll.sparkSession.createDataFrame([], _ddl(fields))
    for rows in _blocks(wanted, strings, limit):
        out = out.unionByName(_scan(coll, rows, fields, build, found))
    return out


def apart(starts, stops):
    """Which of the runs, in order of their starts, a search from the left takes that goes on behind each run it has taken."""
    import numpy as np

    taken = np.ones(len(starts), bool)
    taken[1:] = starts[1:] >= np.maximum.accumulate(stops)[:-1]
    late, end, last = np.flatnonzero(~taken), 0, -1
    for i, start, stop, before in zip(late.tolist(), starts[late].tolist(), stops[late].tolist(), stops[late - 1].tolist()):
        if i != last + 1:  # the one before overlaps nothing before it
            end = before
        last = i
        if start >= end:
            taken[i], end = True, stop
    return taken


def near(x, n: int, y, m: int):
    """Starts of the runs of two strings of n and m letters within a window, in either order, from their ascending places x and y:
    counted from the left without overlaps; the widest at each place, the first string where both begin there."""
    import numpy as np

    def ahead(x, n, y, m):
        j = np.searchsorted(y, x + (n + WINDOW), "right") - 1
        met = np.flatnonzero((j >= 0) & (y[j] >= x + n))
        return x[met], y[j[met]] + m

    (one, one_end), (two, two_end) = ahead(x, n, y, m), ahead(y, m, x, n)
    starts = np.concatenate((one, two))
    order = np.argsort(starts, kind="stable")
    starts = starts[order]
    return starts[apart(starts, np.concatenate((one_end, two_end))[order])]


def near_runs(body: str, a: str, b: str) -> int:
    """`near` in one text: as many runs as a.{0,WINDOW}b|b.{0,WINDOW}a matches."""
    import numpy as np

    x, y = (np.array([i for i in range(len(body)) if body.startswith(s, i)], np.int64) for s in (a, b))
    return len(near(x, len(a), y, len(b))) if len(x) and len(y) else 0


class Cliques:
    """Cliques and the places of all their strings in a text, from one pass of an automaton, however many they are."""

    def __init__(self, rows: list):
        import ahocorasick
        import numpy as np
        import pyarrow as pa

        whole = [a + b if kind == "O" else a for kind, a, b in rows]
        strings = sorted({s for s in (*whole, *(b for kind, _, b in rows if kind == "U")) if s})
        ids = {s: i for i, s in enumerate(strings)}
        self.columns = [pa.array([r[i] for r in rows], pa.string()) for i in range(3)]
        self.lens = np.array([len(s) for s in strings], np.int64)
        self.loops = np.array([any(s.startswith(s[k:]) for k in range(1, len(s))) for s in strings], bool)  # those that can overlap themselves
        self.short = [(i, ord(s)) for s, i in ids.items() if len(s) == 1]
        self.tree = ahocorasick.Automaton()
        for s, i in ids.items():
            if len(s) > 1:
                self.tree.add_word(s, i)
        if len(self.tree):
            self.tree.make_automaton()
        one = sorted((ids[s], k) for k, (s, r) in enumerate(zip(whole, rows)) if r[0] != "U" and s)
        self.of = np.array([k for _, k in one], np.int64)  # cliques of one string, by string
        self.first = np.searchsorted(np.array([i for i, _ in one], np.int64), np.arange(len(strings) + 1))
        self.pairs = np.array([(k, ids[a], ids[b]) for k, (kind, a, b) in enumerate(rows) if kind == "U" and a and b], np.int64).reshape(-1, 3)

    def places(self, line: str) -> tuple:
        """Strings and where they stand, in order of both."""
        import numpy as np

        at = np.fromiter(chain.from_iterable(self.tree.iter(line)) if len(self.tree) else (), np.int64)
        ids, starts = at[1::2], at[::2] + 1 - self.lens[at[1::2]]
        codes = np.frombuffer(line.encode("utf-32-le"), np.uint32) if self.short else None
        own = [(i, np.flatnonzero(codes == c)) for i, c in self.short]
        ids = np.concatenate((ids, *(np.full(len(x), i) for i, x in own)))
        starts = np.concatenate((starts, *(x for _, x in own)))
        order = np.lexsort((starts, ids))
        return ids[order], starts[order]

    def __call__(self, bodies: list) -> tuple:
        """Clique, number of the body and count of every clique that occurs in a body."""
        import numpy as np

        line = (" " * (WINDOW + 1)).join(bodies)  # nothing reaches from one body into the next
        begin = np.cumsum([0, *(len(x) + WINDOW + 1 for x in bodies)])
        ids, starts = self.places(line)
        at = np.searchsorted(ids, np.arange(len(self.lens) + 1))
        keep = np.ones(len(ids), bool)
        for i in np.flatnonzero(self.loops & (at[1:] - at[:-1] > 1)).tolist():
            own = slice(at[i], at[i + 1])
            keep[own] = apart(starts[own], starts[own] + self.lens[i])
        wide = len(bodies) + 1
        key = ids[keep] * wide + np.searchsorted(begin, starts[keep], "right") - 1  # ascending
        edge = np.flatnonzero(np.diff(key, prepend=-1))
        key, tf = key[edge], np.diff(edge, append=len(key))
        s, n = key // wide, self.first[key // wide + 1] - self.first[key // wide]
        cliques = [self.of[np.repeat(self.first[s], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]]
        docs, counts = [np.repeat(key % wide, n)], [np.repeat(tf, n)]
        here = at[1:] > at[:-1]
        for k, a, b in self.pairs[here[self.pairs[:, 1]] & here[self.pairs[:, 2]]].tolist():
            runs = near(starts[at[a] : at[a + 1]], int(self.lens[a]), starts[at[b] : at[b + 1]], int(self.lens[b]))
            if len(runs):
                doc = np.searchsorted(begin, runs, "right") - 1
                edge = np.flatnonzero(np.diff(doc, prepend=-1))
                cliques.append(np.full(len(edge), k))
                docs.append(doc[edge])
                counts.append(np.diff(edge, append=len(doc)))
        return tuple(np.concatenate(x).astype(np.int64) for x in (cliques, docs, counts))


def match_scan(coll: DataFrame, wanted: DataFrame, limit: int = SCAN_BYTES) -> DataFrame:
    """kind, a, b, doc_id, len, tf for every distinct clique that occurs in a document.

    A stated query set against all documents, in blocks of bounded bytes: an automaton of all strings of a block passes over
    a slice of documents once, and cliques are counted from the places of their strings, for all documents of the slice at once.
    """

    def found(made, whole) -> Iterator:
        import pyarrow as pa
        import pyarrow.compute as pc

        for lo, hi in slices(pc.fill_null(pc.binary_length(whole.column(1)), 0).to_pylist()):
            b = whole.slice(lo, hi - lo)
            clique, doc, tf = made([x or "" for x in b.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([*(c.take(pa.array(clique)) for c in made.columns), b.column(0).take(pa.array(doc)), b.column(2).take(pa.array(doc)), pa.array(tf)], names=[f for f, _ in fields])

    fields = (("kind", "string"), ("a", "string"), ("b", "string"), ("doc_id", "long"), ("len", "long"), ("tf", "long"))
    return _in_blocks(coll, wanted.select("kind", "a", "b").distinct(), ("a", "b"), limit, fields, Cliques, found)


def index(segmented: DataFrame) -> DataFrame:
    """term, doc_id, tf, pos: positional postings of segmented documents (doc_id, segments)."""
    at = segmented.select("doc_id", F.posexplode("segments").alias("p", "term"))
    return at.groupBy("term", "doc_id").agg(F.count("*").alias("tf"), F.array_sort(F.collect_list("p")).alias("pos"))


def match_index(postings: DataFrame, wanted: DataFrame, lens: DataFrame) -> DataFrame:
    """As match_scan, from postings, for many topics: joins on terms; positions decide pairs."""
    one = wanted.filter("kind = 'T'").select("a").distinct().join(postings, F.col("a") == F.col("term")).select(F.lit("T").alias("kind"), "a", F.lit(None).cast("string").alias("b"), "doc_id", "tf")
    p, q = postings.select(F.col("term").alias("a"), "doc_id", F.col("pos").alias("pa")), postings.select(F.col("term").alias("b"), "doc_id", F.col("pos").alias("pb"))
    two = wanted.filter("kind <> 'T'").select("kind", "a", "b").distinct().join(p, "a").join(q, ["b", "doc_id"])
    hit = lambda near: F.size(F.filter("pa", lambda x: F.exists("pb", lambda y: near(x, y))))
    tf = F.when(F.col("kind") == "O", hit(lambda x, y: y == x + 1)).otherwise(hit(lambda x, y: (y != x) & (F.abs(y - x) <= WINDOW)))
    two = two.select("kind", "a", "b", "doc_id", tf.cast("long").alias("tf")).filter("tf > 0")
    return one.unionByName(two).join(lens.select("doc_id", "len"), "doc_id")


def _bits(places: list[int], n: int) -> int:
    """A number with the given bits of n; one pass, also in a long text."""
    if n <= 4096:
        return sum(1 << p for p in places)
    import numpy as np

    one = np.zeros(n, np.uint8)
    one[places] = 1
    return int.from_bytes(np.packbits(one, bitorder="little").tobytes(), "little")


def match_lines(lines: DataFrame, wanted: DataFrame, limit: int = SCAN_BYTES) -> DataFrame:
    """As match_index, for a stated query set: each document (doc_id, segments) is its own small index of the wanted terms, whose
    positions are the bits of a number, so that no posting is shuffled or repeated for each clique."""

    def build(rows):
        by: dict[str, list] = {}
        for kind, a, b in rows:
            by.setdefault(a, []).append((kind, b))
        return by, {*by, *(b for _, _, b in rows if b is not None)}

    def matches(made, doc, body, n):
        by, terms = made
        near: dict[str, int] = {}
        places: dict[str, list] = {}
        for p, w in enumerate(body):
            if w in terms:
                places.setdefault(w, []).append(p)
        at = {w: _bits(ps, n) for w, ps in places.items()}
        for a, own in at.items():
            for kind, b in by.get(a, ()):
                if kind == "T":
                    yield kind, a, b, doc, n, own.bit_count()
                    continue
                other = at.get(b)
                if other is None:
                    continue
                if kind == "O":
                    hit = own & other >> 1
                else:
                    around = near.get(b)
                    if around is None:
                        around = 0
                        for k in range(1, WINDOW + 1):
                            around |= other << k | other >> k
                        near[b] = around
                    hit = own & around
                if hit:
                    yield kind, a, b, doc, n, hit.bit_count()

    fields = (("kind", "string"), ("a", "string"), ("b", "string"), ("doc_id", "long"), ("len", "long"), ("tf", "long"))
    coll = lines.select("doc_id", F.col("segments").alias("body"), F.size("segments").alias("len"))
    return _in_blocks(coll, wanted.select("kind", "a", "b").distinct(), ("a", "b"), limit, fields, build, _each(fields, matches))


def score(found: DataFrame, wanted: DataFrame, coll: DataFrame, model: str = "sd", mu: float = MU, mix: dict[int, float] | None = None) -> DataFrame:
    """qid, doc_id, score of documents with at least one clique; cliques that a document lacks count their background.

    Levels are mixed with the given weights, evenly by default.
    """
    weights = VARIANTS[model]
    size = coll.agg(F.sum("len").cast("double").alias("total"))
    found = found.select(F.col("kind").alias("fk"), F.col("a").alias("fa"), F.col("b").alias("fb"), "doc_id", "len", "tf")
    cf = found.groupBy("fk", "fa", "fb").agg(F.sum("tf").cast("double").alias("cf"))
    same = (F.col("kind") == F.col("fk")) & (F.col("a") == F.col("fa")) & F.col("b").eqNullSafe(F.col("fb"))
    lam = F.when(F.col("kind") == "T", weights[0]).when(F.col("kind") == "O", weights[1]).otherwise(weights[2])
    if mix:
        beta = reduce(lambda e, kv: F.when(F.col("level") == kv[0], kv[1]).otherwise(e), mix.items(), F.lit(0.0))
    else:
        beta = 1 / F.size(F.collect_set("level").over(W.partitionBy("qid")))
    q = wanted.withColumn("w", lam * beta).filter("w > 0").groupBy("qid", "kind", "a", "b").agg(F.sum("w").alias("w"))
    q = q.join(sizing.sent(cf, ("fa", "fb")), same, "left").join(F.broadcast(size)).select("qid", "kind", "a", "b", "w", (mu * F.coalesce("cf", F.lit(0.5)) / F.col("total")).alias("m"))
    sums = q.groupBy("qid").agg(F.sum(F.col("w") * F.log("m")).alias("base"), F.sum("w").alias("sum_w"))
    gain = sizing.sent(q, ("a", "b")).join(found, same).select("qid", "doc_id", "len", (F.col("w") * (F.log(F.col("tf") + F.col("m")) - F.log("m"))).alias("gain"))
    per = gain.groupBy("qid", "doc_id").agg(F.sum("gain").alias("gain"), F.first("len").alias("len")).join(F.broadcast(sums), "qid")
    return per.select("qid", "doc_id", F.round(F.col("base") + F.col("gain") - F.col("sum_w") * F.log(F.col("len") + mu), 4).alias("score"))


def topk(scored: DataFrame, k: int = 1000) -> DataFrame:
    """qid, doc_id, score, rk: best k of each topic, ties by doc_id."""
    rk = F.row_number().over(W.partitionBy("qid").orderBy(F.desc("score"), "doc_id"))
    return scored.withColumn("rk", rk).filter(F.col("rk") <= k)


def relevance(coll: DataFrame, topics: DataFrame, limit: int = SCAN_BYTES) -> DataFrame:
    """qid, doc_id: documents that hold a topic's whole text (qid, whole), both reduced to letters; in blocks of topics."""

    def build(rows):
        by: dict[str, list] = {}
        for qid, whole in rows:
            by.setdefault(whole, []).append(qid)
        return Patterns(by), by

    def matches(made, doc, body, n):
        for s in made[0](body):
            for qid in made[1][s]:
                yield qid, doc

    fields = (("qid", "long"), ("doc_id", "long"))
    return _in_blocks(coll, topics.filter("whole <> ''").select("qid", "whole").distinct(), ("whole",), limit, fields, build, _each(fields, matches))
