"""Segmenters to compare with: dictionary matching in both directions, a word lattice, a tagger, two classes."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import sizing, text

def forward(units: list[str], words: dict[str, int], longest: int, total: int = 0) -> list[str]:
    out, i = [], 0
    while i < len(units):
        for k in range(min(longest, len(units) - i), 0, -1):
            word = "".join(units[i : i + k])
            if k == 1 or word in words:
                out.append(word)
                i += k
                break
    return out


def backward(units: list[str], words: dict[str, int], longest: int, total: int = 0) -> list[str]:
    out, j = [], len(units)
    while j > 0:
        for k in range(min(longest, j), 0, -1):
            word = "".join(units[j - k : j])
            if k == 1 or word in words:
                out.append(word)
                j -= k
                break
    return out[::-1]


def both_ways(units: list[str], words: dict[str, int], longest: int, total: int = 0) -> list[str]:
    """Fewer segments, then fewer single units, then the backward result."""
    f, b = forward(units, words, longest), backward(units, words, longest)
    cost = lambda s: (len(s), sum(len(w) == 1 for w in s))
    return f if cost(f) < cost(b) else b


def best_path(units: list[str], words: dict[str, int], longest: int, total: int = 0) -> list[str]:
    """The likeliest path through all words of a unigram lattice; single units always exist.

    words needs to hold those of the sentence only; total is the count of all words of the dictionary.
    """
    total = (total or sum(words.values())) + 1
    best, back = [0.0] + [-math.inf] * len(units), [0] * (len(units) + 1)
    for j in range(1, len(units) + 1):
        for k in range(1, min(longest, j) + 1):
            w = "".join(units[j - k : j])
            n = words.get(w, 0.1 if k == 1 else 0)
            if n and (s := best[j - k] + math.log(n / total)) > best[j]:
                best[j], back[j] = s, k
    out, j = [], len(units)
    while j:
        out.append("".join(units[j - back[j] : j]))
        j -= back[j]
    return out[::-1]


class Lattice:
    """best_path over a whole dictionary, for many sentences at once. The words that start at a unit come from a trie in arrays, made
    where it is first asked; all sentences then move on together, a unit a step, adding in best_path's order."""

    #: Letters that are worked on at once; a longer sentence is worked on alone.
    SLICE = 1 << 17
    #: Rows of a table of all prefixes of a length, at most; it has no more than the hash either.
    TOP = 1 << 20

    def __init__(self, words: dict[str, int] | tuple, longest: int, total: int):
        """words: a dict, or an Arrow array of distinct terms and a numpy array of their counts."""
        import numpy as np
        import pyarrow as pa

        terms, counts = (pa.array(words, pa.string()), np.fromiter(words.values(), np.int64, len(words))) if isinstance(words, dict) else words
        self.own, self.first, self.dict = (terms, counts, longest, total), None, None

    def __getstate__(self):
        return self.own

    def __setstate__(self, state):
        self.own, self.first, self.dict = state, None, None

    def _made(self) -> None:
        """Words in order; prefixes of two words and more are nodes, found by a hash of their parent and last letter. A prefix of one
        word leads to that word, whose other letters are compared."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        terms, counts, _, total = self.own
        scale = (total or int(counts.sum())) + 1
        order = pc.sort_indices(terms).to_numpy()
        order = order[counts[order] > 0]
        terms, counts = terms.take(pa.array(order)), counts[order]
        lens = pc.utf8_length(terms).to_numpy().astype(np.int64)
        codes = np.frombuffer("".join(pc.binary_join(pa.ListArray.from_arrays([0, len(terms)], terms), "").to_pylist()).encode("utf-32-le"), np.uint32)
        self.letter = np.zeros(int(codes.max(initial=0)) + 2, np.int32)  # the last is for all letters beyond
        self.letter[codes] = 1
        used = np.flatnonzero(self.letter)
        self.letter[used] = np.arange(1, len(used) + 1)
        self.width, self.codes, self.lens, self.starts = len(used) + 1, self.letter[codes], lens, np.cumsum(lens) - lens
        several, back = np.unique(counts, return_inverse=True)
        self.logs, self.unknown = np.array([math.log(n / scale) for n in several.tolist()], np.float64)[back], math.log(0.1 / scale)

        keys, to, scores, nodes = [], [], [np.full(1, -math.inf)], 0
        at, node, d = np.flatnonzero(lens), np.zeros(len(lens), np.int64), 0  # words whose prefix of d letters is a node, and that node
        while len(at):
            key = node[at] * self.width + self.codes[self.starts[at] + d]
            head = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
            size = np.diff(np.append(head, len(at)))
            shared = size > 1
            child = np.where(shared, nodes + np.cumsum(shared), ~at[head])
            nodes, d = nodes + int(shared.sum()), d + 1
            keys.append(key[head])
            to.append(child)
            score = np.full(int(shared.sum()), -math.inf)
            whole = shared & (lens[at[head]] == d)  # in order, a word comes before those that it begins
            score[np.cumsum(shared)[whole] - 1] = self.logs[at[head[whole]]]
            scores.append(score)
            node[at] = np.repeat(child, size)
            at = at[(node[at] > 0) & (lens[at] > d)]
        self.scores = np.concatenate(scores)
        key, child = (np.concatenate([np.zeros(0, np.int64), *x]) for x in (keys, to))
        self.bits = max(4, (2 * len(key)).bit_length())
        self.keys, self.to = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.int32)
        todo, slot = np.arange(len(key)), self._slot(key)
        while len(todo):
            free = self.keys[slot] < 0
            self.keys[slot[free]] = key[todo[free]]
            put = self.keys[slot] == key[todo]
            self.to[slot[put]] = child[todo[put]]
            todo, slot = todo[~put], (slot[~put] + 1) & ((1 << self.bits) - 1)
        self.first = [self._child(np.arange(self.width))]
        while 1 < self.width and self.first[-1].size * self.width <= min(self.TOP, len(self.keys)):
            node = np.repeat(np.maximum(self.first[-1], 0).astype(np.int64), self.width)
            self.first.append(np.where(node > 0, self._child(node * self.width + np.tile(np.arange(self.width), self.first[-1].size)), 0))

    def _slot(self, key):
        import numpy as np

        return ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _child(self, key):
        """The nodes, or ~ the words, behind keys; 0 where there is none."""
        import numpy as np

        slot = self._slot(key)
        found = self.keys.take(slot)
        hit = found == key
        out = self.to.take(slot)
        out *= hit
        todo = np.flatnonzero(~hit & (found >= 0))
        key, slot = key.take(todo), slot.take(todo)
        while len(todo):
            slot = (slot + 1) & ((1 << self.bits) - 1)
            found = self.keys.take(slot)
            hit = found == key
            out[todo[hit]] = self.to[slot[hit]]
            on = np.flatnonzero(~hit & (found >= 0))
            todo, key, slot = todo.take(on), key.take(on), slot.take(on)
        return out

    def _words(self, line, after):
        """By growing length, the words of a text: the boundaries where they start and end, and their logarithms. line: the letter that
        follows a boundary, 0 if none does; after: the boundary behind that letter. Starts are gone through in their order."""
        import numpy as np

        at = np.flatnonzero(line)
        prefix, goal = line.take(at), after.take(at)
        state, k = self.first[0].take(prefix), 1
        lone_at, lone_goal, lone = (np.zeros(0, np.int64),) * 3
        while True:
            new = np.flatnonzero(state < 0)
            lone_at, lone_goal, lone = (np.concatenate(x) for x in ((lone_at, at.take(new)), (lone_goal, goal.take(new)), (lone, ~state.take(new).astype(np.int64))))
            on = np.flatnonzero(state > 0)
            at, goal, state = at.take(on), goal.take(on), state.take(on)
            score, end = self.scores.take(state), self.lens.take(lone) == k
            own, whole, on_lone = np.flatnonzero(score > -math.inf), np.flatnonzero(end), np.flatnonzero(~end)
            yield tuple(np.concatenate(x) for x in ((at.take(own), lone_at.take(whole)), (goal.take(own), lone_goal.take(whole)), (score.take(own), self.logs.take(lone.take(whole)))))
            if not len(at) and not len(on_lone):
                return
            lone_at, lone_goal, lone = lone_at.take(on_lone), lone_goal.take(on_lone), lone.take(on_lone)
            same = np.flatnonzero(self.codes.take(self.starts.take(lone) + k) == line.take(lone_goal))
            lone_at, lone_goal, lone = lone_at.take(same), after.take(lone_goal.take(same)), lone.take(same)
            letter, goal = line.take(goal), after.take(goal)
            if k < len(self.first):
                prefix = prefix.take(on) * self.width + letter
                state = self.first[k].take(prefix)
            else:
                state = self._child(state * np.int64(self.width) + letter)
            k += 1

    def _cuts(self, codes, lens):
        """Whether each letter ends a segment, for sentences of the given lengths, one after the other."""
        import numpy as np

        if self.first is None:
            self._made()
        if not len(codes):
            return np.zeros(0, bool)
        # boundaries by step, then by sentence from the longest: those behind b letters are rows[b]:rows[b + 1]
        many, longer = len(lens), np.argsort(-lens, kind="stable")
        rank = np.empty(many, np.int64)
        rank[longer] = np.arange(many)
        size = many - np.concatenate(([0], np.cumsum(np.bincount(lens))[:-1]))
        rows = np.concatenate(([0], np.cumsum(size)))
        place = rows.take(np.arange(len(codes)) - np.repeat(np.cumsum(lens) - lens, lens)) + np.repeat(rank, lens)
        line, open_ = np.zeros(rows[-1], np.int64), np.zeros(rows[-1], bool)
        line[place], open_[place] = self.letter.take(codes, mode="clip"), True
        after = np.minimum(np.arange(len(line)) + np.repeat(size, size), len(line) - 1)
        # the ways to reach each boundary: by its last unit alone, known or not, and by words
        single = np.full(len(line), self.unknown)
        (at, _, value), *found = self._words(line, after)
        single[at] = value
        ways = np.bincount(np.concatenate([np.arange(many, len(line)), *(goal for _, goal, _ in found)]), minlength=len(line))
        ends = np.cumsum(ways)
        starts = ends - ways
        source, log = np.empty(int(ends[-1]), np.int64), np.empty(int(ends[-1]))
        at, free = np.flatnonzero(open_), starts + 1
        source[starts[many:]], log[starts[many:]] = at, single.take(at)
        for at, goal, value in found:
            way = free.take(goal)
            free[goal] = way + 1
            source[way], log[way] = at, value
        del found, free, single
        best = np.zeros(len(line))
        base = np.append(starts, len(log)).take(rows)
        within = starts - np.repeat(base[:-1], size)
        bounds, base = rows.tolist(), base.tolist()
        for b in range(1, len(size)):
            lo, hi, a, z = bounds[b], bounds[b + 1], base[b], base[b + 1]
            sums = log[a:z]
            sums += best.take(source[a:z])
            np.maximum.reduceat(sums, within[lo:hi], out=best[lo:hi])
        # of equal ways the one with the shortest last word, whose start comes last
        source[log != np.repeat(best, ways)] = -1
        cut, at = np.zeros(len(line), bool), rows.take(lens) + rank
        back = np.maximum.reduceat(source, starts[many:])
        while len(at := at[at >= many]):
            cut[at] = True
            at = back.take(at - many)
        return cut.take(after.take(place))

    def lists(self, units):
        """An Arrow array of the segments of each of an array of sentences."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        lens = pc.fill_null(pc.list_value_length(units), 0).to_numpy().astype(np.int64)
        letters = units.flatten().cast(pa.string())
        if not len(letters) or letters.null_count or pc.min_max(pc.utf8_length(letters)).as_py() != {"min": 1, "max": 1}:
            return pa.array([self._looked_up(u or []) for u in units.to_pylist()], pa.list_(pa.string()))
        at = np.frombuffer(letters.buffers()[1], np.int32)[letters.offset : letters.offset + len(letters) + 1]
        codes = np.frombuffer(letters.buffers()[2][at[0] : at[-1]].to_pybytes().decode().encode("utf-32-le"), np.uint32)
        ends = np.concatenate(([0], np.cumsum(lens)))
        cut = np.concatenate([self._cuts(codes[ends[lo] : ends[hi]], lens[lo:hi]) for lo, hi in text.slices(lens.tolist(), self.SLICE)])
        marks = np.concatenate((at[:1], at[1:][cut])).astype(np.int32)
        many = np.concatenate(([0], np.cumsum(cut)))[ends].astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(many), pa.StringArray.from_buffers(len(marks) - 1, pa.py_buffer(marks), letters.buffers()[2]))

    def _looked_up(self, units: list[str]) -> list[str]:
        """The path where units are not single letters."""
        if self.dict is None:
            self.dict = dict(zip(self.own[0].to_pylist(), self.own[1].tolist()))
        return best_path(units, self.dict, *self.own[2:])

    def __call__(self, units: list[str]) -> list[str]:
        import numpy as np

        if not units or any(len(u) != 1 for u in units):
            return self._looked_up(units)
        line = "".join(units)
        ends = (np.flatnonzero(self._cuts(np.frombuffer(line.encode("utf-32-le"), np.uint32), np.array([len(line)]))) + 1).tolist()
        return [line[a:z] for a, z in zip([0, *ends], ends)]


#: Letters of a dictionary that a worker turns into a trie; a larger one is looked up string by string.
TRIE_LETTERS = 32 << 20
METHODS: dict[str, Callable] = {"fmm": forward, "bmm": backward, "bimm": both_ways, "lattice": best_path}


def segment(sents: DataFrame, lexicon: DataFrame, method: str = "fmm", limit: int | None = None) -> DataFrame:
    """sent_id, segments by a dictionary (term, df). A dictionary whose bytes stay within the limit is sent to the workers;
    a larger one is joined with the strings of the sentences, and each sentence gets the words that it holds."""
    size = lexicon.agg(F.coalesce(F.max(F.length("term")), F.lit(1)).alias("longest"), F.coalesce(F.sum("df"), F.lit(0)).alias("total"), F.coalesce(F.sum(F.length("term")), F.lit(0)).alias("letters")).first()
    longest, total, how = size["longest"], size["total"], METHODS[method]
    held = sizing.bytes_of(lexicon, ("term",))
    if held <= (sizing.BROADCAST_BYTES if limit is None else limit):
        trie = method == "lattice" and size["letters"] <= TRIE_LETTERS
        known = lexicon.filter("term IS NOT NULL").select("term", "df").toArrow().combine_chunks()
        term, df = (c.combine_chunks() if hasattr(c, "chunks") else c for c in known.columns)
        sent = sents.sparkSession.sparkContext.broadcast(Lattice((term, df.to_numpy()), longest, total) if trie else dict(zip(term.to_pylist(), df.to_pylist())))

        def run(batches: Iterator) -> Iterator:
            import pyarrow as pa

            words = sent.value
            for b in batches:
                found = words.lists(b.column(1)) if trie else pa.array([how(u, words, longest, total) for u in b.column(1).to_pylist()], pa.list_(pa.string()))
                yield pa.RecordBatch.from_arrays([b.column(0), found], names=["sent_id", "segments"])

        return sents.select("sent_id", "units").mapInArrow(run, "sent_id string, segments array<string>")

    def run_own(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            own = [{w["term"]: w["df"] for w in ws or ()} for ws in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([how(u, ws, longest, total) for u, ws in zip(b.column(1).to_pylist(), own)], pa.list_(pa.string()))], names=["sent_id", "segments"])

    windows = F.explode(F.transform(F.sequence(F.lit(1), F.col("n")), lambda i: F.slice("units", i, longest))).alias("w")
    heads = F.explode(F.transform(F.sequence(F.lit(1), F.size("w")), lambda k: F.array_join(F.slice("w", F.lit(1), k), ""))).alias("term")
    strings = sents.filter("n > 0").select("sent_id", windows).select("sent_id", heads).distinct()
    per = strings.join(lexicon.select("term", "df"), "term").groupBy("sent_id").agg(F.collect_list(F.struct("term", "df")).alias("words"))
    return sents.select("sent_id", "units").join(per, "sent_id", "left").select("sent_id", "units", "words").mapInArrow(run_own, "sent_id string, segments array<string>")


def two_class(feats: DataFrame, use: tuple[str, ...] = ("mi", "dts", "dict", "freq")):
    """Classification instead of ranking: logistic regression of 'cut here' (grade 1) on a gap's features."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    data = feats.select(*(F.col(f).cast("double").alias(f) for f in use), (F.col("grade") == 1).cast("double").alias("label"))
    return Pipeline(stages=[VectorAssembler(inputCols=list(use), outputCol="x"), LogisticRegression(featuresCol="x", labelCol="label", maxIter=30)]).fit(data)


def two_class_cuts(model, feats: DataFrame) -> DataFrame:
    """sent_id, ix of the gaps that the classifier cuts."""
    return model.transform(feats).filter("prediction = 1").select("sent_id", "ix")


#: Tags of a unit: first, inner or last of a word, or a word by itself.
TAGS = "BMES"
_FOLLOWS = {"B": "ME", "M": "ME", "E": "BS", "S": "BS"}


def tag_counts(clauses: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(tag, unit, n) and (tag, next, n) of delimited clauses."""
    tag = lambda w: F.when(F.length(w) == 1, F.lit("S")).otherwise(F.concat(F.lit("B"), F.repeat(F.lit("M"), F.length(w) - 2), F.lit("E")))
    words = F.split("clause", " ")
    rows = clauses.select(F.split(F.array_join(F.transform(words, tag), ""), "").alias("t"), F.split(F.array_join(words, ""), "").alias("u"))
    emit = rows.select(F.explode(F.arrays_zip("t", "u")).alias("p")).groupBy(F.col("p")["t"].alias("tag"), F.col("p")["u"].alias("unit")).agg(F.count("*").alias("n"))
    steps = F.arrays_zip(F.slice("t", F.lit(1), F.size("t") - 1).alias("a"), F.slice("t", F.lit(2), F.size("t") - 1).alias("b"))
    move = rows.select(F.explode(steps).alias("p")).groupBy(F.col("p")["a"].alias("tag"), F.col("p")["b"].alias("next")).agg(F.count("*").alias("n"))
    return emit, move


def viterbi(units: list[str], emit: dict, move: dict, seen: dict[str, int], distinct: int) -> list[str]:
    """The likeliest legal tag sequence, with add-one smoothing over `distinct` known units, as segments."""
    if not units:
        return []
    size = distinct + 1
    e = lambda t, u: math.log((emit.get((t, u), 0) + 1) / (seen.get(t, 0) + size))
    m = lambda a, b: math.log((move.get((a, b), 0) + 1) / (seen.get(a, 0) + 4))
    score, back = {t: e(t, units[0]) for t in "BS"}, []
    for u in units[1:]:
        now, how = {}, {}
        for a, s in score.items():
            for b in _FOLLOWS[a]:
                if (x := s + m(a, b) + e(b, u)) > now.get(b, -math.inf):
                    now[b], how[b] = x, a
        score = now
        back.append(how)
    tag = max((t for t in score if t in "ES"), key=lambda t: score[t], default=max(score, key=score.get))
    tags = [tag]
    for how in reversed(back):
        tags.append(how[tags[-1]])
    out, word = [], ""
    for t, u in zip(reversed(tags), units):
        word += u
        if t in "ES":
            out.append(word)
            word = ""
    return out + [word] * bool(word)


def tagger(sents: DataFrame, clauses: DataFrame, limit: int | None = None) -> DataFrame:
    """sent_id, segments by a four-tag hidden Markov model counted on delimited clauses. Counts of units whose bytes stay
    within the limit are sent to the workers; else each sentence gets those of its own units by a join."""
    emit, move = (df.persist() for df in tag_counts(clauses))
    m = {(r["tag"], r["next"]): r["n"] for r in move.collect()}  # 16 rows at most
    seen = {r["tag"]: r["n"] for r in emit.groupBy("tag").agg(F.sum("n").alias("n")).collect()}  # 4 rows
    distinct = emit.select("unit").distinct().count()
    if sizing.bytes_of(emit, ("unit",)) <= (sizing.BROADCAST_BYTES if limit is None else limit):
        sent = sents.sparkSession.sparkContext.broadcast({(r["tag"], r["unit"]): r["n"] for r in emit.collect()})
        rows = sents.select("sent_id", "units", F.lit(None).cast("array<struct<tag:string,unit:string,n:bigint>>").alias("own"))
    else:
        sent = None
        units = sents.select("sent_id", F.explode("units").alias("unit")).distinct()
        per = units.join(emit, "unit").groupBy("sent_id").agg(F.collect_list(F.struct("tag", "unit", "n")).alias("own"))
        rows = sents.select("sent_id", "units").join(per, "sent_id", "left").select("sent_id", "units", "own")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            own = [sent.value if sent else {(x["tag"], x["unit"]): x["n"] for x in xs or ()} for xs in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([viterbi(u, e, m, seen, distinct) for u, e in zip(b.column(1).to_pylist(), own)], pa.list_(pa.string()))], names=["sent_id", "segments"])

    return rows.mapInArrow(run, "sent_id string, segments array<string>")
