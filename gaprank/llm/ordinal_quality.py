"""Quality classifier: ordinal cumulative-link regression on graded ratings over hashed text.

P(grade <= k) = sigmoid(t_k - w.x): all grades share the weights w of the hashed features, and ordered
thresholds t_0 < t_1 < ... part the grades. A text gets its expected grade and the probability of the upper grades,
and is accepted if that tail probability reaches a bound.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The model is fitted on at most SAMPLE labelled rows, those with the smallest hashes of their id.
SAMPLE = 12_000
BITS = 18
MIN_DOCS = 8
#: Tokens count that stand in more texts below the highest grade than chance explains, by so many standard errors.
SIGNIFICANT = 3.5
#: Starts of words that are features beside the word: stems that inflection changes.
PREFIXES = (4, 5)
EPOCHS, BATCH, RATE, DECAY = 80, 64, 0.7, 1e-6
CACHE = 400_000
#: Least probability of the upper grades of an accepted text.
ACCEPT = 0.8
_TAIL_MARKS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"


#: The first slots hold features of the whole text. Those of single tokens follow, and their weights never rise above 0:
#: a token can speak against a text, but many plain ones can't outweigh it, however long the text.
WHOLE = 4_096


def _slot(kind: str, value: str) -> int:
    import xxhash

    h = xxhash.xxh64_intdigest(f"{kind}\x1f{value}")
    return WHOLE + h % ((1 << BITS) - WHOLE) if kind in "wp" else h % WHOLE


class Features:
    """Slots of a text: of each distinct token its lower-cased word and the word's starts; of all tokens the
    shares of their kinds of endings, of capitals and of repeats, in steps; and its length, in steps."""

    def token(self, raw: str) -> tuple[list[int], str]:
        core = raw.strip(_TAIL_MARKS)
        low = core.lower()
        kind = "A" if len(core) > 1 and core.isupper() else "0" if core.isdigit() else "a" if core else "-"
        tail = raw[len(raw.rstrip(_TAIL_MARKS)) :]
        return [_slot("w", low), *(_slot("p", low[:k]) for k in PREFIXES if len(low) >= k)], kind + tail[:3]

    @staticmethod
    def steps(share: float) -> int:
        return 0 if share <= 0 else 1 + int(np.log2(share * 128 + 1))

    def whole(self, n: int, distinct: int, kinds: dict[str, int]) -> list[int]:
        out = [_slot("n", str(int(np.log2(n + 1)))), _slot("d", str(int(10 * distinct / max(1, n))))]
        total = max(1, distinct)
        return out + [_slot("k", f"{k}/{self.steps(c / total)}") for k, c in kinds.items()]

    def __call__(self, text: str | None) -> list[int]:
        raw = (text or "").split()
        own = set(raw)
        out, kinds = [], {}
        for t in own:
            slots, k = self.token(t)
            out += slots
            kinds[k] = kinds.get(k, 0) + 1
        return out + self.whole(len(raw), len(own), kinds)


class Model:
    """Weights by slot and ordered thresholds; grades are 0 .. len(thresholds)."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights.astype(np.float32), np.asarray(thresholds, float)

    def to_json(self) -> str:
        at = np.flatnonzero(self.weights)
        return json.dumps({"bits": BITS, "thresholds": self.thresholds.tolist(), "slots": at.tolist(), "weights": self.weights[at].astype(float).tolist()})

    @classmethod
    def from_json(cls, text: str) -> Model:
        spec = json.loads(text)
        weights = np.zeros(1 << spec["bits"], np.float32)
        weights[spec["slots"]] = spec["weights"]
        return cls(weights, spec["thresholds"])

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade > k) for each score and each threshold."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - score[:, None], -50, 50)))


def slopes(thresholds: np.ndarray, score: np.ndarray, y: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Negative log-likelihood of the grades y, and its slopes by the scores and by the thresholds."""
    padded = np.concatenate([[-np.inf], thresholds, [np.inf]])
    sigmoid = lambda x: 1 / (1 + np.exp(-np.clip(x, -50, 50)))
    upper, lower = sigmoid(padded[y + 1] - score), sigmoid(padded[y] - score)
    p = np.maximum(upper - lower, 1e-9)
    du, dl = upper * (1 - upper), lower * (1 - lower)
    by_threshold = np.array([np.sum(dl[y == k + 1] / p[y == k + 1]) - np.sum(du[y == k] / p[y == k]) for k in range(len(thresholds))])
    return float(-np.log(p).sum()), (du - dl) / p, by_threshold


def fit(rows: list[np.ndarray], grades: np.ndarray, n_grades: int, seed: int = 3) -> Model:
    """Mini-batch maximum likelihood with adaptive steps; slots of fewer than MIN_DOCS rows, and tokens
    that don't tell the grades apart, keep weight 0. Weights of single tokens are bounded above by 0 at every step. Without
    rated rows nothing speaks against a text: all have the highest grade."""
    size = 1 << BITS
    thresholds = np.linspace(-1.0, 1.0, n_grades - 1) if n_grades > 2 else np.zeros(1)
    if not len(rows):
        return Model(np.zeros(size), thresholds - 50)  # nothing known: every text has the highest grade
    seen = np.zeros(size, np.int32)
    for r in rows:
        seen[np.unique(r)] += 1
    low = np.zeros(size, np.int32)
    for r, y in zip(rows, grades):
        if y < n_grades - 1:
            low[np.unique(r)] += 1
    base = min(max(float(np.mean(grades < n_grades - 1)), 0.01), 0.99)
    keep = seen >= MIN_DOCS
    keep[WHOLE:] &= ((low - base * seen) / np.sqrt(np.maximum(seen, 1) * base * (1 - base)))[WHOLE:] >= SIGNIFICANT
    slots_kept = np.flatnonzero(keep)
    place = np.cumsum(keep) - 1
    rows = [place[r[keep[r]]] for r in rows]
    token = slots_kept >= WHOLE
    size = len(slots_kept)
    w, square = np.zeros(size), np.full(size, 1e-8)
    share = np.array([(np.sum(grades > k) + 1) / (len(grades) + 2) for k in range(n_grades - 1)])
    t = np.log((1 - share) / share)
    t_square = np.full(len(t), 1e-8)
    rng = np.random.Generator(np.random.PCG64(seed))
    for epoch in range(EPOCHS):
        rate = RATE / (1 + 0.02 * epoch)
        order = rng.permutation(len(rows))
        for at in range(0, len(order), BATCH):
            ids = order[at : at + BATCH]
            lens = np.array([len(rows[i]) for i in ids])
            slots = np.concatenate([rows[i] for i in ids])
            which = np.repeat(np.arange(len(ids)), lens)
            score = np.bincount(which, w[slots], len(ids))
            _, slope, by_threshold = slopes(t, score, grades[ids])
            grad = np.bincount(slots, slope[which], size) / len(ids) + DECAY * w
            square += grad * grad
            w -= rate * grad / np.sqrt(square)
            w[token] = np.minimum(w[token], 0)
            g = by_threshold / len(ids)
            t_square += g * g
            t = np.maximum.accumulate(t - rate * g / np.sqrt(t_square))
    whole = np.zeros(1 << BITS)
    whole[slots_kept] = np.where(np.abs(w) < 1e-4, 0, w)
    return Model(whole, t)


def train(docs: DataFrame, ratings: DataFrame, n_grades: int, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", grade_col: str = "grade") -> Model:
    """Fit on rated documents. Rows without a text count as empty texts; grades outside 0 .. n_grades - 1 and nulls are left out."""
    rated = ratings.select(F.col(id_col).alias("key"), F.col(grade_col).cast("int").alias("grade")).filter(F.col("grade").between(0, n_grades - 1) & F.col("key").isNotNull())
    rated = rated.orderBy(F.xxhash64("key"), "key", "grade").limit(sample)  # the documented bound
    rows = docs.select(F.col(id_col).alias("key"), F.col(text_col).alias("text")).join(F.broadcast(rated), "key")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        features = Features()
        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                slots = [np.array(features(t), "<i4").tobytes() for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(slots, pa.binary())], names=["key", "grade", "slots"])

    got = rows.select(F.col("key").cast("long").alias("key"), "text", "grade").mapInArrow(run, "key long, grade int, slots binary").toPandas()
    got = got.sort_values(["key", "grade", "slots"])
    return fit([np.frombuffer(x, "<i4") for x in got["slots"]], got["grade"].to_numpy(np.int64), n_grades)


def score(df: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", tail: int | None = None, bound: float = ACCEPT, whole: bool = False) -> DataFrame:
    """id, expected_grade, tail_probability (of grades >= tail, the highest by default) and accepted.

    whole: instead of the id, the row as a struct `row`, so that nothing has to be joined to filter whole rows.

    Null, empty and blank texts are scored by their length alone. Equal texts have equal scores; other columns aren't
    read; an empty table gives an empty result; texts are taken whole.
    """
    sent = df.sparkSession.sparkContext.broadcast((model.weights, model.thresholds))
    k = len(model.thresholds) if tail is None else tail

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        weights, thresholds = sent.value
        own, features = Model(weights, thresholds), Features()
        names: dict[str, int] = {}

        class Weights(dict):
            def __missing__(self, raw):
                slots, kind = features.token(raw)
                x = self[raw] = float(weights[slots].sum())
                kinds[raw] = names.setdefault(kind, len(names))
                return x

        kinds: dict[str, int] = {}
        known = Weights()
        for b in batches:
            for at in range(0, b.num_rows, 1_000):
                part = b.slice(at, 1_000)
                total = []
                for t in part.column(1).to_pylist():
                    if len(known) > CACHE:
                        known.clear()
                        kinds.clear()
                    raw = (t or "").split()
                    tokens = sorted(set(raw)) if len(raw) < 3 else set(raw)
                    s = sum(map(known.__getitem__, tokens))
                    count = np.bincount(np.fromiter(map(kinds.__getitem__, tokens), np.int64, len(tokens)), minlength=len(names)).tolist() if tokens else []
                    label = list(names)
                    rest = features.whole(len(raw), len(tokens), {label[i]: c for i, c in enumerate(count) if c})
                    total.append(s + float(weights[rest].sum()))
                tails = own.tails(np.round(np.array(total), 6))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.round(tails.sum(axis=1), 6)), pa.array(np.round(tails[:, k - 1], 6))], names=["row", "expected_grade", "tail_probability"])

    from pyspark.sql import types as T

    row = F.struct("*") if whole else F.col(id_col)
    source = df.select(row.alias("row"), F.col(text_col).alias("text"))
    schema = T.StructType([source.schema["row"], T.StructField("expected_grade", T.DoubleType()), T.StructField("tail_probability", T.DoubleType())])
    out = source.mapInArrow(run, schema)
    return out.select("row" if whole else F.col("row").alias(id_col), "expected_grade", "tail_probability", (F.col("tail_probability") >= bound).alias("accepted"))


def ratings_of(labels: DataFrame) -> DataFrame:
    """Graded ratings from two marks: one point for quality, one for not being toxic (0 .. 2)."""
    return labels.select("doc_id", (F.col("quality") + 1 - F.col("toxic")).cast("int").alias("grade"))
