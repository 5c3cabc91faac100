"""Language identification by a byte convolutional network in numpy.

Bytes are embedded, filters of several widths slide over fixed-length windows, the maximum of each filter over a window is
pooled, and a softmax gives the window's languages. A text's languages are the mean of its windows'
logarithms, weighted by their bytes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from .common import sent, stored

WINDOW = 256
WIDTHS, FILTERS, EMBED = (2, 3, 4, 5), 16, 8
#: The network is trained on at most PER_LANGUAGE texts of each language, on SNIPPETS windows of each.
PER_LANGUAGE, SNIPPETS = 1_000, 8
STEPS, BATCH, RATE = 400, 64, 4e-3
UNKNOWN = "und"


class ByteNet:
    """Parameters: embedding (257 x EMBED; the last row pads), one filter bank for each width, output layer."""

    def __init__(self, langs: list[str], params: dict[str, np.ndarray]):
        self.langs, self.p = langs, params

    @classmethod
    def fresh(cls, langs: list[str], seed: int = 5) -> ByteNet:
        rng = np.random.Generator(np.random.PCG64(seed))
        p = {"embed": rng.normal(0, 0.5, (257, EMBED))}
        for w in WIDTHS:
            p[f"conv{w}"], p[f"bias{w}"] = rng.normal(0, (2 / (w * EMBED)) ** 0.5, (w * EMBED, FILTERS)), np.zeros(FILTERS)
        p["out"], p["shift"] = rng.normal(0, 0.1, (len(WIDTHS) * FILTERS, len(langs))), np.zeros(len(langs))
        p["embed"][256] = 0
        return cls(langs, {k: v.astype(np.float32) for k, v in p.items()})

    def features(self, x: np.ndarray, trace: bool = False):
        """Pooled activations of windows x (n x WINDOW, values 0..256); with trace also what training needs."""
        e = self.p["embed"][x]
        flat = e.reshape(len(x), -1)
        pooled, kept = [], []
        for w in WIDTHS:
            n = x.shape[1] - w + 1
            view = np.lib.stride_tricks.as_strided(flat, (len(x), n, w * EMBED), (flat.strides[0], EMBED * flat.strides[1], flat.strides[1]))
            a = view.reshape(-1, w * EMBED) @ self.p[f"conv{w}"]
            a = a.reshape(len(x), n, FILTERS)
            if trace:
                at = a.argmax(axis=1)
                m = np.take_along_axis(a, at[:, None, :], 1)[:, 0] + self.p[f"bias{w}"]
                kept.append((view, at, m))
            else:
                m = a.max(axis=1) + self.p[f"bias{w}"]
            pooled.append(np.maximum(m, 0))
        out = np.concatenate(pooled, 1)
        return (out, kept) if trace else out

    def log_probabilities(self, x: np.ndarray) -> np.ndarray:
        z = self.features(x) @ self.p["out"] + self.p["shift"]
        z -= z.max(axis=1, keepdims=True)
        return z - np.log(np.exp(z).sum(axis=1, keepdims=True))

    def gradients(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        h, kept = self.features(x, True)
        z = h @ self.p["out"] + self.p["shift"]
        z -= z.max(axis=1, keepdims=True)
        q = np.exp(z)
        q /= q.sum(axis=1, keepdims=True)
        loss = float(-np.log(np.maximum(q[np.arange(len(y)), y], 1e-12)).mean())
        q[np.arange(len(y)), y] -= 1
        q /= len(y)
        g = {"out": h.T @ q, "shift": q.sum(axis=0), "embed": np.zeros_like(self.p["embed"])}
        back = q @ self.p["out"].T
        for k, w in enumerate(WIDTHS):
            view, at, m = kept[k]
            d = back[:, k * FILTERS : (k + 1) * FILTERS] * (m > 0)
            inputs = view[np.arange(len(x))[:, None], at]  # n x FILTERS x w*EMBED: the window each maximum came from
            g[f"conv{w}"] = np.einsum("nfe,nf->ef", inputs, d)
            g[f"bias{w}"] = d.sum(axis=0)
            to = (d[:, :, None] * self.p[f"conv{w}"].T[None]).reshape(len(x), FILTERS, w, EMBED)
            where = x[np.arange(len(x))[:, None, None], at[:, :, None] + np.arange(w)]
            np.add.at(g["embed"], where, to)
        g["embed"][256] = 0
        return loss, g


def train(snippets: list[str], langs: list[str], steps: int = STEPS, seed: int = 11) -> ByteNet:
    """Adam on windows cut at random from the snippets, languages drawn evenly."""
    names = sorted(set(langs))
    net = ByteNet.fresh(names)
    if len(names) < 2:
        return net
    rng = np.random.Generator(np.random.PCG64(seed))
    data = [np.frombuffer(s.encode(), np.uint8) for s in snippets]
    by = [[i for i, x in enumerate(langs) if x == name and len(data[i])] for name in names]
    by = [b if b else [0] for b in by]
    first, second = ({k: np.zeros_like(v) for k, v in net.p.items()} for _ in range(2))
    for step in range(1, steps + 1):
        y = rng.integers(0, len(names), BATCH)
        x = np.full((BATCH, WINDOW), 256, np.int64)
        for i, c in enumerate(y):
            d = data[by[c][rng.integers(len(by[c]))]]
            n = int(rng.choice([24, 64, WINDOW]))  # short texts are windows with padding
            at = int(rng.integers(0, max(1, len(d) - n + 1)))
            d = d[at : at + n]
            x[i, : len(d)] = d
        _, g = net.gradients(x, y)
        rate = RATE * min(1.0, 2 * (1 - step / (steps + 1)))
        for k, v in g.items():
            first[k] = 0.9 * first[k] + 0.1 * v
            second[k] = 0.999 * second[k] + 0.001 * v * v
            net.p[k] = (net.p[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    return net


def windows(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All texts cut whole into windows: values, the text of each window, and its number of bytes."""
    counts = np.array([max(1, -(-len(t) // WINDOW)) for t in texts])
    x = np.full(int(counts.sum()) * WINDOW, 256, np.int16)
    begin = np.concatenate(([0], np.cumsum(counts)[:-1]))
    for t, b in zip(texts, begin.tolist()):
        x[b * WINDOW : b * WINDOW + len(t)] = np.frombuffer(t, np.uint8)
    own = np.repeat(np.arange(len(texts)), counts)
    lens = np.array([len(t) for t in texts])
    size = np.minimum(WINDOW, lens[own] - (np.arange(len(own)) - begin[own]) * WINDOW)
    return x.reshape(-1, WINDOW), own, np.maximum(size, 0)


def chosen(labelled: DataFrame, id_col: str, lang_col: str, per_language: int) -> DataFrame:
    """key, lang of per_language rows of each language, those with the smallest hashes of their id.

    Languages are counted first; rows with a hash beyond their language's share, with a margin, are left out before the rest
    is ranked, so that a language with most rows is ranked as fast as a rare one.
    """
    key = labelled.select(F.col(id_col).alias("key"), F.col(lang_col).alias("lang")).filter("lang IS NOT NULL AND key IS NOT NULL")
    key = key.withColumn("h", F.xxhash64("key", F.lit(5)))
    wanted = float(per_language + 8 * per_language**0.5 + 20)
    share = sent(stored(key.groupBy("lang").agg((F.lit(wanted) / F.count("*")).alias("share")), "languages"))
    low = (F.col("h").cast("double") / 2.0**64 + 0.5) <= F.col("share")
    rank = F.row_number().over(W.partitionBy("lang").orderBy("h", "key"))
    return key.join(share, "lang").filter(low).withColumn("r", rank).filter(F.col("r") <= per_language).select("key", "lang")


def learn(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = PER_LANGUAGE) -> ByteNet:
    """Train on per_language rows of each language (the documented bound), on SNIPPETS windows from all over each text.

    Rows without an id, a language or a text teach nothing; without a labelled row there is no language to learn.
    """
    keys = sent(stored(chosen(labelled, id_col, lang_col, per_language).select("key").distinct(), "chosen"))  # per_language of each
    text, length = F.col("text"), F.length("text")
    places = F.transform(F.sequence(F.lit(1), F.lit(SNIPPETS)), lambda k: F.pmod(F.xxhash64("key", k), F.greatest(length - WINDOW + 1, F.lit(1)).cast("long")).cast("int") + 1)
    rows = labelled.select(F.col(id_col).alias("key"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).join(keys, "key", "left_semi").filter("lang IS NOT NULL AND text IS NOT NULL")
    cut = rows.select("key", "lang", F.explode(F.array_distinct(F.transform(F.when(length > WINDOW, places).otherwise(F.array(F.lit(1))), lambda p: F.substring(text, p, F.lit(WINDOW))))).alias("snippet"))
    got = cut.toPandas().sort_values(["key", "lang", "snippet"])
    return train(got["snippet"].tolist(), got["lang"].tolist())


def predict(df: DataFrame, net: ByteNet, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, lang_pred, score (probability of the prediction, 0 to 1).

    Null texts and texts without a letter are `und` with score 0, and so is every text if no language was learnt. One learnt
    language is every other text's. Texts are read whole in windows of fixed length; equal texts get equal results; no other
    column is read; an empty table gives an empty result.
    """
    sent = df.sparkSession.sparkContext.broadcast((net.langs, net.p))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        own = ByteNet(*sent.value)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                lettered = np.array(part.column(2).to_pylist(), bool)
                pred: list[str] = [UNKNOWN] * part.num_rows
                score = np.zeros(part.num_rows)
                if lettered.any() and own.langs:
                    rows = np.flatnonzero(lettered)
                    texts = part.column(1).take(pa.array(rows)).to_pylist()
                    x, of, size = windows(texts)
                    logp = np.concatenate([own.log_probabilities(x[k : k + 512]) for k in range(0, len(x), 512)])
                    total = np.zeros((len(rows), len(own.langs)))
                    for c in range(len(own.langs)):
                        total[:, c] = np.bincount(of, logp[:, c] * size, len(rows))
                    mean = total / np.bincount(of, size, len(rows))[:, None]
                    mean -= mean.max(axis=1, keepdims=True)
                    p = np.exp(mean)
                    p /= p.sum(axis=1, keepdims=True)
                    best = p.argmax(axis=1)
                    score[rows] = np.round(p[np.arange(len(rows)), best], 6)
                    for r, c in zip(rows.tolist(), best.tolist()):
                        pred[r] = own.langs[c]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(pred, pa.string()), pa.array(score)], names=["key", "lang_pred", "score"])

    text = F.coalesce(F.col(text_col), F.lit(""))
    schema = T.StructType([T.StructField("key", df.schema[id_col].dataType), T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    out = df.select(F.col(id_col).alias("key"), F.encode(text, "UTF-8").alias("data"), text.rlike(r"\p{L}").alias("lettered")).mapInArrow(run, schema)
    return out.withColumnRenamed("key", id_col)
