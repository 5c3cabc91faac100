"""Byte-level BPE encoding and decoding with a pair occurrence index.

The words that a partition hasn't met yet are merged together: an index maps every adjacent pair of
symbols to all its positions over all those words, active pairs are applied in ascending rank, and each
merge updates only the lists of the neighbouring pairs. A word costs its own merges, whatever the size of
the merge table, and frequent words come from a bounded cache.
"""

from __future__ import annotations

import heapq
import json
import struct
from collections.abc import Iterable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import types as T

#: The pre-tokenizer's pattern of byte-level vocabularies (a fixed value of the public format).
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Words of a generation of the cache.
CACHE_WORDS = 700_000
CHUNK_CHARS = 2_000_000
OUT_BYTES = 16_000_000


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: visible Latin-1 characters stand for
    themselves, the rest are numbered from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in shown else next(spare)) for b in range(256)]


class Vocabulary:
    """What encoding needs of a tokenizers JSON file: byte ids, ranked merges, token bytes, added tokens."""

    def __init__(self, spec: dict):
        model = spec["model"]
        ids, symbols = model["vocab"], byte_symbols()
        back = {s: b for b, s in enumerate(symbols)}
        self.byte_ids = [ids[s] for s in symbols]
        self.base = max(ids.values()) + 1
        self.merges = {}  # a pair (a, b) is the number a * base + b
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.merges[ids[a] * self.base + ids[b]] = (rank, ids[a + b])
        self.tokens = {i: bytes(back[c] for c in t) for t, i in ids.items()}
        self.added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.tokens.update((i, t.encode()) for t, i in self.added.items())

    @classmethod
    def read(cls, path: str) -> Vocabulary:
        with open(path, encoding="utf-8") as f:
            return cls(json.load(f))


def merge_words(vocab: Vocabulary, words: Iterable[str]) -> dict[str, bytes]:
    """Token ids of each distinct word, packed. All words are merged at once through the occurrence index."""
    import numpy as np

    words = list(words)
    data = [w.encode() for w in words]
    lens = np.array([len(d) for d in data], np.int64)
    n = int(lens.sum()) + len(words)
    owner = np.repeat(np.arange(len(words)), lens)
    symbols = np.full(n, -1, np.int64)  # one after each word, which no pair crosses
    symbols[np.arange(n - len(words)) + owner] = np.array(vocab.byte_ids, np.int64)[np.frombuffer(b"".join(data), np.uint8)]
    merges, base = vocab.merges, vocab.base
    # the index: every adjacent pair that can merge, and all its places in ascending order
    pairs = symbols[:-1] * base + symbols[1:]
    pairs[(symbols[:-1] < 0) | (symbols[1:] < 0)] = -1
    order = np.argsort(pairs, kind="stable")
    found, begin = np.unique(pairs[order], return_index=True)
    order, begin = order.tolist(), [*begin.tolist(), len(pairs)]
    where = {p: order[begin[k] : begin[k + 1]] for k, p in enumerate(found.tolist()) if p in merges}
    active = [(merges[p][0], p) for p in where]
    heapq.heapify(active)
    sym, after, before = symbols.tolist(), list(range(1, n + 1)), list(range(-1, n - 1))
    sym.append(-1)
    while active:
        _, pair = heapq.heappop(active)
        places = where.pop(pair, None)
        if places is None:
            continue
        left, right = divmod(pair, base)
        made = merges[pair][1]
        head = made * base
        places.sort()  # left to right within a word, so that overlapping pairs take the first
        for i in places:
            if sym[i] != left:
                continue
            j = after[i]
            if sym[j] != right:
                continue
            sym[i] = made
            sym[j] = -2
            k = after[j]
            after[i] = k
            before[k] = i
            if (s := sym[k]) >= 0 and (new := head + s) in merges:
                if (old := where.get(new)) is None:
                    where[new] = [i]
                    heapq.heappush(active, (merges[new][0], new))
                else:
                    old.append(i)
            h = before[i]
            if h >= 0 and (s := sym[h]) >= 0 and (new := s * base + made) in merges:
                if (old := where.get(new)) is None:
                    where[new] = [h]
                    heapq.heappush(active, (merges[new][0], new))
                else:
                    old.append(h)
    left_over = np.array(sym[:n], np.int64)
    kept = left_over >= 0
    stops = 4 * np.cumsum(kept)[np.flatnonzero(left_over == -1)] if n else np.zeros(0, np.int64)
    packed = left_over[kept].astype("<u4").tobytes()
    out, at = {}, 0
    for w, to in zip(words, stops.tolist()):
        out[w] = packed[at:to]
        at = to
    return out


class Codec:
    """Encodes texts with a bounded cache of words in two generations: a full one becomes the old one, and words that are met
    again move to the young one. Lives in a Python worker and outlives its tasks."""

    def __init__(self, vocab: Vocabulary):
        import regex

        self.vocab, self.cache, self.old = vocab, {}, {}
        self.pieces = regex.compile(PIECES).findall
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(vocab.added, key=len, reverse=True))) + ")").split if vocab.added else None
        self.special = {t: struct.pack("<I", i) for t, i in vocab.added.items()}

    def split(self, text: str) -> list[tuple[bytes, list[str]]]:
        """Runs of words, each after the packed id of an added token or nothing."""
        if self.cut is None or not any(t in text for t in self.special):
            return [(b"", self.pieces(text))]
        return [(self.special[x], []) if k % 2 else (b"", self.pieces(x)) for k, x in enumerate(self.cut(text))]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        runs = [self.split(t) for t in texts]
        if len(self.cache) > CACHE_WORDS:
            self.old, self.cache = self.cache, {}
        cache, old = self.cache, self.old
        unseen: set[str] = set()
        for own in runs:
            for _, ws in own:
                unseen.update(ws)
        unseen.difference_update(cache)
        if again := unseen & old.keys():
            cache.update(zip(again, map(old.__getitem__, again)))
            unseen -= again
        cache.update(merge_words(self.vocab, unseen))
        get = cache.__getitem__
        return [b"".join([head + b"".join(map(get, ws)) for head, ws in own]) for own in runs]

    def decode(self, ids: bytes) -> str:
        import numpy as np

        return b"".join(map(self.vocab.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


_codecs: dict[str, Codec] = {}

CODED = T.StructType([T.StructField("ids", T.BinaryType()), T.StructField("n_tokens", T.LongType()), T.StructField("decoded", T.StringType())])


def encode_decode(df: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id_col, ids (binary: little-endian unsigned 32-bit), n_tokens and decoded text of every row.

    Null and empty texts give no ids and an empty decoded text; repeated rows are coded alike; other columns
    are left out, so their names can't clash; an empty table gives an empty result. Texts are coded whole,
    in bounded chunks of documents; nothing is shuffled, and a lost task is simply run again.
    """
    sent = df.sparkSession.sparkContext.broadcast(Vocabulary.read(tokenizer))  # as large as the vocabulary file

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        codec = _codecs.get(tokenizer)
        if codec is None:
            codec = _codecs[tokenizer] = Codec(sent.value)
        for batch in batches:
            keys, texts = batch.column(0), batch.column(1)
            at, n = 0, batch.num_rows
            while at < n:
                chunk, size, end = [], 0, at
                while end < n and (not chunk or size < CHUNK_CHARS):
                    chunk.append(texts[end].as_py() or "")
                    size += len(chunk[-1])
                    end += 1
                ids = codec.encode(chunk)
                yield pa.RecordBatch.from_arrays(
                    [keys.slice(at, end - at), pa.array(ids, pa.binary()), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([codec.decode(x) for x in ids], pa.string())],
                    names=["key", "ids", "n_tokens", "decoded"],
                )
                at = end

    schema = T.StructType([T.StructField("key", df.schema[id_col].dataType), *CODED.fields])
    return df.select(df[id_col].alias("key"), df[text_col].alias("text")).mapInArrow(run, schema).withColumnRenamed("key", id_col)
