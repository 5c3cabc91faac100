"""Token-id files: flat unsigned integers beside 64-bit document offsets, read back through memory maps.

Layout of a store (a folder): part-NNNNNN.bin holds the ids of the part's documents one after the other,
uint16 little-endian if every id of the vocabulary fits, else uint32; part-NNNNNN.idx holds n + 1 int64
offsets, counted in ids from the part's start; part-NNNNNN.ids holds the n int64 document ids.
Parts follow each other in ascending document id, and a part's base is the prefix sum of the parts before.
"""

from __future__ import annotations

import os
import uuid
from array import array
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from .common import stored

#: Chunks of a generation of the cache.
CACHE_CHUNKS = 400_000
#: Closing marks; a run of them is one piece.
MARKS = "!\"#$%&()*+,-./:;<=>?@[]^_`{|}~"
BATCH_CHARS = 1_000_000
#: Text that a part holds at most on average; smaller tables make a few parts for each core, of no less than LEAST_BYTES.
PART_BYTES, LEAST_BYTES = 256 << 20, 1 << 20
#: Parts whose ids are summed together before the prefix sum.
BLOCK_PARTS = 1_024
#: Stands for a null id in the files.
NO_ID = -(2**63)

MANIFEST = T.StructType([T.StructField("part", T.LongType()), T.StructField("path", T.StringType()), T.StructField("n_docs", T.LongType()), T.StructField("n_ids", T.LongType()), T.StructField("width", T.IntegerType())])
_encoders: dict[str, tuple] = {}


class _Chunks(dict):
    """Packed ids by chunk, learnt when first asked for. Two generations bound it: a full one becomes the old one, and what is
    asked for again moves to the young one."""

    def __init__(self, encoder: ChunkEncoder, old: dict):
        super().__init__()
        self.encoder, self.old = encoder, old

    def __missing__(self, chunk: str) -> bytes:
        x = self.old.get(chunk)
        if x is None:
            word = chunk.rstrip(MARKS)
            low = word.lower() if word.isalpha() and self.encoder.simple and (word.isascii() or max(word) < "\u0300") else ""
            if not low.isalpha():
                x = self.encoder.library(chunk)
            elif low == chunk:
                x = self.encoder.word(chunk)
            else:
                x = self[low] + self[chunk[len(word) :]]
        self[chunk] = x
        return x


class ChunkEncoder:
    """Ids of texts by the tokenizers library. Texts are cut at spaces and line feeds, where this kind of
    vocabulary (word ends, white space dropped) never joins pieces; distinct chunks are encoded once and
    kept in a bounded cache. A chunk of plain letters and closing marks is two pieces, and its lower-cased
    letters go straight to the library's model; below U+0300 the normalizer does no more than that."""

    def __init__(self, path: str, width: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        from .bpe import byte_symbols

        self.tok, self.code = Tokenizer.from_file(path), "I" if width == "<u4" else "H"
        self.symbols = byte_symbols()
        self.model = self.tok.model.tokenize
        self.simple = self.tok.encode("Ab.", add_special_tokens=False).ids == [t.id for w in ("ab", ".") for t in self.model(w)]
        self.cache = _Chunks(self, {})

    def word(self, low: str) -> bytes:
        shown = low if low.isascii() else "".join([self.symbols[b] for b in low.encode()])
        return array(self.code, [t.id for t in self.model(shown)]).tobytes()

    def library(self, chunk: str) -> bytes:
        return array(self.code, self.tok.encode(chunk, add_special_tokens=False).ids).tobytes() if chunk else b""

    def encode(self, texts: list[str], end: bytes) -> list[bytes]:
        if len(self.cache) > CACHE_CHUNKS:
            self.cache = _Chunks(self, dict(self.cache))
        get = self.cache.__getitem__
        return [b"".join(map(get, t.replace("\n", " ").split(" "))) + end for t in texts]


def _filesystem(path: str):
    """A pyarrow file system and path, local or remote, as the shared folder's address says."""
    from pyarrow import fs

    if path.startswith("file:"):
        return fs.LocalFileSystem(), "/" + path[5:].lstrip("/")
    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)


class _Out:
    """A file that appears whole or not at all: attempts write files of their own, and the last rename wins
    with equal content."""

    def __init__(self, path: str):
        self.store, self.path = _filesystem(path)
        self.tmp = f"{self.path}.{uuid.uuid4().hex}.tmp"
        self.file = self.store.open_output_stream(self.tmp)

    def close(self, data: bytes = b"") -> None:
        self.file.write(data)
        self.file.close()
        self.store.move(self.tmp, self.path)


def write(df: DataFrame, tokenizer: str, folder: str, end_id: int | None = None, id_col: str = "doc_id", text_col: str = "text", wide: bool | None = None) -> DataFrame:
    """Encode every text and write the store; returns the manifest (part, path, n_docs, n_ids, width, base).

    Null and empty texts have no ids but the end id; rows that repeat an id stand next to each other; rows
    with a null id are written first; an empty table writes no part. Ids are whole numbers; others fail the cast. Other
    columns are not read. Parts are ranges of the id, and of a hash of the text where many rows share an id, so that no
    id makes a part large; rows are sorted in their part, encoded and written by one task, which may be run again.
    """
    spark = df.sparkSession
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer)
    wide = tok.get_vocab_size(with_added_tokens=True) > 65_536 if wide is None else wide
    width = "<u4" if wide else "<u2"
    rows = df.select(df[id_col].cast("long").alias("key"), F.coalesce(df[text_col], F.lit("")).alias("text"))
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text").cast("long") + 16), F.lit(0))).first()[0]
    n = max(1, -(-size // PART_BYTES), min(4 * spark.sparkContext.defaultParallelism, -(-size // LEAST_BYTES)))
    spread = rows.withColumn("h", F.xxhash64("text"))
    ranged = spread.repartitionByRange(n, "key", "h").sortWithinPartitions("key", "h", "text").select("key", "text")

    def save(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        enc = _encoders.get((tokenizer, width))
        if enc is None:
            enc = _encoders[tokenizer, width] = ChunkEncoder(tokenizer, width)
        end = b"" if end_id is None else np.array([end_id], width).tobytes()
        each, part = np.dtype(width).itemsize, TaskContext.get().partitionId()
        base, out, lens, docs = f"{folder}/part-{part:06d}", None, [], []
        for b in batches:
            out = out or _Out(base + ".bin")
            at, rows = 0, b.num_rows
            while at < rows:
                chunk, chars, to = [], 0, at
                while to < rows and (not chunk or chars < BATCH_CHARS):
                    chunk.append(b.column(1)[to].as_py())
                    chars += len(chunk[-1])
                    to += 1
                ids = enc.encode(chunk, end)
                out.file.write(b"".join(ids))
                lens += [len(x) // each for x in ids]
                docs += b.column(0).slice(at, to - at).to_pylist()
                at = to
        if docs:
            out.close()
            _Out(base + ".idx").close(np.concatenate(([0], np.cumsum(np.array(lens, np.int64)))).astype("<i8").tobytes())
            _Out(base + ".ids").close(np.array([NO_ID if d is None else d for d in docs], "<i8").tobytes())
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([base]), pa.array([len(lens)], pa.int64()), pa.array([sum(lens)], pa.int64()), pa.array([8 * each], pa.int32())], names=MANIFEST.names)

    _mkdir(spark, folder)
    return _based(stored(ranged.mapInArrow(save, MANIFEST), "manifest"))  # files and manifest are written once


def _based(manifest: DataFrame) -> DataFrame:
    """The manifest with base: the ids of all parts before. Blocks of parts are summed first, so that no task sees all parts."""
    block = F.expr(f"part div {BLOCK_PARTS}")
    sums = manifest.groupBy(block.alias("block")).agg(F.sum("n_ids").alias("n"))
    before = sums.select("block", F.coalesce(F.sum("n").over(W.orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("block_base"))
    own = F.coalesce(F.sum("n_ids").over(W.partitionBy("block").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return manifest.withColumn("block", block).join(F.broadcast(before), "block").withColumn("base", (F.col("block_base") + own).cast("long")).drop("block", "block_base")


def _mkdir(spark: SparkSession, folder: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(p)


def read(manifest: DataFrame) -> DataFrame:
    """doc_id, start (position of its first id in the whole store), n_tokens and ids (binary, little-endian unsigned
    32-bit whatever the files' width, which the manifest names).

    Local parts are memory-mapped, so a document costs its own pages; remote parts are read as one stream.
    """
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("start", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.BinaryType())])

    def load(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        def view(path: str, kind: str):
            store, p = _filesystem(path)
            if type(store).__name__ == "LocalFileSystem":
                return np.memmap(p, kind, "r") if os.path.getsize(p) else np.zeros(0, kind)
            with store.open_input_file(p) as f:
                return np.frombuffer(f.read(), kind)

        for b in batches:
            for path, base, bits in zip(*(b.column(i).to_pylist() for i in range(3))):
                ids, at, docs = view(path + ".bin", f"<u{bits // 8}"), view(path + ".idx", "<i8"), view(path + ".ids", "<i8")
                for lo in range(0, len(docs), 512):
                    hi = min(len(docs), lo + 512)
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array([None if d == NO_ID else int(d) for d in docs[lo:hi]], pa.int64()),
                            pa.array(np.asarray(at[lo:hi]) + base, pa.int64()),
                            pa.array(np.diff(at[lo : hi + 1]), pa.int64()),
                            pa.array([ids[at[k] : at[k + 1]].astype("<u4").tobytes() for k in range(lo, hi)], pa.binary()),
                        ],
                        names=["doc_id", "start", "n_tokens", "ids"],
                    )

    parts = manifest.select("path", "base", "width")
    return parts.repartition(max(1, manifest.count())).mapInArrow(load, schema)  # one part a task
