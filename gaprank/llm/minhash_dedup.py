"""Near duplicates: banded MinHash candidates, odd sketches to sift them, exact sets to confirm them.

An odd sketch folds a document's MinHash samples into a parity bitmap. The population count of the XOR of
two sketches estimates how many samples differ, most precisely where the similarity is high, so a candidate
pair costs a few machine words before any shingle is looked at.

Plan. Documents with equal shingle sets form a class, and only class representatives are compared. A bucket
of a band doesn't list its pairs: (1) each member is compared with one member of the bucket, and what the
exact sets confirm is merged into components; (2) buckets that hold several components still are compared across
components by sketch, in blocks, and the documents that may link across form clusters; (3) a cluster is compared by
its exact sets, again in blocks: pairs that share a band, and no others that happen to stand in the same cluster. Tasks pass on
links that join something only, never pairs, so what leaves a task is no more than its rows, and no link between components
that meet in a bucket is left out, however large the bucket is and however it is parted.

"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import stored

#: Defaults: five words, similarity of 0.8 or more; 32 bands of 4 rows miss a pair at 0.8 once in 2e7.
SHINGLE, PERCENT, BANDS, ROWS = 5, 80, 32, 4
#: MinHash samples folded into a sketch, and its 64-bit words.
SAMPLES, SKETCH_WORDS = 384, 16
#: Standard errors of the sketch's estimate that a candidate may fall below the threshold.
MARGIN = 5.0
CACHE_WORDS = 400_000
#: Rows, and shingles, of a group that one task compares with as many others.
BLOCK, BLOCK_SHINGLES = 1_024, 500_000
#: Members beyond which a bucket is parted by rare shingles, where that makes less work; results don't depend on it.
HOT = 8 * BLOCK
#: Ids that may be broadcast instead of shuffling the texts (8 bytes each).
BROADCAST_IDS = 400_000

SIGNED = "key long, n_shingles long, digest binary, bands array<long>, sketch array<long>"


class Shingler:
    """Sets of word shingles as sorted 64-bit hashes. Words are cut at ASCII white space, A-Z lower-cased."""

    def __init__(self, size: int):
        import numpy as np
        import xxhash

        class Cache(dict):
            def __missing__(self, w, h=xxhash.xxh64_intdigest):
                x = self[w] = h(w)
                return x

        self.size, self.words, self.np = size, Cache(), np

    def __call__(self, text: str | None):
        np = self.np
        words = (text or "").encode().lower().split()
        if not words:
            return np.zeros(0, np.uint64)
        if len(self.words) > CACHE_WORDS:
            self.words.clear()
        h = np.fromiter(map(self.words.__getitem__, words), np.uint64, len(words))
        k = min(self.size, len(words))
        n = len(h) - k + 1
        x = np.full(n, 0x9E3779B97F4A7C15 * k & (1 << 64) - 1, np.uint64)
        for i in range(k):
            x = (x ^ h[i : i + n]) * np.uint64(0xD6E8FEB86659FD93)
            x ^= x >> np.uint64(32)
        return np.unique(x)


class Signer:
    """MinHash samples of a set, the bands of the first of them, and the odd sketch of all."""

    def __init__(self, bands: int, rows: int, samples: int, sketch_words: int):
        import numpy as np

        rng = np.random.Generator(np.random.PCG64(7))
        self.np, self.bands, self.rows, self.words = np, bands, rows, sketch_words
        samples = max(samples, bands * rows)
        self.mul = rng.integers(0, 1 << 63, samples, dtype=np.uint64)[:, None] * np.uint64(2) + np.uint64(1)
        self.salt = rng.integers(0, 1 << 63, bands, dtype=np.uint64)
        self.own = rng.integers(0, 1 << 63, samples, dtype=np.uint64)

    def __call__(self, x):
        np = self.np
        low = np.full(len(self.mul), (1 << 64) - 1, np.uint64)
        for at in range(0, len(x), 256):
            np.minimum(low, (self.mul * x[at : at + 256]).min(axis=1), out=low)
        low >>= np.uint64(16)  # 48 bits: enough to tell samples apart
        band = self.salt.copy()
        for r in range(self.rows):
            band = (band ^ low[r * self.bands : (r + 1) * self.bands]) * np.uint64(0xD6E8FEB86659FD93)
            band ^= band >> np.uint64(29)
        bit = ((low ^ self.own) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)) % np.uint64(64 * self.words)
        odd = np.bincount(bit.astype(np.int64), minlength=64 * self.words) & 1
        return band.view(np.int64), np.packbits(odd.astype(np.uint8)).view(np.int64)


def signatures(df: DataFrame, shingle: int, bands: int, rows: int, id_col: str, text_col: str) -> DataFrame:
    """key, n_shingles, digest of the set, band hashes and odd sketch; the last three null for empty sets."""

    def run(batches: Iterator) -> Iterator:
        import hashlib

        import numpy as np
        import pyarrow as pa

        shingles, sign = Shingler(shingle), Signer(bands, rows, SAMPLES, SKETCH_WORDS)
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                part = b.slice(at, 2048)
                n, digest, band, sketch = [], [], [], []
                for t in part.column(1):
                    x = shingles(t.as_py())
                    n.append(len(x))
                    if len(x):
                        digest.append(hashlib.blake2b(x.tobytes(), digest_size=16).digest())
                        p, q = sign(x)
                        band.append(p)
                        sketch.append(q)
                    else:
                        digest.append(None)
                        band.append(None)
                        sketch.append(None)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(band, pa.list_(pa.int64())), pa.array(sketch, pa.list_(pa.int64()))],
                    names=["key", "n_shingles", "digest", "bands", "sketch"],
                )

    return df.select(df[id_col].cast("long").alias("key"), df[text_col].alias("text")).mapInArrow(run, SIGNED)


def shingle_sets(df: DataFrame, shingle: int) -> DataFrame:
    """key, set (sorted 64-bit hashes) of a table of key and text."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        shingles = Shingler(shingle)
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([shingles(t.as_py()).view(np.int64) for t in part.column(1)], pa.list_(pa.int64()))], names=["key", "set"])

    return df.mapInArrow(run, "key long, set array<long>")


def differing_bits(a: Column, b: Column, words: int = SKETCH_WORDS) -> Column:
    return sum((F.bit_count(a[i].bitwiseXOR(b[i])) for i in range(1, words)), F.bit_count(a[0].bitwiseXOR(b[0])))


def most_differing_bits(percent: int, samples: int, words: int = SKETCH_WORDS, margin: float = MARGIN) -> int:
    """Bits of XOR up to which a pair may still reach the threshold: their mean at the threshold, by the estimate
    1 + n / (4 k) ln(1 - 2 bits / n), and `margin` standard errors."""
    import math

    j, n, k = percent / 100, 64 * words, samples
    differ = 2 * k * (1 - j)
    mean = n / 2 * (1 - math.exp(-2 * differ / n))
    by_samples = 2 * k * math.exp(-2 * differ / n) * math.sqrt(j * (1 - j) / k)
    by_meetings = math.sqrt(2 * differ * differ / n)  # two differing samples on one bit cancel
    return math.ceil(mean + margin * math.hypot(by_samples, by_meetings))


def components(edges: DataFrame) -> DataFrame:
    """node, component (its smallest node) of a graph of edges (two columns), by alternating star contractions.

    Each round joins every node with the least of its neighbours; the work per round is linear in the edges,
    also at a node with very many neighbours. Nodes without an edge are not returned.
    """
    now = stored(edges.toDF("u", "v").filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    mark = _mark(now)
    while mark[0]:
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
        large = both.join(least, both.u == least.w).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = stored(large, "large-star")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        now = stored(small, "small-star")
        if (new := _mark(now)) == mark:
            break
        mark = new
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first())


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets reach the threshold."""
    left = sets.select(F.col("key").alias("a"), F.col("set").alias("set_a"))
    right = sets.select(F.col("key").alias("b"), F.col("set").alias("set_b"))
    both = pairs.join(left, "a").join(right, "b").withColumn("inter", F.size(F.array_intersect("set_a", "set_b")).cast("long"))
    return both.filter((100 + percent) * F.col("inter") >= percent * (F.size("set_a") + F.size("set_b")).cast("long")).select("a", "b")


def near_duplicates(
    df: DataFrame, shingle: int = SHINGLE, percent: int = PERCENT, bands: int = BANDS, rows: int = ROWS, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """id_col, n_shingles, component_id (smallest id that links reach, its own included), kept.

    Two documents are linked if 100 * intersection >= percent * union of their sets of `shingle`-word
    shingles; a text of fewer words is one shingle; null, empty and blank texts link with nothing. Rows that
    share an id count as one document, each with its own n_shingles; rows without an id link with nothing, have no component
    and are kept. Ids are whole numbers; others fail the cast. Long texts
    are taken whole, other columns are not read, an empty table gives an empty result.
    """
    sig = stored(signatures(df, shingle, bands, rows, id_col, text_col), "signatures")
    real = sig.filter("digest IS NOT NULL AND key IS NOT NULL")
    classes = real.groupBy("digest").agg(F.min("key").alias("rep"))
    own = classes.select(F.col("rep").alias("key"), "digest")
    reps = stored(real.join(own, ["key", "digest"], "left_semi").select("key", "n_shingles", "bands", "sketch"), "representatives")

    banded = reps.select("key", F.explode("bands").alias("bucket"))
    shared = banded.groupBy("bucket").agg(F.min("key").alias("lead"), F.max("key").alias("last")).filter("lead < last").select("bucket", "lead")
    met = stored(banded.join(shared, "bucket").distinct(), "buckets")  # buckets of two and more: (bucket, key, lead)
    sets = stored(shingle_sets(_texts_of(df, met.select("key").distinct(), id_col, text_col), shingle), "sets")
    most = most_differing_bits(percent, max(SAMPLES, bands * rows))

    pairs = met.filter("key > lead").select(F.col("key").alias("a"), F.col("lead").alias("b")).distinct()
    known = stored(components(_confirmed(_sifted(pairs, reps, most, percent), sets, percent)), "components")
    mixed = _parted(_mixed(met, known), sets, percent).join(reps.select("key", "sketch"), "key")
    likely = stored(_blocks(mixed, "bucket", F.count("*") / BLOCK).mapInArrow(_likely(most), "u long, v long"), "likely")
    clusters = components(likely).toDF("key", "cluster")
    full = clusters.join(reps.select("key", "sketch", "bands", "n_shingles"), "key").join(known.toDF("key", "component"), "key", "left").join(sets, "key")
    full = full.select("cluster", "key", F.coalesce("component", "key").alias("component"), "sketch", "bands", "set", "n_shingles")
    size = F.greatest(F.count("*") / BLOCK, F.sum("n_shingles") / BLOCK_SHINGLES)
    links = _blocks(full, "cluster", size).mapInArrow(_links(most, percent), "u long, v long")
    last = stored(components(stored(links, "links").union(known)), "classes")

    found = classes.join(last, classes.rep == last.node, "left").select("digest", F.coalesce("component", "rep").alias("component"))
    out = sig.select("key", "n_shingles", "digest").join(found, "digest", "left")
    by_id = F.when(F.col("key").isNotNull(), F.coalesce("component", "key"))
    return out.select(F.col("key").alias(id_col), "n_shingles", by_id.alias("component_id"), F.coalesce(F.col("key") == by_id, F.lit(True)).alias("kept"))


def _mixed(met: DataFrame, known: DataFrame) -> DataFrame:
    """bucket, key, component: members of the buckets that hold several components."""
    tagged = met.join(known.withColumnRenamed("node", "key"), "key", "left").select("bucket", "key", F.coalesce("component", "key").alias("component"))
    odd = tagged.groupBy("bucket").agg(F.min("component").alias("p"), F.max("component").alias("q")).filter("p < q").select("bucket")
    return stored(tagged.join(odd, "bucket", "left_semi"), "mixed")


def _parted(mixed: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """mixed, with each bucket of more than HOT members parted by shingles, if its pairs then are less than half as many. No
    link is lost: sets that reach the threshold share one of the n - ceil(percent * n / 100) + 1 shingles of each that
    fewest members of the bucket hold, so parts and whole buckets give the same components."""
    sizes = stored(mixed.groupBy("bucket").agg(F.count("*").alias("s")).filter(F.col("s") > HOT), "hot")
    if sizes.isEmpty():
        return mixed
    hot = mixed.join(F.broadcast(sizes.select("bucket")), "bucket", "left_semi").join(sets, "key")
    held = stored(hot.select("bucket", "key", "component", F.size("set").cast("long").alias("size"), F.explode("set").alias("shingle")), "hot-shingles")
    common = held.groupBy("bucket", "shingle").agg(F.count("*").alias("holders")).filter("holders > 1")
    first = F.row_number().over(W.partitionBy("bucket", "key").orderBy(F.coalesce("holders", F.lit(1)), "shingle"))
    prefix = held.join(common, ["bucket", "shingle"], "left").withColumn("at", first).filter(F.col("at") <= F.col("size") - F.expr(f"({percent} * size + 99) div 100") + 1)
    split = stored(prefix.select("bucket", F.xxhash64("bucket", "shingle").alias("part"), "key", "component").distinct(), "by-shingles")
    parts = stored(split.groupBy("bucket", "part").agg(F.count("*").alias("n"), F.min("component").alias("p"), F.max("component").alias("q")).filter("p < q").select("bucket", "part", "n"), "parts")
    work = parts.groupBy("bucket").agg(F.sum(F.col("n").cast("double") * F.col("n")).alias("w"))
    paid = stored(sizes.join(work, "bucket", "left").filter(2 * F.coalesce("w", F.lit(0.0)) < F.col("s").cast("double") * F.col("s")).select("bucket"), "paid")
    whole = mixed.join(paid, "bucket", "left_anti")
    chosen = split.join(paid, "bucket", "left_semi").join(parts, ["bucket", "part"], "left_semi")
    return whole.select("bucket", "key", "component").unionByName(chosen.select(F.col("part").alias("bucket"), "key", "component"))


def _blocks(rows: DataFrame, group: str, size: Column) -> DataFrame:
    """Rows dealt and sorted by group and pair of blocks (p <= q), so that any two rows of a group meet once,
    in a share of it that doesn't grow: a group of `size` s has ceil(s) blocks, and a row goes to so many pairs."""
    sizes = rows.groupBy(group).agg(F.ceil(size).cast("long").alias("blocks"))
    own = rows.join(sizes, group).withColumn("own", F.pmod(F.xxhash64("key"), "blocks"))
    dealt = own.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))).withColumn("p", F.least("own", "other")).withColumn("q", F.greatest("own", "other"))
    dealt = dealt.drop("other", "blocks").repartition(group, "p", "q")
    names = [group, "p", "q", "own"]
    return dealt.select(*names, *(c for c in rows.columns if c != group)).sortWithinPartitions(group, "p", "q", "key")


def _groups(batches: Iterator) -> Iterator:
    """Tables of the rows that share the first three columns, from sorted batches."""
    import numpy as np
    import pyarrow as pa

    held: list = []
    name = None
    for b in batches:
        if not b.num_rows:
            continue
        keys = np.stack([b.column(i).to_numpy() for i in range(3)], 1)
        cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), b.num_rows]
        for lo, hi in zip(cuts, cuts[1:]):
            now = tuple(keys[lo].tolist())
            if now != name and held:
                yield pa.Table.from_batches(held)
                held = []
            name = now
            held.append(b.slice(lo, hi - lo))
    if held:
        yield pa.Table.from_batches(held)


def _rows_of(t, name: str):
    """A list column of equal lengths as a matrix."""
    return t.column(name).combine_chunks().flatten().to_numpy().reshape(t.num_rows, -1)


class Forest:
    """Disjoint sets of integers; join says whether two sets became one."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def find(self, x: int) -> int:
        while (y := self.up.get(x, x)) != x:
            self.up[x] = self.up.get(y, y)
            x = y
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)
        return a != b


def _near(sketch, component, own, p: int, q: int, most: int) -> Iterator:
    """For each row: the later rows of another component, in the other block if p < q, with a near sketch."""
    import numpy as np

    for i in range(len(sketch) - 1):
        j = np.flatnonzero((component[i + 1 :] != component[i]) & ((own[i + 1 :] != own[i]) if p < q else True)) + i + 1
        if len(j):
            j = j[np.bitwise_count((sketch[j] ^ sketch[i]).view(np.uint64)).sum(axis=1) <= most]
            if len(j):
                yield i, j


def _likely(most: int):
    """Links that join, within a bucket, documents of different components with near sketches: a forest, so no more than rows."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for t in _groups(batches):
            key, component, own = (t.column(c).to_numpy() for c in ("key", "component", "own"))
            made, forest = [], Forest()
            for i, js in _near(_rows_of(t, "sketch"), component, own, t.column("p")[0].as_py(), t.column("q")[0].as_py(), most):
                made += [(int(key[i]), int(key[j])) for j in js.tolist() if forest.join(i, j)]
            if made:
                yield pa.RecordBatch.from_arrays([pa.array([m[k] for m in made], pa.int64()) for k in (0, 1)], names=["u", "v"])

    return run


def _links(most: int, percent: int):
    """Links between components that the exact sets confirm, of pairs with a band in common: those that join components not
    joined so far in the group. Pairs without one would depend on what else is in their cluster."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for t in _groups(batches):
            key, component, own = (t.column(c).to_numpy() for c in ("key", "component", "own"))
            col = t.column("set").combine_chunks()
            items, at = col.flatten().to_numpy(), np.concatenate(([0], np.cumsum(col.value_lengths().to_numpy())))
            size = np.diff(at)
            owner = np.repeat(np.arange(len(size)), size)
            order = np.argsort(items, kind="stable")
            items_sorted, owner = items[order], owner[order]
            made, forest, bands = [], Forest(), _rows_of(t, "bands")
            for i, js in _near(_rows_of(t, "sketch"), component, own, t.column("p")[0].as_py(), t.column("q")[0].as_py(), most):
                ci = int(component[i])
                js = js[(bands[js] == bands[i]).any(axis=1)]
                js = [j for j in js.tolist() if forest.find(int(component[j])) != forest.find(ci)]
                if not js:
                    continue
                mine = items[at[i] : at[i + 1]]
                lo, hi = np.searchsorted(items_sorted, mine, "left"), np.searchsorted(items_sorted, mine, "right")
                n = hi - lo
                spots = np.repeat(lo - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
                both = np.bincount(owner[spots], minlength=len(size))  # shared shingles with every row of the group
                for j in js:
                    if 100 * int(both[j]) >= percent * int(size[i] + size[j] - both[j]) and forest.join(ci, int(component[j])):
                        made.append((int(key[i]), int(key[j])))
            if made:
                yield pa.RecordBatch.from_arrays([pa.array([m[k] for m in made], pa.int64()) for k in (0, 1)], names=["u", "v"])

    return run


def _may_reach(a: str, b: str, percent: int) -> Column:
    """Sets of such sizes can reach the threshold."""
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def _sifted(pairs: DataFrame, reps: DataFrame, most: int, percent: int) -> DataFrame:
    """Pairs whose sizes allow the threshold and whose odd sketches differ in few enough bits."""
    a = reps.select(F.col("key").alias("a"), F.col("sketch").alias("sa"), F.col("n_shingles").alias("na"))
    b = reps.select(F.col("key").alias("b"), F.col("sketch").alias("sb"), F.col("n_shingles").alias("nb"))
    both = pairs.join(a, "a").join(b, "b").filter(_may_reach("na", "nb", percent) & (differing_bits(F.col("sa"), F.col("sb")) <= most))
    return stored(both.select("a", "b").distinct(), "sifted")


def _texts_of(df: DataFrame, keys: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """key and text of the given ids. A count decides whether the ids are broadcast or the texts shuffled."""
    docs = df.select(df[id_col].cast("long").alias("key"), df[text_col].alias("text"))
    keys = stored(keys, "wanted")
    few = keys.count() <= BROADCAST_IDS
    return docs.join(F.broadcast(keys) if few else keys, "key", "left_semi")
