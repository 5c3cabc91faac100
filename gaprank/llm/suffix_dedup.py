"""Removal of repeated byte strings by deep-shallow suffix sorting.

A byte goes if a string of `width` bytes that covers it also starts in a document with a smaller id. Sorting
all suffixes of all documents would move every text many times, so the work is split by content:

1. Every window of `width` bytes is assigned to one of its short strings, the one with the smallest hash
   (the anchor). Equal windows have equal anchors at equal places, wherever they stand.
2. Anchors are grouped by hash over all documents (once per chunk of documents, so a passage in a third of
   the rows sends one entry per chunk); anchors of one document only are dropped.
3. The suffixes that start in the windows of the other anchors are sorted in the anchor's bucket: equal
   stretches of text are merged first, a multikey quicksort then splits the suffixes by their first bytes (the
   shallow depth), and blind tries order the groups that still share a prefix. Suffixes that agree on `width` bytes end up
   in one leaf, and all but those of the smallest id are removed.
   An anchor of very many stretches (a passage in a third of the texts, with other words around it) would fill its
   bucket: its stretches are cut into windows, which go to buckets by their own hash, one from each chunk.
4. Removed intervals return to their document's chunk, where they are merged and cut out.

Hashes only route: each equality that removes a byte has been compared byte by byte. The one exception is
a text that equals another as a whole, which is found by its 128-bit digest.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of an anchor, of the shallow sorting depth, and of text for a chunk of documents.
ANCHOR = 24
SHALLOW = 16
CHUNK_BYTES = 8_000_000
#: Stretches of an anchor in a chunk from which they are counted, and, over all chunks, from which they are cut into
#: windows; as many chunks make an anchor hot by themselves. The result doesn't depend on either.
BUSY, HOT = 64, 20_000
_BLOCK = 1 << 17
_P = 0x9E3779B97F4A7C15 | 1
_WRAP = (1 << 64) - 1
_LAST = (1 << 63) - 1

WHOLE = -1  # the end of an interval that covers its document
#: A place is a byte of a text; above these bits it names the text among those of one key.
_PLACE = 32
_AT = (1 << _PLACE) - 1


def _byte_values() -> np.ndarray:
    return np.random.Generator(np.random.PCG64(20)).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


_VALUES = _byte_values()


def _power(n: int) -> np.uint64:
    return np.uint64(pow(_P, n, 1 << 64))


def _string_hashes(data: np.ndarray, k: int) -> np.ndarray:
    """A 64-bit hash of each string of k bytes, from those of halves."""
    parts = {1: _VALUES[data]}
    size = 1
    while size * 2 <= k:
        h = parts[size]
        parts[size * 2] = h[: len(h) - size] * _power(size) + h[size:]
        size *= 2
    whole, done = parts[size], size
    for s in sorted(parts, reverse=True):
        while done + s <= k and s < size:
            n = len(data) - done - s + 1
            whole = whole[:n] * _power(s) + parts[s][done : done + n]
            done += s
    mixed = whole * np.uint64(0xD6E8FEB86659FD93)
    return mixed ^ (mixed >> np.uint64(32))


def _window_min(x: np.ndarray, w: int) -> np.ndarray:
    size, m = 1, x
    while size * 2 <= w:
        m = np.minimum(m[: len(m) - size], m[size:])
        size *= 2
    n = len(x) - w + 1
    return np.minimum(m[:n], m[w - size : w - size + n])


class Chunk:
    """The documents of a chunk as one byte array, and the runs of windows that share an anchor."""

    def __init__(self, keys: np.ndarray, texts: pa.Array, width: int, tags: np.ndarray | None = None):
        texts = texts.cast(pa.large_binary())
        offsets = np.frombuffer(texts.buffers()[1], np.int64, len(texts) + 1, texts.offset * 8)
        data = np.frombuffer(texts.buffers()[2], np.uint8) if texts.buffers()[2] is not None else np.zeros(0, np.uint8)
        self.data, self.at = data[offsets[0] : offsets[-1]], offsets - offsets[0]
        self.keys, self.width = keys, width
        self.tags = np.zeros(len(keys), np.int64) if tags is None else tags

    def runs(self, anchor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """For each run: hash of its anchor, the anchor's place, the first window, the number of windows."""
        w, n = self.width, len(self.data)
        out = []
        ends = self.at[1:]
        last = np.full(n, -1, np.int64)  # the last window that starts in the document of a byte
        for a, b in zip(self.at[:-1].tolist(), ends.tolist()):
            if b - a >= w:
                last[a : b - w + 1] = b
        for lo in range(0, max(0, n - w + 1), _BLOCK):
            part = self.data[lo : lo + _BLOCK + w - 1]
            h = _string_hashes(part, anchor)
            order = (h & np.uint64(_WRAP ^ ((1 << 20) - 1))) | np.arange(len(h), dtype=np.uint64)
            best = (_window_min(order, w - anchor + 1) & np.uint64((1 << 20) - 1)).astype(np.int64)
            own = last[lo : lo + len(best)]
            ok = own >= 0
            new = np.empty(len(best), bool)
            new[:1] = True
            new[1:] = (best[1:] != best[:-1]) | (own[1:] != own[:-1])
            first = np.flatnonzero(new & ok)
            if not len(first):
                continue
            stops = np.flatnonzero(new | ~ok)
            k = np.searchsorted(stops, first, "right")
            until = np.append(stops, len(best))[k]
            out.append((h[best[first]], best[first] + lo, first + lo, until - first))
        if not out:
            return np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(3))
        return tuple(np.concatenate(x) for x in zip(*out))

    def doc_of(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.at, place, "right") - 1


def _route(h: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    return ((h >> np.uint64(32)) % np.uint64(buckets)).astype(np.int64), (h & np.uint64(0xFFFFFFFF)).astype(np.uint32)


def _slices(sorted_values: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """Value, start and end of each run of equal values."""
    if len(sorted_values):
        cut = np.flatnonzero(np.diff(sorted_values)) + 1
        for a, b in zip([0, *cut.tolist()], [*cut.tolist(), len(sorted_values)]):
            yield int(sorted_values[a]), a, b


class BlindTrie:
    """Orders byte strings of one length. Inner nodes keep only the offset where their children part; a
    string descends by the bytes at those offsets alone and is compared once, with a leaf it arrives at."""

    __slots__ = ("leaves", "root")

    def __init__(self):
        self.root = None
        self.leaves: list[tuple[bytes, list[int]]] = []

    def add(self, text: bytes, item: int) -> None:
        node = self.root
        if node is None:
            self.root = self._leaf(text, item)
            return
        path = []
        while type(node) is list:  # [offset, {byte: child}]
            path.append(node)
            kids = node[1]
            node = kids.get(text[node[0]])
            if node is None:
                node = next(iter(kids.values()))
        other, items = self.leaves[node]
        if other == text:
            items.append(item)
            return
        at = next(i for i, (x, y) in enumerate(zip(text, other)) if x != y)
        leaf = self._leaf(text, item)
        above, below = None, self.root
        for step in path:
            if step[0] >= at:
                below = step
                break
            above, below = step, step[1].get(other[step[0]])
        if type(below) is list and below[0] == at:
            below[1][text[at]] = leaf
            return
        split = [at, {other[at]: below, text[at]: leaf}]
        if above is None:
            self.root = split
        else:
            above[1][other[above[0]]] = split

    def _leaf(self, text: bytes, item: int) -> int:
        self.leaves.append((text, [item]))
        return len(self.leaves) - 1

    def ordered(self) -> Iterator[list[int]]:
        """The items of each distinct string, strings in ascending order."""
        stack = [] if self.root is None else [self.root]
        while stack:
            node = stack.pop()
            if type(node) is list:
                stack.extend(node[1][b] for b in sorted(node[1], reverse=True))
            else:
                yield self.leaves[node][1]


def _symbols(texts: np.ndarray, row: np.ndarray, start: np.ndarray) -> np.ndarray:
    """The eight bytes from a place on as one number."""
    sym = np.zeros(len(row), np.uint64)
    for i in range(8):
        sym = (sym << np.uint64(8)) | texts[row, start + i]
    return sym


def multikey_quicksort(texts: np.ndarray, row: np.ndarray, start: np.ndarray, group: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes in order of group and their first `depth` bytes, and whether each agrees with the one before it in all of them.

    All open parts are split at once: each by its own pivot, the symbol of its middle suffix, into smaller, equal
    and larger ones; only the equal ones go eight bytes deeper. Parts of one suffix and parts at the depth are closed.
    """
    order = np.argsort(group, kind="stable")
    head = np.concatenate(([True], np.diff(group[order]) != 0)) if len(order) else np.zeros(0, bool)
    deep = np.zeros(len(order), np.int64)  # bytes that a part agrees on, at each of its places
    while True:
        open_ = (deep < depth) & ~(head & np.append(head[1:], True)) if len(order) else np.zeros(0, bool)
        at = np.flatnonzero(open_)
        if not len(at):
            return order, ~head
        first = np.flatnonzero(head[at])
        size = np.diff(np.append(first, len(at)))
        sym = _symbols(texts, row[order[at]], start[order[at]] + deep[at])
        pivot = np.repeat(sym[first + size // 2], size)
        side = (sym > pivot).astype(np.int8) - (sym < pivot) + 1
        part = np.repeat(np.arange(len(first)), size) * 3 + side
        by = np.argsort(part, kind="stable")
        order[at], part = order[at[by]], part[by]
        deep[at] = deep[at[by]] + np.where(part % 3 == 1, 8, 0)
        head[at] = np.concatenate(([True], np.diff(part) != 0))


def deep_shallow_groups(texts: np.ndarray, row: np.ndarray, start: np.ndarray, width: int, group: np.ndarray, shallow: int = SHALLOW) -> Iterator[np.ndarray]:
    """Index arrays of the suffixes that agree on `width` bytes, groups of two or more, in sorted order.

    texts is a matrix of bytes, a suffix starts at texts[row, start]; suffixes of different `group` are never equal.
    """
    live, same = multikey_quicksort(texts, row, start, group, shallow)
    both = same | np.append(same[1:], False) if len(live) else same
    live, same = live[both], same[both]
    rest = width - shallow
    heads = np.flatnonzero(~same)
    for a, b in zip(heads.tolist(), np.append(heads[1:], len(live)).tolist()):
        trie = BlindTrie()
        for k in live[a:b].tolist():
            s = int(start[k]) + shallow
            trie.add(texts[row[k], s : s + rest].tobytes(), k)
        for items in trie.ordered():
            if len(items) > 1:
                yield np.array(items)


def _pack(key, low, lead, count, place, ctx) -> dict:
    return {"key": key, "low": low, "lead": lead, "count": count, "place": place, "ctx": ctx}


def _record(width: int, anchor: int) -> np.dtype:
    """A stretch of text around an anchor: where the anchor stands in it, how many windows start in it."""
    return np.dtype([("low", "<u4"), ("lead", "u1"), ("count", "u1"), ("ctx", f"S{2 * width - anchor}"), ("key", "<i8"), ("place", "<i8"), ("chunk", "<i8")])


def _text_id(rec: np.ndarray) -> np.ndarray:
    """Anchor, lead, count and text of each record as one comparable string."""
    n = rec.dtype.fields["key"][1]
    return np.ascontiguousarray(rec).view(np.uint8).reshape(len(rec), -1)[:, :n].copy().view(f"V{n}").ravel()


def first_pass(c: int, docs: pa.Table, copies: set[tuple[int, bytes]], width: int, anchor: int, buckets: int, least: int) -> Iterator[tuple[int, int, bytes, bytes, bytes]]:
    """(bucket, chunk, anchors, those of them in several documents of the chunk, (anchor, count) of those with `least` stretches)."""
    chunk = _live(docs, copies, width)
    h, place, _, _ = chunk.runs(anchor)
    if not len(h):
        return
    key = chunk.keys[chunk.doc_of(place)]
    order = np.lexsort((key, h))
    h, key = h[order], key[order]
    first = np.concatenate(([True], h[1:] != h[:-1]))
    starts = np.flatnonzero(first)
    many = key[starts] != key[np.append(starts[1:], len(h)) - 1]
    count = np.diff(np.append(starts, len(h))).astype(np.uint32)
    bucket, low = _route(h[starts], buckets)
    order = np.argsort(bucket, kind="stable")
    bucket, low, many, count = bucket[order], low[order], many[order], count[order]
    busy = count >= least
    for b, lo, hi in _slices(bucket):
        own, at = low[lo:hi], busy[lo:hi]
        yield b, c, own.tobytes(), own[many[lo:hi]].tobytes(), np.stack([own[at], count[lo:hi][at]], 1).tobytes()


def shared_anchors(rows: list[tuple[int, bytes, bytes, bytes]], limit: int) -> Iterator[tuple[int, bytes, bytes]]:
    """(chunk, anchors that stand in two documents or more, the hot ones among them), from all chunks of a bucket."""
    low = [np.unique(np.frombuffer(x, np.uint32)) for _, x, _, _ in rows]
    every, chunks = np.unique(np.concatenate(low), return_counts=True)
    twice = np.unique(np.concatenate([every[chunks > 1], *(np.frombuffer(x, np.uint32) for _, _, x, _ in rows)]))
    busy = np.concatenate([np.frombuffer(x, np.uint32).reshape(-1, 2) for _, _, _, x in rows])
    names, at = np.unique(busy[:, 0], return_inverse=True)
    hot = np.union1d(every[chunks >= limit], names[np.bincount(at, busy[:, 1], len(names)) >= limit])
    for (c, _, _, _), own in zip(rows, low):
        if len(hit := np.intersect1d(own, twice, assume_unique=True)):
            yield c, hit.tobytes(), np.intersect1d(hit, hot, assume_unique=True).tobytes()


def _rows(docs: pa.Table, copies: set[tuple[int, bytes]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Key, tag (the rank of its text among those of its key, 0 where a key has one row) and copy mark of each row.

    A key's rows are all in one chunk, so the tags of a text are the same in every pass, whatever the order of rows.
    """
    keys = docs.column("id").to_numpy()
    tags, gone = np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    _, inverse, count = np.unique(keys, return_inverse=True, return_counts=True)
    shared = count[inverse] > 1
    wanted = shared | np.isin(keys, np.array([k for k, _ in copies], np.int64))
    body, digests, by_key = docs.column("body"), {}, {}
    for i in np.flatnonzero(wanted).tolist():
        digests[i] = hashlib.md5(body[i].as_buffer() if body[i].is_valid else b"").digest()
        gone[i] = (int(keys[i]), digests[i]) in copies
        if shared[i]:
            by_key.setdefault(int(keys[i]), set()).add(digests[i])
    rank = {k: {d: r for r, d in enumerate(sorted(ds))} for k, ds in by_key.items()}
    for i in np.flatnonzero(shared).tolist():
        tags[i] = rank[int(keys[i])][digests[i]]
    return keys, tags, gone


def _live(docs: pa.Table, copies: set[tuple[int, bytes]], width: int) -> Chunk:
    keys, tags, gone = _rows(docs, copies)
    if gone.any():
        docs, keys, tags = docs.filter(pa.array(~gone)), keys[~gone], tags[~gone]
    texts = docs.column("body").combine_chunks() if docs.num_rows else pa.array([], pa.string())
    return Chunk(keys, texts, width, tags)


def _names(flagged: dict[int, np.ndarray]) -> np.ndarray:
    """Bucket and anchor of each as one number, ascending."""
    return np.sort(np.concatenate([np.uint64(b) << np.uint64(32) | v.astype(np.uint64) for b, v in flagged.items()])) if flagged else np.zeros(0, np.uint64)


def _among(wanted: np.ndarray, name: np.ndarray) -> np.ndarray:
    return np.append(wanted, 0)[np.searchsorted(wanted, name)] == name if len(wanted) else np.zeros(len(name), bool)


def second_pass(c: int, docs: pa.Table, copies: set[tuple[int, bytes]], flagged: dict[int, np.ndarray], hot: dict[int, np.ndarray], width: int, anchor: int, buckets: int) -> Iterator[tuple[int, int, bytes]]:
    """(bucket, chunk or -1 or -2, bytes): records of shared text for a bucket (-1), windows of hot anchors (-2), or
    intervals known already: of equal stretches in the chunk only the smallest document's need the comparison with other chunks."""
    chunk = _live(docs, copies, width)
    h, place, first, count = chunk.runs(anchor)
    bucket, low = _route(h, buckets)
    name = bucket.astype(np.uint64) << np.uint64(32) | low
    hit = np.flatnonzero(_among(_names(flagged), name))
    if not len(hit):
        return
    longest = 2 * width - anchor
    padded = np.concatenate([chunk.data, np.zeros(longest, np.uint8)])
    done = []
    many = _among(_names(hot), name[hit])
    order = hit[~many][np.argsort(bucket[hit[~many]], kind="stable")]
    for b, lo, hi in _slices(bucket[order]):
        sel = order[lo:hi]
        rec = np.zeros(len(sel), _record(width, anchor))
        rec["low"], rec["lead"], rec["count"], rec["chunk"] = low[sel], place[sel] - first[sel], count[sel], c
        text = padded[first[sel][:, None] + np.arange(longest)]
        text[np.arange(longest) >= (count[sel] + width - 1)[:, None]] = 0
        n = rec.dtype.fields["ctx"][1]
        rec.view(np.uint8).reshape(len(rec), -1)[:, n : n + longest] = text
        doc = chunk.doc_of(first[sel])
        rec["key"], rec["place"] = chunk.keys[doc], first[sel] - chunk.at[doc] + (chunk.tags[doc] << _PLACE)
        keep, gone = _smallest(rec)
        done.append(_intervals(gone, width))
        yield b, -1, keep.tobytes()
    if many.any():
        sel = hit[many]
        at = np.repeat(first[sel], count[sel]) + np.arange(int(count[sel].sum())) - np.repeat(np.cumsum(count[sel]) - count[sel], count[sel])
        win = np.zeros(len(at), _window(width))
        win["text"] = np.ascontiguousarray(padded[at[:, None] + np.arange(width)]).view(f"V{width}").ravel()
        doc = chunk.doc_of(at)
        win["key"], win["place"], win["chunk"] = chunk.keys[doc], at - chunk.at[doc] + (chunk.tags[doc] << _PLACE), c
        keep, gone = _smallest_windows(win)
        done.append(_window_intervals(gone, width))
        to = _string_hashes(np.frombuffer(keep["text"].tobytes(), np.uint8), width)[::width] if len(keep) else np.zeros(0, np.uint64)
        to = ((to >> np.uint64(20)) % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(to, kind="stable")
        for b, lo, hi in _slices(to[order]):
            yield b, -2, keep[order[lo:hi]].tobytes()
    done = np.concatenate(done)
    if len(done):
        yield c % buckets, c, done.tobytes()


def _window(width: int) -> np.dtype:
    return np.dtype([("text", f"V{width}"), ("key", "<i8"), ("place", "<i8"), ("chunk", "<i8")])


def _smallest_windows(win: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The windows of each distinct text that belong to its smallest key; all other windows."""
    _, inverse = np.unique(win["text"], return_inverse=True)
    order = np.lexsort((win["key"], inverse))
    win, inverse = win[order], inverse[order]
    starts = np.flatnonzero(np.concatenate(([True], np.diff(inverse) != 0)))
    least = np.repeat(win["key"][starts], np.diff(np.append(starts, len(win))))
    own = win["key"] == least
    return win[own], win[~own]


def _window_intervals(win: np.ndarray, width: int) -> np.ndarray:
    return np.stack([win["key"], win["place"], win["place"] + width], 1).astype("<i8")


def compare_windows(blobs: list[bytes], width: int) -> dict[int, np.ndarray]:
    """Intervals to remove by chunk, from the windows of hot anchors in a bucket."""
    _, gone = _smallest_windows(np.concatenate([np.frombuffer(x, _window(width)) for x in blobs]))
    return _by_chunk(gone["chunk"], _window_intervals(gone, width))


def _by_chunk(chunk: np.ndarray, spans: np.ndarray) -> dict[int, np.ndarray]:
    order = np.lexsort((spans[:, 1], spans[:, 0], chunk))
    chunk, spans = chunk[order], spans[order]
    return {c: _joined(spans[a:b]) for c, a, b in _slices(chunk)}


def _smallest(rec: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Records of each distinct text that belong to its smallest key, sorted by text; all other records."""
    name = _text_id(rec)
    _, inverse = np.unique(name, return_inverse=True)
    order = np.lexsort((rec["key"], inverse))
    rec, inverse = rec[order], inverse[order]
    starts = np.flatnonzero(np.concatenate(([True], np.diff(inverse) != 0)))
    least = np.repeat(rec["key"][starts], np.diff(np.append(starts, len(rec))))
    own = rec["key"] == least
    return rec[own], rec[~own]


def _intervals(rec: np.ndarray, width: int) -> np.ndarray:
    """(key, start, end) of the whole stretch of each record."""
    return np.stack([rec["key"], rec["place"], rec["place"] + rec["count"] + width - 1], 1).astype("<i8")


def compare(blobs: list[bytes], width: int, anchor: int) -> dict[int, np.ndarray]:
    """Intervals to remove by chunk, from all records of a bucket."""
    rec = np.concatenate([np.frombuffer(x, _record(width, anchor)) for x in blobs])
    keep, gone = _smallest(rec)
    found = [(gone["chunk"], _intervals(gone, width))]
    name = _text_id(keep)
    new = np.concatenate(([True], name[1:] != name[:-1])) if len(keep) else np.zeros(0, bool)
    kind = np.cumsum(new) - 1  # keep is sorted by text, so records of one text are neighbours
    one = keep[new]
    alone = np.concatenate(([True], one["low"][1:] != one["low"][:-1])) if len(one) else np.zeros(0, bool)
    alone &= np.append(alone[1:], True)  # the only text around its anchor
    rows = np.flatnonzero(~alone)
    if len(rows):
        count = one["count"][rows].astype(np.int64)
        row = np.repeat(rows, count)
        start = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        n = one.dtype.fields["ctx"][1]
        texts = np.ascontiguousarray(one).view(np.uint8).reshape(len(one), -1)[:, n : n + 2 * width - anchor]
        group = one["low"][row].astype(np.int64) << 8 | (one["lead"][row].astype(np.int64) - start)
        hit = np.zeros(len(row), bool)
        key = one["key"]
        for items in deep_shallow_groups(texts, row, start, width, group):
            ks = key[row[items]]
            hit[items[ks > ks.min()]] = True
        if hit.any():
            kinds, at = row[hit], start[hit]
            by = np.argsort(kind, kind="stable")  # every place of a text's document
            sizes = np.bincount(kind, minlength=len(one))
            begin = np.cumsum(sizes) - sizes
            reps = sizes[kinds]
            src = keep[by[np.repeat(begin[kinds], reps) + np.arange(reps.sum()) - np.repeat(np.cumsum(reps) - reps, reps)]]
            a = src["place"] + np.repeat(at, reps)
            found.append((src["chunk"], np.stack([src["key"], a, a + width], 1).astype("<i8")))
    return _by_chunk(np.concatenate([x for x, _ in found]), np.concatenate([x for _, x in found]))


def _joined(spans: np.ndarray) -> np.ndarray:
    """Spans sorted by (key, start), with those of one text that touch or overlap made one."""
    if len(spans) < 2:
        return spans
    key, a, b = spans.T
    tag = a >> _PLACE
    other = (key[1:] != key[:-1]) | (tag[1:] != tag[:-1])
    text = np.concatenate(([0], np.cumsum(other))) << _PLACE
    reach = np.maximum.accumulate((b & _AT) + text) - text + (tag << _PLACE)
    new = np.concatenate(([True], other | (a[1:] > reach[:-1])))
    starts = np.flatnonzero(new)
    return np.stack([key[starts], a[starts], reach[np.append(starts[1:], len(spans)) - 1]], 1)


def cut(docs: pa.Table, copies: set[tuple[int, bytes]], spans: np.ndarray, width: int) -> Iterator[tuple[int, int, list, bytes]]:
    """(row, bytes, removed spans, remaining bytes) of each document of a chunk."""
    if len(spans):
        spans = _joined(spans[np.lexsort((spans[:, 1], spans[:, 0]))])
    keys, tags, gone = _rows(docs, copies)
    begins = np.searchsorted(spans[:, 0], keys, "left").tolist()
    ends = np.searchsorted(spans[:, 0], keys, "right").tolist()
    for i, t in enumerate(docs.column("body")):
        data = t.as_buffer().to_pybytes() if t.is_valid else b""
        if gone[i]:
            yield i, len(data), [(0, len(data))], b""
            continue
        own = spans[begins[i] : ends[i], 1:]
        own = (own[own[:, 0] >> _PLACE == tags[i]] & _AT).tolist()
        at, left = 0, []
        for a, b in own:
            left.append(data[at:a])
            at = b
        left.append(data[at:])
        yield i, len(data), own, b"".join(left)


OUT = "key long, n_bytes long, spans array<struct<start: long, stop: long>>, kept binary"


def remove_repeats(df: DataFrame, width: int = 50, id_col: str = "doc_id", text_col: str = "text", anchor: int = ANCHOR, hot: int = HOT, busy: int = BUSY) -> DataFrame:
    """id_col, n_bytes, spans (maximal removed runs of bytes, end excluded) and kept (the remaining bytes).

    Texts are taken as UTF-8; null counts as empty; texts shorter than `width` lose nothing. Rows with one id
    don't remove each other's text (a null id counts as larger than all); equal rows give equal results. Other columns
    are not read. An empty table gives an empty result. A window may start anywhere in a text of any length. Ids are whole
    numbers; others fail the cast. All rows of one id go to one task.
    """
    if not anchor < width <= 150:
        raise ValueError("anchor < width <= 150 is needed")
    key = F.coalesce(df[id_col].cast("long"), F.lit(_LAST))
    base = df.select(key.alias("key"), F.coalesce(df[text_col], F.lit("")).alias("text"))
    size = base.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // CHUNK_BYTES))
    docs = base.select(F.pmod(F.xxhash64("key"), F.lit(n)).alias("part"), F.col("key").alias("id"), F.col("text").alias("body"))

    digests = base.filter(F.octet_length("text") >= width).select("key", F.unhex(F.md5("text")).alias("digest"))
    least = digests.groupBy("digest").agg(F.min("key").alias("least"), F.max("key").alias("most")).filter("least < most").select("digest", "least")
    copies = digests.join(least, "digest").filter("key > least").select(F.pmod(F.xxhash64("key"), F.lit(n)).alias("c"), "key", "digest").distinct()
    known = copies.select("c", F.lit(-1).cast("long").alias("k"), "key", F.col("digest").alias("blob"), F.lit(None).cast("binary").alias("hot"))

    def split(side: pa.Table) -> tuple[set[tuple[int, bytes]], list[tuple[int, bytes, bytes]]]:
        ks, keys, blobs, hot = (side.column(x).to_pylist() for x in ("k", "key", "blob", "hot"))
        return {(y, x) for y, x in zip(keys, blobs) if y is not None}, [(k, x, h) for k, y, x, h in zip(ks, keys, blobs, hot) if y is None]

    def anchors(docs: pa.Table, side: pa.Table) -> pa.Table:
        rows = list(first_pass(docs.column("part")[0].as_py(), docs, split(side)[0], width, anchor, n, busy)) if docs.num_rows else []
        return pa.table({k: pa.array([r[i] for r in rows], t) for i, (k, t) in enumerate((("b", pa.int64()), ("c", pa.int64()), ("low", pa.binary()), ("many", pa.binary()), ("busy", pa.binary())))})

    def shared(rows: pa.Table) -> pa.Table:
        b = rows.column("b")[0].as_py()
        got = list(shared_anchors(list(zip(*(rows.column(x).to_pylist() for x in ("c", "low", "many", "busy")))), hot))
        return pa.table({"c": pa.array([x[0] for x in got], pa.int64()), "k": pa.array([b] * len(got), pa.int64()), "key": pa.nulls(len(got), pa.int64()), "blob": pa.array([x[1] for x in got], pa.binary()), "hot": pa.array([x[2] for x in got], pa.binary())})

    def records(docs: pa.Table, side: pa.Table) -> pa.Table:
        gone, flagged = split(side)
        several, many = ({x[0]: np.frombuffer(x[i], np.uint32) for x in flagged if x[i]} for i in (1, 2))
        rows = list(second_pass(docs.column("part")[0].as_py(), docs, gone, several, many, width, anchor, n)) if docs.num_rows else []
        return pa.table({k: pa.array([r[i] for r in rows], t) for i, (k, t) in enumerate((("b", pa.int64()), ("c", pa.int64()), ("blob", pa.binary())))})

    def sort(rows: pa.Table) -> pa.Table:
        got = [(c, x) for c, x in zip(rows.column("c").to_pylist(), rows.column("blob").to_pylist())]
        out = [(c, x) for c, x in got if c >= 0]
        for kind, work in ((-1, lambda blobs: compare(blobs, width, anchor)), (-2, lambda blobs: compare_windows(blobs, width))):
            if blobs := [x for c, x in got if c == kind]:
                out += [(c, x.tobytes()) for c, x in work(blobs).items()]
        return pa.table({"c": pa.array([c for c, _ in out], pa.int64()), "k": pa.array([0] * len(out), pa.int64()), "key": pa.nulls(len(out), pa.int64()), "blob": pa.array([x for _, x in out], pa.binary()), "hot": pa.nulls(len(out), pa.binary())})

    def finish(docs: pa.Table, side: pa.Table) -> pa.Table:
        gone, blobs = split(side)
        spans = np.concatenate([np.zeros((0, 3), "<i8"), *(np.frombuffer(x, "<i8").reshape(-1, 3) for _, x, _ in blobs)])
        rows = list(cut(docs, gone, spans, width)) if docs.num_rows else []
        return pa.table(
            {
                "key": docs.column("id"),
                "n_bytes": pa.array([r[1] for r in rows], pa.int64()),
                "spans": pa.array([[{"start": a, "stop": b} for a, b in r[2]] for r in rows], pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))),
                "kept": pa.array([r[3] for r in rows], pa.binary()),
            }
        )

    by_chunk = docs.groupBy("part")
    side = "c long, k long, key long, blob binary, hot binary"
    found = by_chunk.cogroup(known.groupBy("c")).applyInArrow(anchors, "b long, c long, low binary, many binary, busy binary")
    flagged = found.groupBy("b").applyInArrow(shared, side).unionByName(known)
    texts = by_chunk.cogroup(flagged.groupBy("c")).applyInArrow(records, "b long, c long, blob binary")
    spans = texts.groupBy("b").applyInArrow(sort, side).unionByName(known)
    out = by_chunk.cogroup(spans.groupBy("c")).applyInArrow(finish, OUT)
    return out.select(F.when(F.col("key") < F.lit(_LAST), F.col("key")).alias(id_col), "n_bytes", "spans", "kept")
