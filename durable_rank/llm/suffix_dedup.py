"""Removal of repeated byte strings by distributed suffix sorting with a difference cover.

A byte goes if a string of `length` bytes that covers it also starts in a document with a smaller id. Three passes over blocks of
whole documents:

1. Every window of `length` bytes is represented by the smallest hash of the 16-byte strings in it (leftmost among equals), which depends on
   the window's content alone, so equal windows share it. Blocks send their distinct hashes to buckets, and learn which occur in
   two documents. A window whose hash doesn't can't be repeated.
2. Runs of windows that share a flagged hash are cut out with the text they span; each block sends its distinct pieces
   with their smallest document to the hash's bucket, so that equal windows meet. The bucket joins its distinct pieces to
   one text and sorts its suffixes by the difference cover of period three: sampled triples are sorted and named, the names are sorted recursively,
   the other suffixes are merged in. Pieces that are alone with their hash are left out, as nothing can equal their windows. Neighbours are compared over `length` bytes; the group's smallest document goes back for every window.
3. Blocks remove what windows with a smaller document cover.

The recursion stops once names span `length` bytes, as no more is compared. Pieces are pre-aggregated by block, so that a
passage in very many documents sends one row a block. The number of buckets follows the amount of text, and a bucket is sorted in parts, so
that memory stays bounded.

Cases: null and empty texts lose nothing; texts shorter than `length` lose nothing; a document's repeats of itself stay; rows with equal
ids don't remove each other; a row without id loses nothing and removes nothing; extra columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import documents, small_batches, text_bytes, written

LENGTH, GRAM = 50, 16
BLOCK_BYTES = 4 << 20
BUCKET_BYTES = 16 << 20
SUBS = 16
PART_BYTES = 256 << 10
NEVER = np.iinfo(np.int64).max
NO_ID = np.iinfo(np.int64).min
SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


# ---- suffix sorting


def prefix_order(text: np.ndarray, depth: int) -> np.ndarray:
    """Start positions of all suffixes, ordered by (at least) their first depth symbols; the end counts as zeros."""
    n = len(text)
    order = _cover_sort(np.concatenate([text.astype(np.int64), np.zeros(3 * depth, np.int64)]), 1, depth)
    return order[order < n]


def _packed(*columns: np.ndarray) -> np.ndarray:
    """Columns of small non-negative numbers as one sortable key; renamed by rank where they don't fit 63 bits."""
    key = columns[0].astype(np.int64)
    room = int(key.max(initial=0)) + 1
    for c in columns[1:]:
        wide = int(c.max(initial=0)) + 1
        if room * wide >= 2**63:
            _, key = np.unique(key, return_inverse=True)
            room = int(key.max(initial=0)) + 1
        key = key * wide + c
        room *= wide
    return key


def _cover_sort(s: np.ndarray, span: int, depth: int) -> np.ndarray:
    """span: how many bytes one symbol stands for."""
    n = len(s)
    if n < 8:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), np.int64)
    one, two = np.arange(1, n, 3), np.arange(2, n, 3)
    sample = np.concatenate([one, two])
    long = np.concatenate([s, np.zeros(4, np.int64)])
    key = _packed(long[sample], long[sample + 1], long[sample + 2])
    order = np.argsort(key)
    new = np.empty(len(order), np.int64)
    new[0], new[1:] = 1, key[order[1:]] != key[order[:-1]]
    name = np.empty_like(new)
    name[order] = np.cumsum(new)
    if name.max() < len(sample) and 3 * span < depth:
        order = _cover_sort(name, 3 * span, depth)
        name[order] = np.arange(1, len(order) + 1)
    rank = np.zeros(n + 4, np.int64)
    rank[sample] = name
    zero = np.arange(0, n, 3)
    wide = int(rank.max()) + 1
    first = lambda i: long[i] * wide + rank[i + 1]
    key0 = first(zero) if int(s.max()) * wide < 2**62 else _packed(long[zero], rank[zero + 1])
    zero = zero[np.argsort(key0)]
    sampled = sample[order]
    ones, twos = sampled[sampled % 3 == 1], sampled[sampled % 3 == 2]
    keys = _packed(*(np.concatenate([x[zero], x[ones]]) for x in (long, rank[1:])))
    before = np.searchsorted(keys[len(zero) :], keys[: len(zero)])
    keys = _packed(*(np.concatenate([x[zero], x[twos]]) for x in (long, long[1:], rank[2:])))
    before += np.searchsorted(keys[len(zero) :], keys[: len(zero)])
    # names stop at depth, so suffixes alike that far may stand in either order; the others' counts never fall
    before = np.maximum.accumulate(before)
    out = np.empty(n, np.int64)
    place = before + np.arange(len(zero))
    out[place] = zero
    rest = np.ones(n, bool)
    rest[place] = False
    out[rest] = sampled
    return out


def equal_windows(text: np.ndarray, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """The starts in suffix order, and the number of the group of equal windows that each is in."""
    valid = np.zeros(len(text), bool)
    valid[starts] = True
    order = prefix_order(text, length)
    order = order[valid[order]]
    raw = text.tobytes() + bytes(8)
    word = np.ndarray((len(text),), "<u8", raw, 0, (1,))
    same = np.arange(1, len(order))
    for at in [*range(0, length - 7, 8), *([length - 8] if length % 8 else [])]:
        same = same[word[order[same] + at] == word[order[same - 1] + at]]
    new = np.ones(len(order), np.int64)
    new[same] = 0
    return order, np.cumsum(new) - 1


# ---- windows and their hashes


def _slide(x: np.ndarray, width: int, pick) -> np.ndarray:
    n = 1
    while 2 * n <= width:
        x, n = pick(x[:-n], x[n:]), 2 * n
    return pick(x[: len(x) - (width - n)], x[width - n :]) if width > n else x


def _mixed(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def gram_hashes(b: np.ndarray) -> np.ndarray:
    """A hash, never 0, of every GRAM bytes."""
    h, step = b.astype(np.uint32) + np.uint32(1), 1
    while step < GRAM:
        h = h[:-step] * np.uint32(pow(0x9E3779B1, step, 1 << 32)) + h[step:]
        step *= 2
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x2C1B3C6D)
    h ^= h >> np.uint32(13)
    return h | np.uint32(1)


class Part:
    """Some whole documents of a block, end to end: least hashes of all windows, and the places that hold one."""

    def __init__(self, raw: bytes, sizes: list[int], length: int):
        self.raw, b = raw, np.frombuffer(raw, np.uint8)
        self.ends = np.cumsum(sizes)
        n, self.width = len(b), length - GRAM + 1
        self.windows = max(0, n - length + 1)
        if not self.windows:
            self.places = self.keys = np.zeros(0, np.int64)
            return
        h = gram_hashes(b)
        self.least = _slide(h, self.width, np.minimum)[: self.windows]
        # windows over the end of a document don't count
        valid = np.ones(self.windows + length, bool)
        for e in self.ends.tolist():
            valid[max(0, e - length + 1) : e] = False
        self.valid = valid[: self.windows]
        bare = np.zeros(self.width - 1, np.uint32)
        reach = _slide(np.concatenate([bare, np.where(self.valid, self.least, 0).astype(np.uint32), bare]), self.width, np.maximum)
        self.hash = h
        self.places = np.flatnonzero(reach[: len(h)] == h[: len(reach)])
        word = np.ndarray((n - 7,), "<u8", raw, 0, (1,))
        self.keys = _mixed(_mixed(word[self.places]) + word[self.places + 8] * np.uint64(0x9E3779B97F4A7C15))

    def runs(self, flagged: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """First and last window of each run that a flagged place represents, and the number of that place."""
        if not self.windows or not flagged.any():
            return (np.zeros(0, np.int64),) * 3
        held = np.zeros(len(self.hash) + 1, np.int64)
        held[self.places + 1] = 1
        at = np.cumsum(held)[: self.windows]  # the first place at or after each window's start
        near = np.zeros(self.windows + self.width, np.int32)
        hot = self.places[flagged]
        np.add.at(near, np.maximum(hot - self.width + 1, 0), 1)
        np.add.at(near, np.minimum(hot + 1, self.windows), -1)
        w = np.flatnonzero(self.valid & (np.cumsum(near)[: self.windows] > 0))
        at, todo = at[w], np.arange(len(w))
        value = self.hash[self.places]
        while len(todo := todo[value[at[todo]] != self.least[w[todo]]]):
            at[todo] += 1
        keep = flagged[at]
        w, at = w[keep], at[keep]
        if not len(w):
            return (np.zeros(0, np.int64),) * 3
        cut = np.flatnonzero((at[1:] != at[:-1]) | (w[1:] != w[:-1] + 1)) + 1
        return w[np.concatenate([[0], cut])], w[np.concatenate([cut - 1, [len(w) - 1]])], at[np.concatenate([[0], cut])]


def parts_of(raw: bytes, sizes: list[int], length: int) -> Iterator[tuple[int, Part]]:
    """(number of its first document, part) of a block."""
    first, begin, end = 0, 0, 0
    for i, n in enumerate(sizes):
        end += n
        if end - begin >= PART_BYTES or i == len(sizes) - 1:
            yield first, Part(raw[begin:end], sizes[first : i + 1], length)
            first, begin = i + 1, end


# ---- blocks


def packed(raw: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(raw)


def unpacked(raw: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(raw)


def numbers(x: np.ndarray, kind: str) -> bytes:
    return packed(x.astype(kind).tobytes())


def read_numbers(raw: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(unpacked(raw), kind)


def make_blocks(docs: DataFrame, most: int) -> DataFrame:
    """Blocks of whole documents: block, n_bytes, ids, sizes, texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base, n = TaskContext.get().partitionId() << 33, 0
        ids, texts, size = [], [], 0

        def block():
            sizes = np.array([len(t) for t in texts], np.int64)
            known = np.array([NO_ID if i is None else i for i in ids], np.int64)
            return pa.RecordBatch.from_arrays([pa.array([base + n]), pa.array([size]), pa.array([numbers(known, "<i8")]), pa.array([numbers(sizes, "<i8")]), pa.array([packed(b"".join(texts))])], ["block", "n_bytes", "ids", "sizes", "texts"])

        for batch in small_batches(batches):
            for i, t in zip(batch.column("doc_id").to_pylist(), text_bytes(batch), strict=True):
                ids.append(i)
                texts.append(t)
                size += len(t)
                if size >= most:
                    yield block()
                    n, ids, texts, size = n + 1, [], [], 0
        if ids:
            yield block()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "block long, n_bytes long, ids binary, sizes binary, texts binary")


def block_parts(row: dict, length: int) -> tuple[np.ndarray, list[int], list[tuple[int, Part]]]:
    ids, sizes = read_numbers(row["ids"], "<i8"), read_numbers(row["sizes"], "<i8").tolist()
    return ids, sizes, list(parts_of(unpacked(row["texts"]), sizes, length))


def block_keys(parts: list[tuple[int, Part]], buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct keys of a block by bucket and key; whether two documents have it; bucket of each."""
    keys = np.concatenate([p.keys for _, p in parts] or [np.zeros(0, np.uint64)]).astype(np.uint64)
    docs = np.concatenate([first + np.searchsorted(p.ends, p.places, "right") for first, p in parts] or [np.zeros(0, int)])
    bucket = (keys % np.uint64(buckets)).astype(np.int64)
    order = np.lexsort((docs, keys, bucket))
    keys, docs, bucket = keys[order], docs[order], bucket[order]
    new = np.ones(len(keys), bool)
    new[1:] = keys[1:] != keys[:-1]
    starts = np.flatnonzero(new)
    ends = np.append(starts[1:], len(keys))[: len(starts)] - 1
    return keys[new], docs[starts] != docs[ends], bucket[new]


def flagged_keys(row: dict, keys: np.ndarray, bucket: np.ndarray) -> np.ndarray:
    """Of the distinct keys, those whose bucket said that they are in two documents."""
    out = np.zeros(len(keys), bool)
    for b, bits in zip(row["buckets"] or [], row["flags"] or [], strict=True):
        a, z = np.searchsorted(bucket, [b, b + 1])
        out[a:z] = np.unpackbits(np.frombuffer(unpacked(bits), np.uint8), count=z - a)
    return keys[out]


def send_keys(blocks: DataFrame, buckets: int, length: int) -> DataFrame:
    """block, bucket, keys (40 bits of each distinct key), twice (bits)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                _, _, parts = block_parts(row, length)
                keys, twice, bucket = block_keys(parts, buckets)
                out = []
                for b in np.unique(bucket).tolist():
                    a, z = np.searchsorted(bucket, [b, b + 1])
                    short = (keys[a:z] // np.uint64(buckets)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]
                    out.append((row["block"], b, short.tobytes(), np.packbits(twice[a:z]).tobytes()))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out, strict=True)], ["block", "bucket", "keys", "twice"])

    return blocks.mapInArrow(run, "block long, bucket long, keys binary, twice binary")


def flag_keys(table: pa.Table) -> pa.Table:
    """Of one bucket: bits of the keys that two documents have."""
    rows = table.sort_by("block").to_pylist()
    wide = [np.pad(np.frombuffer(r["keys"], np.uint8).reshape(-1, 5), ((0, 0), (0, 3))).reshape(-1).view("<u8") for r in rows]
    twice = np.concatenate([np.unpackbits(np.frombuffer(r["twice"], np.uint8), count=len(w)) for r, w in zip(rows, wide, strict=True)])
    _, name = np.unique(np.concatenate(wide), return_inverse=True)
    hot = (np.bincount(name) + np.bincount(name, twice) >= 2)[name]
    cuts = np.cumsum([0, *map(len, wide)])
    return pa.table({"block": [r["block"] for r in rows], "bucket": [r["bucket"] for r in rows], "flags": [packed(np.packbits(hot[a:z]).tobytes()) for a, z in zip(cuts, cuts[1:], strict=False)]}, schema=pa.schema([("block", pa.int64()), ("bucket", pa.int64()), ("flags", pa.binary())]))


class Pieces:
    """Distinct pieces of a block under flagged keys, part by part of the buckets, and where they occur.

    texts, bucket (part of a bucket) and first (smallest id) by piece; piece, document and first window in it by use.
    """

    def __init__(self, parts: list[tuple[int, Part]], flagged: np.ndarray, ids: np.ndarray, buckets: int, length: int):
        known: dict[bytes, int] = {}
        number, size = known.setdefault, known.__len__
        piece, doc, off, bucket = ([np.zeros(0, np.int64)] for _ in range(4))
        for first, p in parts:
            if not p.windows or not len(flagged):
                continue
            at = np.searchsorted(flagged, p.keys)
            begin, end, place = p.runs(flagged[np.minimum(at, len(flagged) - 1)] == p.keys)
            if not len(begin):
                continue
            raw = p.raw
            piece.append(np.array([number(raw[a:z], size()) for a, z in zip(begin.tolist(), (end + length).tolist(), strict=True)]))
            d = np.searchsorted(p.ends, begin, "right")
            doc.append(d + first)
            off.append(begin - np.concatenate([[0], p.ends])[d])
            bucket.append((p.keys[place] % np.uint64(buckets * SUBS)).astype(np.int64))
        self.piece, self.doc, self.off = np.concatenate(piece), np.concatenate(doc), np.concatenate(off)
        self.texts, self.buckets = list(known), buckets
        self.part = np.zeros(len(known), np.int64)
        self.part[self.piece] = np.concatenate(bucket)
        self.first = np.full(len(known), NEVER)
        named = ids[self.doc] != NO_ID
        np.minimum.at(self.first, self.piece[named], ids[self.doc[named]])

    def by_bucket(self) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """Numbers of a bucket's pieces, ordered by part of the bucket, and how many each part has."""
        n = self.buckets
        bucket, sub = self.part % n, self.part // n
        order = np.lexsort((sub, bucket))
        cuts = np.flatnonzero(np.diff(bucket[order], prepend=-1, append=-1))
        return {int(bucket[own[0]]): (own, np.bincount(sub[own], minlength=SUBS)) for own in (order[a:z] for a, z in zip(cuts, cuts[1:], strict=False)) if len(own)}


def block_pieces(row: dict, buckets: int, length: int):
    ids, sizes, parts = block_parts(row, length)
    keys, _, bucket = block_keys(parts, buckets)
    return ids, sizes, parts, Pieces(parts, np.sort(flagged_keys(row, keys, bucket)), ids, buckets, length)


def send_pieces(flagged: DataFrame, buckets: int, length: int) -> DataFrame:
    """block, bucket, sizes, firsts and texts of the distinct pieces."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                _, _, _, made = block_pieces(row, buckets, length)
                out = []
                for b, (own, subs) in made.by_bucket().items():
                    texts = [made.texts[k] for k in own.tolist()]
                    out.append((row["block"], b, bytes(len(t) - length for t in texts), numbers(subs, "<u4"), numbers(made.first[own], "<i8"), packed(b"".join(texts))))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out, strict=True)], ["block", "bucket", "sizes", "subs", "firsts", "texts"])

    return flagged.mapInArrow(run, "block long, bucket long, sizes binary, subs binary, firsts binary, texts binary")


def settle(table: pa.Table, length: int) -> pa.Table:
    """Of one bucket: for each block's pieces, runs of windows with their smallest document. Parts of a bucket are sorted one by one."""
    rows = table.sort_by("block").to_pylist()
    pieces, firsts, subs = [], [], []
    for r in rows:
        raw, ends = unpacked(r["texts"]), np.cumsum(np.frombuffer(r["sizes"], np.uint8).astype(np.int64) + length).tolist()
        pieces.append([raw[a:z] for a, z in zip([0, *ends], ends, strict=False)])
        firsts.append(read_numbers(r["firsts"], "<i8").tolist())
        subs.append(np.concatenate([[0], np.cumsum(read_numbers(r["subs"], "<u4"), dtype=np.int64)]).tolist())
    made: list[list[tuple]] = [[] for _ in rows]
    for s in range(SUBS):
        own = [(i, x[s], x[s + 1]) for i, x in enumerate(subs) if x[s + 1] > x[s]]
        if own:
            for (i, _, _), found in zip(own, settle_part([pieces[i][a:z] for i, a, z in own], [firsts[i][a:z] for i, a, z in own], length), strict=True):
                made[i].append(found)
    out = [(r["block"], r["bucket"], *(packed(np.concatenate([m[c] for m in own]).astype(kind).tobytes()) for c, kind in enumerate(("u1", "u1", "<i8")))) for r, own in zip(rows, made, strict=True)]
    return pa.table(dict(zip(["block", "bucket", "counts", "starts", "firsts"], zip(*out, strict=True), strict=True)), schema=pa.schema([("block", pa.int64()), ("bucket", pa.int64()), ("counts", pa.binary()), ("starts", pa.binary()), ("firsts", pa.binary())]))


def least_hashes(texts: list[bytes], sizes: np.ndarray) -> np.ndarray:
    """The least hash of the 16-byte strings of each text."""
    h = gram_hashes(np.frombuffer(b"".join(texts), np.uint8))
    begin = np.cumsum(sizes) - sizes
    bounds = np.stack([begin, begin + sizes - GRAM + 1], 1).reshape(-1)
    return np.minimum.reduceat(np.append(h, np.uint32(0)), np.minimum(bounds, len(h)))[::2]


def settle_part(pieces: list[list[bytes]], firsts: list[list[int]], length: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Of each block: number of runs of each piece, and first window and smallest document of every run."""
    known: dict[bytes, int] = {}
    first: list[int] = []
    uses = []
    for own, least in zip(pieces, firsts, strict=True):
        at = []
        for piece, f in zip(own, least, strict=True):
            k = known.setdefault(piece, len(first))
            if k == len(first):
                first.append(f)
            elif f < first[k]:
                first[k] = f
            at.append(k)
        uses.append(np.array(at))
    texts = list(known)
    sizes = np.array([len(p) for p in texts])
    count = sizes - length + 1
    piece = np.repeat(np.arange(len(sizes)), count)
    base = np.cumsum(count) - count
    value = np.array(first)[piece]
    # all windows of a piece share its least hash, so a piece that is alone with it equals no other anywhere
    _, group, times = np.unique(least_hashes(texts, sizes), return_inverse=True, return_counts=True)
    shared = np.flatnonzero(times[group] > 1)
    if len(shared):
        text = np.frombuffer(b"\0".join([texts[i] for i in shared.tolist()]) + b"\0", np.uint8)
        begin = np.concatenate([[0], np.cumsum(sizes[shared] + 1)])[:-1]
        own = np.repeat(np.arange(len(shared)), count[shared])
        within = np.arange(len(own)) - (np.cumsum(count[shared]) - count[shared])[own]
        starts = begin[own] + within
        order, group = equal_windows(text, starts, length)
        window = np.empty(len(text), np.int64)
        window[starts] = base[shared[own]] + within
        found = window[order]
        lowest = np.minimum.reduceat(value[found], np.flatnonzero(np.diff(group, prepend=-1)))
        value[found] = lowest[group]
    cut = np.ones(len(value), bool)
    cut[1:] = (value[1:] != value[:-1]) | (piece[1:] != piece[:-1])
    run = np.flatnonzero(cut)
    run_from, run_value = run - base[piece[run]], value[run]
    low = np.searchsorted(piece[run], np.arange(len(sizes) + 1))
    out = []
    for k in uses:
        n = low[k + 1] - low[k]
        at = np.repeat(low[k] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
        out.append((n, run_from[at], run_value[at]))
    return out


def removed_spans(row: dict, buckets: int, length: int) -> tuple[np.ndarray, list[int], bytes, list[list[tuple[int, int]]]]:
    """ids, sizes, text and maximal removed spans of a block's documents."""
    ids, sizes, parts, made = block_pieces(row, buckets, length)
    own = made.by_bucket()
    n_runs, chunks, value, order = np.zeros(len(made.texts), np.int64), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for b, counts, starts, firsts in zip(row["b2"] or [], row["counts"] or [], row["starts"] or [], row["firsts"] or [], strict=True):
        n = np.frombuffer(unpacked(counts), np.uint8).astype(np.int64)
        n_runs[own[b][0]] = n
        order.append(np.repeat(own[b][0], n))
        chunks.append(np.frombuffer(unpacked(starts), np.uint8).astype(np.int64))
        value.append(read_numbers(firsts, "<i8"))
    order, run_from, value = np.concatenate(order), np.concatenate(chunks), np.concatenate(value)
    by_piece = np.argsort(order, kind="stable")
    run_from, value, order = run_from[by_piece], value[by_piece], order[by_piece]
    windows = np.array([len(t) for t in made.texts], np.int64) - length + 1
    run_to = np.append(run_from[1:], 0)
    ends_piece = np.append(order[1:] != order[:-1], True) if len(order) else np.zeros(0, bool)
    run_to = np.where(ends_piece, windows[order], run_to[: len(order)])
    low = np.cumsum(n_runs) - n_runs
    # every use with the runs of its piece
    n = n_runs[made.piece]
    use = np.repeat(np.arange(len(n)), n)
    run = np.arange(len(use)) - np.repeat(np.cumsum(n) - n, n) + low[made.piece[use]]
    doc = made.doc[use]
    goes = (ids[doc] != NO_ID) & (value[run] < ids[doc])
    doc, run, off = doc[goes], run[goes], made.off[use[goes]]
    # places count one more between documents, so that spans of two never touch
    shift = np.cumsum(np.concatenate([[0], np.array(sizes[:-1], np.int64) + 1])) if sizes else np.zeros(0, np.int64)
    a, z = shift[doc] + off + run_from[run], shift[doc] + off + run_to[run] - 1 + length
    at = np.argsort(a, kind="stable")
    a, z, doc = a[at], np.maximum.accumulate(z[at]) if len(at) else z, doc[at]
    fresh = np.flatnonzero(np.append(True, a[1:] > z[:-1])) if len(a) else np.zeros(0, np.int64)
    merged: list[list[tuple[int, int]]] = [[] for _ in sizes]
    for d, s, e in zip(doc[fresh].tolist(), (a[fresh] - shift[doc[fresh]]).tolist(), (z[np.append(fresh[1:] - 1, len(a) - 1)] - shift[doc[fresh]]).tolist() if len(a) else [], strict=True):
        merged[d].append((s, e))
    return ids, sizes, b"".join(p.raw for _, p in parts), merged


def remove_repeats(docs: DataFrame, length: int = LENGTH, block_bytes: int = BLOCK_BYTES, bucket_bytes: int = BUCKET_BYTES, with_spans: bool = False) -> DataFrame:
    """What is removed from every row of docs (doc_id, text), and the digest of what is kept; with_spans adds the removed byte spans."""
    if not GRAM + 8 <= length <= 128:
        raise ValueError("length must be from 24 to 128")
    blocks = written(make_blocks(docs, block_bytes), "blocks")
    total = blocks.agg(F.sum("n_bytes")).first()[0] or 0
    buckets = max(12, total // bucket_bytes)
    spread = 3 * int(buckets)  # few partitions then take more than one bucket
    flags = send_keys(blocks, buckets, length).repartition(spread, "bucket").groupBy("bucket").applyInArrow(flag_keys, "block long, bucket long, flags binary")
    flags = written(flags.groupBy("block").agg(F.collect_list(F.struct("bucket", "flags")).alias("f")).select("block", F.col("f.bucket").alias("buckets"), F.col("f.flags").alias("flags")), "flags")
    firsts = send_pieces(blocks.join(flags, "block", "left"), buckets, length).repartition(spread, "bucket").groupBy("bucket").applyInArrow(lambda t: settle(t, length), "block long, bucket long, counts binary, starts binary, firsts binary")
    firsts = firsts.groupBy("block").agg(F.collect_list(F.struct("bucket", "counts", "starts", "firsts")).alias("g")).select("block", F.col("g.bucket").alias("b2"), F.col("g.counts").alias("counts"), F.col("g.starts").alias("starts"), F.col("g.firsts").alias("firsts"))
    both = written(flags.join(firsts, "block", "left"), "firsts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                ids, sizes, raw, merged = removed_spans(row, buckets, length)
                begin, out = 0, []
                for i, n, own in zip(ids.tolist(), sizes, merged, strict=True):
                    digest, at = hashlib.sha256(), 0
                    for a, z in own:
                        digest.update(raw[begin + at : begin + a])
                        at = z
                    digest.update(raw[begin + at : begin + n])
                    out.append((None if i == NO_ID else i, n, sum(z - a for a, z in own), len(own), digest.hexdigest(), [{"start": a, "end": z} for a, z in own]))
                    begin += n
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]
                arrays = [pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)]
                names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"]
                m = 6 if with_spans else 5
                yield pa.RecordBatch.from_arrays(arrays[:m], names[:m])

    return blocks.join(both, "block", "left").mapInArrow(run, SCHEMA + (", spans array<struct<start:long,end:long>>" if with_spans else ""))


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir).select("doc_id", "text"))
