"""Benchmark decontamination by a prefix-filtered set join.

Every item window (ten consecutive words, or a shorter item whole) is a set that must be contained in a document window of
its own size. Words are ordered by rarity, counted over all documents; for full containment the necessary prefix of a window
is its one rarest word. A document word that is some window's prefix word proposes that window at the position the word has
in it; the positional bound (the window must start at or after the document's first word) and the length bound (it must
end within the document) come next, and exact containment, of all windows that share the word, its place and their length at once, decides.

The item windows are made and merged on the executors; their index is broadcast in blocks of about block_windows windows; further blocks are further passes of the same scan,
without a shuffle. Documents are read whole.

Cases: null and empty texts have no words and are clean; an item without words is ignored; repeated documents each give a
row; items that share an id count once; extra columns are ignored; null item ids are the text 'null'.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import WORDS, documents, small_batches, text_bytes, written

SPAN = 10
BLOCK_WINDOWS = 1_000_000


def words_of(text: bytes) -> list[bytes]:
    return text.translate(WORDS).split()


def windows_of(words: list[bytes], span: int) -> set[tuple[bytes, ...]]:
    if not words:
        return set()
    return {tuple(words[i : i + span]) for i in range(max(1, len(words) - span + 1))}


def item_windows(items: DataFrame, span: int) -> DataFrame:
    """Distinct windows, their words joined by blanks, and the ids of the items that have them; made on the executors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, 64):
            found = [(item, b" ".join(w)) for item, text in zip(batch.column("item").to_pylist(), text_bytes(batch), strict=True) for w in windows_of(words_of(text), span)]
            if found:
                own, windows = zip(*found, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(own, pa.string()), pa.array(windows, pa.binary())], ["item", "window"])

    named = items.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item"), F.col("text").cast("string").alias("text"))
    return named.mapInArrow(run, "item string, window binary").groupBy("window").agg(F.array_sort(F.collect_set("item")).alias("items"))


def item_blocks(items: DataFrame, span: int, most: int) -> Iterator[dict[tuple[bytes, ...], list[str]]]:
    """The windows with their item ids, about `most` at a time, dealt by hash: what reaches the driver at once is bounded. At least one block."""
    windows = written(item_windows(items, span), "windows")
    blocks = max(1, -(-windows.count() // most))
    for i in range(blocks):
        own = windows if blocks == 1 else windows.where(F.pmod(F.xxhash64("window"), F.lit(blocks)) == i)
        yield {tuple(bytes(r.window).split(b" ")): r["items"] for r in own.collect()}


def rarity(docs: DataFrame, vocabulary: frozenset[bytes]) -> dict[bytes, int]:
    """Documents that have each word of the vocabulary, counted over all documents."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, seen = shared.value, Counter()
        for batch in small_batches(batches):
            for text in text_bytes(batch):
                seen.update(known.intersection(words_of(text)))
        yield pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.binary()), pa.array(seen.values(), pa.int64())], ["word", "n"])

    counted = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return {bytes(r.word): r.n for r in counted.collect()}  # at most the vocabulary of one block


def prefix_index(block: dict[tuple[bytes, ...], list[str]], count: dict[bytes, int]) -> dict[bytes, dict[tuple[int, int], dict[tuple[bytes, ...], list[str]]]]:
    """Rarest word -> its place in the window and the window's length -> window -> item ids. However many windows share a word, they are looked up at once."""
    index: dict = {}
    for window, items in block.items():
        rarest = min(window, key=lambda w: (count.get(w, 0), w))
        index.setdefault(rarest, {}).setdefault((window.index(rarest), len(window)), {})[window] = items
    return index


def hits(words: list[bytes], index: dict) -> tuple[list[tuple[int, int]], set[str]]:
    """(start, end) of all occurring windows, and the ids of their items."""
    spans, found, n = [], set(), len(words)
    for at in [i for i, w in enumerate(words) if w in index]:
        for (place, length), windows in index[words[at]].items():
            start = at - place
            if start >= 0 and start + length <= n and (items := windows.get(tuple(words[start : start + length]))) is not None:
                spans.append((start, start + length))
                found.update(items)
    return spans, found


def decontaminate(docs: DataFrame, items: DataFrame, span: int = SPAN, block_windows: int = BLOCK_WINDOWS, keep: list[str] | None = None) -> DataFrame:
    """The columns keep (default doc_id) and n_words, n_hit, n_items, items_sha256, contaminated of every row, prefixed by two underscores."""
    keep = ["doc_id"] if keep is None else keep
    sc = docs.sparkSession.sparkContext
    text_col = "text" if "text" in keep else "__text"  # not sent twice
    own = [text_col] if text_col not in keep else []
    cur = docs.select(*keep, *(F.col("text").cast("string").alias(c) for c in own), F.lit(None).cast("binary").alias("__mask"), F.array().cast("array<string>").alias("__items"))
    text_only = docs.select("text")
    carried = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in cur.schema if f.name in keep)
    state = [*([carried] if carried else []), *(f"{c} string" for c in own), "__mask binary, __items array<string>"]

    def one(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            index = shared.value
            for batch in small_batches(batches):
                masks, owners = [], []
                for text, mask, had in zip(text_bytes(batch, text_col), batch.column("__mask").to_pylist(), batch.column("__items").to_pylist(), strict=True):
                    words = words_of(text)
                    spans, found = hits(words, index)
                    if spans:
                        bits = np.zeros(len(words), np.uint8) if mask is None else np.unpackbits(np.frombuffer(mask, np.uint8), count=len(words))
                        for a, b in spans:
                            bits[a:b] = 1
                        mask = np.packbits(bits).tobytes()
                    masks.append(mask)
                    owners.append(sorted({*had, *found}))
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in [*keep, *own]), pa.array(masks, pa.binary()), pa.array(owners, pa.list_(pa.string()))], [*keep, *own, "__mask", "__items"])

        return run

    def last(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches):
            n = [len(words_of(x)) for x in text_bytes(batch, text_col)]
            hit = [int(np.bitwise_count(np.frombuffer(m, np.uint8)).sum()) if m else 0 for m in batch.column("__mask").to_pylist()]
            owners = batch.column("__items").to_pylist()
            made = [pa.array(n, pa.int64()), pa.array(hit, pa.int64()), pa.array([len(o) for o in owners], pa.int64()), pa.array([hashlib.sha256(",".join(sorted(o)).encode()).hexdigest() for o in owners]), pa.array([h > 0 for h in hit])]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *made], [*keep, "__n_words", "__n_hit", "__n_items", "__items_sha256", "__contaminated"])

    for block in item_blocks(items, span, block_windows):
        index = prefix_index(block, rarity(text_only, frozenset(w for window in block for w in window)))
        cur = cur.mapInArrow(one(sc.broadcast(index)), ", ".join(state))
    return cur.mapInArrow(last, ", ".join([*([carried] if carried else []), "__n_words long, __n_hit long, __n_items long, __items_sha256 string, __contaminated boolean"]))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    found = decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.toDF(*(c.removeprefix("__") for c in found.columns))
