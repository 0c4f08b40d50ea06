"""SimHash near-duplicates, linked exactly with vantage-point trees.

A text's fingerprint has a bit set where over half of its shingle hashes have it. Distinct fingerprints are dealt to shards by
the top of a vantage-point tree, built on the driver from a bounded sample; a shard that gets too many goes on being split by a tree of its own, built and
applied on the cluster, until none is too large: at each node, those within the node's median
distance of its vantage point go one way, the others the other way. A fingerprint is also sent to every shard of a higher number that
its radius reaches over a boundary (triangle bounds), so that each close pair meets exactly once. Within a shard, the
tree is continued on its points and queried in batches; branches are pruned by the same bounds. A shard returns at most one link per
fingerprint (a spanning forest of its pairs), which keeps groups of many near copies linear. Components are contracted on the cluster.

Cases: null and empty texts have fingerprint zero and are linked like any other; rows without id get a component but name none; repeated rows
each give a row; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
import pickle
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import LOWER, documents, small_batches, text_bytes, written
from durable_rank.llm.components import components

SEED, SHINGLE, RADIUS = 42, 3, 2
LEAF = 64
WAYS = 256  # parts of one shard at most
CHUNK = 1 << 16


def fingerprint(text: bytes, size: int = SHINGLE) -> int:
    words = text.translate(LOWER).split()
    if not words:
        return 0
    if len(words) < size:
        shingles = iter([b" ".join(words)])
    else:
        shingles = map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False))
    total, n, digest = np.zeros(64, np.int64), 0, xxhash.xxh64_intdigest
    while True:
        part = np.array([digest(s, SEED) for s in islice(shingles, CHUNK)], np.uint64)
        if not len(part):
            break
        total += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
        n += len(part)
    return int(np.packbits(2 * total > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, size: int = SHINGLE) -> DataFrame:
    """doc_id and fp (as signed long) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches):
            made = np.array([fingerprint(x, size) for x in text_bytes(batch)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(made)], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


@dataclass
class Vantage:
    """Node of the tree's top: point and median distance; sides are nodes or shard numbers."""

    point: np.uint64
    median: int
    near: Vantage | int = 0
    far: Vantage | int = 0


def split(points: np.ndarray) -> tuple[np.uint64, int, np.ndarray] | None:
    """Vantage point, median distance and distances; None where no distance tells points apart."""
    for at in (0, len(points) // 2, len(points) - 1):
        d = np.bitwise_count(points ^ points[at])
        median = int(np.median(d))
        median -= median == d.max()
        if (d <= median).any() and (d > median).any():
            return points[at], median, d
    return None


def top_tree(sample: np.ndarray, shards: int) -> tuple[Vantage | int, int]:
    """Top of the tree with about so many shards, and their number."""
    made = 0

    def grow(points: np.ndarray, wanted: int) -> Vantage | int:
        nonlocal made
        if wanted <= 1 or len(points) < 8 or (cut := split(points)) is None:
            made += 1
            return made - 1
        point, median, d = cut
        node = Vantage(point, median)
        node.near, node.far = grow(points[d <= median], wanted // 2), grow(points[d > median], wanted - wanted // 2)
        return node

    return grow(sample, shards), made


def deal(tree: Vantage | int, fps: np.ndarray, radius: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(shard, numbers of the fingerprints that reach it, whether it is their own)."""
    stack = [(tree, np.arange(len(fps)), np.ones(len(fps), bool))]
    while stack:
        node, at, own = stack.pop()
        if not len(at):
            continue
        if isinstance(node, int):
            yield node, at, own
            continue
        d = np.bitwise_count(fps[at] ^ node.point).astype(int)
        near, far = d <= node.median + radius, d > node.median - radius
        stack.append((node.near, at[near], own[near] & (d[near] <= node.median)))
        stack.append((node.far, at[far], own[far] & (d[far] > node.median)))


class Union:
    """Labels of a batch of points; each label is the smallest number of its group."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        lab = self.label
        while True:
            x, y = lab[a], lab[b]
            differ = x != y
            if not differ.any():
                return
            a, b, x, y = a[differ], b[differ], x[differ], y[differ]
            np.minimum.at(lab, np.maximum(x, y), np.minimum(x, y))
            while not np.array_equal(lab, up := lab[lab]):
                lab[:] = up


def close_pairs(points: np.ndarray, queries: np.ndarray, radius: int, found) -> None:
    """found(query numbers, point numbers) gets all pairs within radius. The tree is split while it is being queried."""
    stack = [(np.arange(len(points)), np.arange(len(queries)))]
    while stack:
        p, q = stack.pop()
        if not len(q) or not len(p):
            continue
        cut = split(points[p]) if len(p) > LEAF else None
        if cut is None:
            for at in range(0, len(q), step := max(1, (1 << 20) // len(p))):
                i, j = np.nonzero(np.bitwise_count(queries[q[at : at + step], None] ^ points[None, p]) <= radius)
                found(q[at : at + step][i], p[j])
            continue
        point, median, d = cut
        dq = np.bitwise_count(queries[q] ^ point).astype(int)
        stack.append((p[d <= median], q[dq <= median + radius]))
        stack.append((p[d > median], q[dq > median - radius]))


def shard_links(shard: pd.DataFrame, radius: int) -> pd.DataFrame:
    fps, own = shard.fp.to_numpy().view(np.uint64), shard.own.to_numpy()
    order = np.argsort(fps, kind="stable")  # a fixed order, whatever way rows come
    fps, own = fps[order], own[order]
    home, union = np.flatnonzero(own), Union(len(fps))
    close_pairs(fps[home], fps, radius, lambda q, p: union.join(q, home[p]))
    linked = np.flatnonzero(union.label != np.arange(len(fps)))
    return pd.DataFrame({"a": fps[linked].view(np.int64), "b": fps[union.label[linked]].view(np.int64)})


def deal_out(tree: Vantage | int, fps: np.ndarray, guest: np.ndarray, radius: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(shard, numbers of the fingerprints sent there, whether it is their home). Guests, whose home is elsewhere, go wherever they reach, others beyond their home only to higher numbers."""
    places = list(deal(tree, fps, radius))
    home = np.full(len(fps), -1)
    for shard, at, own in places:
        home[at[own & ~guest[at]]] = shard
    for shard, at, own in places:
        own = own & ~guest[at]
        keep = own | (home[at] < shard)
        yield shard, at[keep], own[keep]


def split_further(dealt: DataFrame, radius: int, most: int, sample: int = 2048, rounds: int = 5) -> DataFrame:
    """Shards (shard, fp, own) of more than `most` rows, each split by a tree over about `sample` of its home's fingerprints, until none is left. No shard passes through one task.

    Each of the rounds may make 256 parts of a shard; what is still large after all of them is so dense that all its points reach each other's parts, and is linked as one shard.
    """
    for _ in range(rounds):
        sizes = written(dealt.groupBy("shard").agg(F.count("*").alias("n"), F.count(F.when(F.col("own"), 1)).alias("n_own")), "sizes")
        large = sizes.where((F.col("n") > most) & (F.col("n_own") > 1)).withColumn("salts", F.ceil(F.col("n") / most))
        if not large.limit(1).count():
            return dealt
        mix = F.pmod(F.xxhash64("fp", F.lit("sample")), F.lit(1 << 31))
        some = dealt.where("own").join(large, "shard").where(mix < F.ceil(F.lit(sample) / F.col("n_own") * (1 << 31))).select("shard", "fp", "salts")

        def grow(points: pd.DataFrame) -> pd.DataFrame:
            salts = int(points.salts.iloc[0])
            tree, _ = top_tree(np.sort(points.fp.to_numpy().view(np.uint64)), min(WAYS, 2 * salts))
            return pd.DataFrame({"shard": points.shard.iloc[:1], "tree": [pickle.dumps(tree)], "salts": [salts]})

        trees = some.groupBy("shard").applyInPandas(grow, "shard long, tree binary, salts long")
        trees = written(trees.select("shard", "tree", F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1)).alias("salt"), "salts"), "trees")
        # a shard whose sample can't be told apart would come back as it is
        grown = trees.select("shard", "salts").distinct()
        rows = dealt.join(grown, "shard").withColumn("salt", F.pmod(F.xxhash64("fp"), F.col("salts"))).select("shard", "salt", "fp", "own")

        def part(own: pd.DataFrame, tree: pd.DataFrame) -> pd.DataFrame:
            if own.empty or tree.empty:
                return pd.DataFrame({"shard": [], "fp": [], "own": []}).astype({"shard": "int64", "fp": "int64", "own": "bool"})
            fps = own.fp.to_numpy().view(np.uint64)
            got = [(np.full(len(at), int(own.shard.iloc[0]) * WAYS + shard), fps[at].view(np.int64), home) for shard, at, home in deal_out(pickle.loads(tree.tree.iloc[0]), fps, ~own.own.to_numpy(), radius)]
            return pd.DataFrame(dict(zip(("shard", "fp", "own"), map(np.concatenate, zip(*got, strict=True)), strict=True)))

        new = rows.groupBy("shard", "salt").cogroup(trees.groupBy("shard", "salt")).applyInPandas(part, "shard long, fp long, own boolean")
        # numbers of one shard's parts begin beyond all others
        dealt = written(dealt.join(grown.select("shard"), "shard", "left_anti").select((F.col("shard") * WAYS).alias("shard"), "fp", "own").union(new), "dealt")
    return dealt


def link_fingerprints(fps: DataFrame, radius: int = RADIUS, per_shard: int = 20_000, sample: int = 8192, most: int = 1 << 18, largest: int | None = None) -> DataFrame:
    """Links (a, b) that join all of the distinct fingerprints fps (fp) within radius. The driver sees about eight for each shard, at most about `most`."""
    n = fps.count()
    shards = max(n // per_shard, 12)
    sample = min(most, max(sample, 8 * shards))
    some = np.array([r.fp for r in fps.where(F.pmod(F.xxhash64("fp"), F.lit(1 << 31)) < F.lit(math.ceil(sample / max(n, 1) * (1 << 31)))).select("fp").collect()], np.int64).view(np.uint64)
    tree, _ = top_tree(np.sort(some), min(shards, max(sample // 8, 1)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = np.asarray(batch.column("fp")).view(np.uint64)
            for shard, at, own in deal_out(tree, got, np.zeros(len(got), bool), radius):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), shard, np.int64)), pa.array(got[at].view(np.int64)), pa.array(own)], ["shard", "fp", "own"])

    dealt = split_further(written(fps.select("fp").mapInArrow(run, "shard long, fp long, own boolean"), "dealt"), radius, largest or 16 * per_shard)
    return dealt.groupBy("shard").applyInPandas(lambda x: shard_links(x, radius), "a long, b long")


def near_duplicates(docs: DataFrame, size: int = SHINGLE, radius: int = RADIUS, per_shard: int = 20_000) -> DataFrame:
    """doc_id, fp and component_id for every row of docs (doc_id, text)."""
    made = written(fingerprints(docs, size), "fingerprints")
    fps = written(made.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    names = components(link_fingerprints(fps, radius, per_shard)).toDF("fp", "root")
    named = written(fps.join(names, "fp"), "named")
    least = named.groupBy("root").agg(F.min("first").alias("least"))
    classes = fps.join(named.select("fp", "root").join(least, "root").select("fp", "least"), "fp", "left").select("fp", F.coalesce("least", "first").alias("component_id"))
    return made.join(classes, "fp").select("doc_id", "fp", "component_id")


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(documents(spark, sf_dir).select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
