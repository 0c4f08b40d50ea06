"""Toxicity: a linear classifier on character n-grams scaled by naive Bayes log-count ratios.

A text is the set of n-grams of its lower-cased words, word ends marked. From labelled training rows, each n-gram gets the
log ratio of its smoothed document shares in both classes; the n-grams with the strongest ratios (ratio over its standard
error) are kept. A logistic regression with a ridge penalty is fitted on presence times ratio, and all texts are scored whole.

Bounds: at most max_rows labelled rows are learnt from (those with the smallest hashes of their ids) and max_features n-grams
are kept. Counts are made on the executors; the driver sees the kept n-grams and their sparse rows only.

Cases: null or empty texts have no n-gram and get the score of the bias alone; rows labelled more than once count as toxic if
any label says so; null labels and null ids are not learnt from; without rows of both classes every score is the smoothed
share of toxic rows; repeated rows are scored each; extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import documents, fold, small_batches, text_strs

SIZES = (2, 3, 4, 5)
HASH_BITS, LEVELS = 12, 5
MEMO = 200_000
SCHEMA = "doc_id long, held_out boolean, score double, predicted int"


def words_of(text: str) -> set[str]:
    """Distinct lower-cased words without full stops and commas, which would only make more of them."""
    return set(text.lower().replace(".", " ").replace(",", " ").split())


def word_grams(word: str) -> list[str]:
    marked = f"<{word}>"
    return [marked[i : i + n] for n in SIZES for i in range(len(marked) - n + 1)]


@dataclass
class Model:
    """feature number of each kept n-gram, weight of each (already times its ratio), bias."""

    number: dict[str, int] = field(default_factory=dict)
    weight: list[float] = field(default_factory=list)
    bias: float = 0.0


class Reader:
    """Numbers of the kept n-grams that a text has. Two generations of words are kept: frequent ones stay, and memory is bounded."""

    def __init__(self, number: dict[str, int]):
        get = number.get

        class Memo(dict):
            def __init__(self):
                self.old: dict[str, tuple[int, ...]] = {}

            def __missing__(self, word: str) -> tuple[int, ...]:
                got = self.old.get(word)
                if got is None:
                    got = tuple({i for i in map(get, word_grams(word)) if i is not None})
                if len(word) <= 64:
                    if len(self) >= MEMO:
                        self.old = dict(self)
                        self.clear()
                    self[word] = got
                return got

        self.memo = Memo()

    def features(self, text: str) -> set[int]:
        found: set[int] = set()
        for got in map(self.memo.__getitem__, words_of(text)):
            if got:
                found.update(got)
        return found


_LAST: list = []


def reader_of(model: Model) -> Reader:
    """The reader of the model that this worker used last stays from task to task, with its words."""
    if not _LAST or _LAST[0] is not model:
        _LAST[:] = [model, Reader(model.number)]
    return _LAST[1]


def labelled_sample(docs: DataFrame, labels: DataFrame, max_rows: int) -> DataFrame:
    """text and toxic of the training rows with the smallest hashes of their id; the sample of ids is bounded, so it may be broadcast.

    The bound on the hash is found by counts of its ranges: whole ranges are taken while they fit, and the first that doesn't is looked at in finer ones,
    so that nothing is sorted, and the sample is nearly full whatever the number of labelled rows.
    """
    ids = labels.where("toxic is not null and doc_id is not null").where(fold() != 0).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    place = F.shiftrightunsigned(F.xxhash64("doc_id"), 64 - LEVELS * HASH_BITS)
    room, least, inside = max_rows, 0, F.lit(True)
    for level in range(LEVELS):
        left = (LEVELS - 1 - level) * HASH_BITS
        first, least = least, least + (1 << HASH_BITS + left)
        for r in sorted(ids.where(inside).groupBy(F.shiftright(place, left).alias("part")).count().collect()):  # at most 2^HASH_BITS rows
            if r["count"] > room:
                first, least = r.part << left, r.part << left
                break
            room -= r["count"]
        else:
            break  # all that is left fits
        if room <= max_rows // 10:
            break
        inside = F.shiftright(place, left) == first >> left
    ids = ids.where(place < least)
    return docs.selectExpr("doc_id", "cast(text as string) text").join(F.broadcast(ids), "doc_id").select("doc_id", "text", "toxic")


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 20_000, max_features: int = 1024, ridge: float = 1e-3, steps: int = 250) -> Model:
    """The defaults are what `choose` found best on the training fold of 10,000 documents."""
    return fit_sample(labelled_sample(docs, labels, max_rows), max_features, ridge, steps)


def choose(docs: DataFrame, labels: DataFrame, widths: tuple[int, ...], ridges: tuple[float, ...], max_rows: int = 20_000, steps: int = 250) -> list[tuple[float, int, float]]:
    """Mean log loss of every number of n-grams and penalty over four folds of the training rows, the best first. Rows held out for good are never looked at."""
    sample = labelled_sample(docs, labels, max_rows).where("text is not null").persist()
    found = []
    for width in widths:
        for ridge in ridges:
            loss = 0.0
            for k in range(1, 5):
                scored = score(sample.where(fold() == k), fit_sample(sample.where(fold() != k), width, ridge, steps), ["toxic"])
                p = F.greatest(F.lit(1e-9), F.least(F.lit(1 - 1e-9), F.col("__score")))
                loss += (scored.agg(F.avg(-F.when(F.col("toxic") > 0, F.log(p)).otherwise(F.log(1 - p)))).first()[0] or 0.0) / 4
            found.append((loss, width, ridge))
    sample.unpersist()
    return sorted(found)


def fit_sample(sample: DataFrame, max_features: int, ridge: float, steps: int) -> Model:
    """sample: text, toxic of a bounded number of rows."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: tuple[Counter, Counter] = (Counter(), Counter())
        totals = [0, 0]
        memo: dict[str, list[str]] = {}
        for batch in small_batches(batches):
            for text, toxic in zip(text_strs(batch), batch.column("toxic").to_pylist(), strict=True):
                own: set[str] = set()
                for w in words_of(text):
                    if (g := memo.get(w)) is None:
                        if len(memo) > 50_000:
                            memo.clear()
                        g = memo[w] = word_grams(w)
                    own.update(g)
                seen[toxic > 0].update(own)
                totals[toxic > 0] += 1
        grams = [*(seen[0].keys() | seen[1].keys())]
        grams_neg, grams_pos = [seen[0][g] for g in grams], [seen[1][g] for g in grams]
        # the empty string carries the numbers of rows
        yield pa.RecordBatch.from_arrays([pa.array(["", *grams]), pa.array([totals[0], *grams_neg], pa.int64()), pa.array([totals[1], *grams_pos], pa.int64())], ["gram", "neg", "pos"])

    # the sample is bounded, so few partitions do
    counts = sample.mapInArrow(count, "gram string, neg long, pos long").repartition(12, "gram").groupBy("gram").agg(F.sum("neg").alias("neg"), F.sum("pos").alias("pos"))
    rows = counts.where("gram = ''").collect()
    neg, pos = (rows[0].neg, rows[0].pos) if rows else (0, 0)
    if not neg or not pos:
        share = (pos + 0.5) / (neg + pos + 1.5)
        return Model(bias=float(np.log(share / (1 - share))))
    ratio = F.log(((F.col("pos") + 1) / (pos + 2)) / ((F.col("neg") + 1) / (neg + 2)))
    strength = F.abs(ratio) / F.sqrt(1 / (F.col("pos") + 1) + 1 / (F.col("neg") + 1))
    kept = counts.where("gram <> '' and neg + pos >= 3").select("gram", ratio.alias("ratio"), F.round(strength, 9).alias("strength")).orderBy(F.desc("strength"), "gram").limit(max_features).collect()
    number, ratios = {r.gram: i for i, r in enumerate(kept)}, np.array([r.ratio for r in kept])

    def rows_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(number)
        for batch in small_batches(batches):
            found = [sorted(reader.features(x)) for x in text_strs(batch)]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.int32())), batch.column("toxic")], ["found", "toxic"])

    data = sample.mapInArrow(rows_of, "found array<int>, toxic int").toArrow()
    found, label = data.column("found").combine_chunks(), data.column("toxic").to_numpy().astype(float)
    weight, bias = logistic(found.value_lengths().to_numpy(), found.flatten().to_numpy(), ratios, label, ridge, steps)
    return Model(number, (weight * ratios).tolist(), bias)


def logistic(sizes: np.ndarray, column: np.ndarray, ratio: np.ndarray, label: np.ndarray, ridge: float, steps: int, at_once: int = 1024) -> tuple[np.ndarray, float]:
    """Full-batch logistic regression with adaptive moments; rows are runs of feature numbers, and the bias starts at the prior.

    Rows are gone through in parts, so that nothing but the feature numbers themselves is held for all of them.
    """
    n, width = len(label), len(ratio)
    w = np.zeros(width + 1)
    w[-1] = np.log((label.sum() + 0.5) / (n - label.sum() + 0.5))
    m, v = np.zeros_like(w), np.zeros_like(w)
    ends = np.concatenate([[0], np.cumsum(sizes)])
    for t in range(1, steps + 1):
        each, grad = w[:-1] * ratio, np.zeros(width + 1)
        for a in range(0, n, at_once):
            z = min(a + at_once, n)
            own = column[ends[a] : ends[z]]
            row = np.repeat(np.arange(z - a), sizes[a:z])
            margin = np.bincount(row, each[own], z - a) + w[-1]
            gap = (1 / (1 + np.exp(-np.clip(margin, -40, 40))) - label[a:z]) / n
            grad[:-1] += np.bincount(own, gap[row], width)
            grad[-1] += gap.sum()
        grad[:-1] = grad[:-1] * ratio + ridge * w[:-1]
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad**2
        w -= 0.05 / np.sqrt(1 + t / 40) * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-9)
    return w[:-1], float(w[-1])


def score(docs: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """score and predicted for every row of docs. One scan; keep: columns to carry along, by default doc_id only."""
    keep = ["doc_id"] if keep is None else keep
    shared = docs.sparkSession.sparkContext.broadcast(model)  # at most max_features n-grams
    text = "text" if "text" in keep else "__text"  # not sent twice
    source = docs.select(*keep, *([] if text in keep else [F.col("text").cast("string").alias(text)]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        reader, weight = reader_of(model), model.weight
        for batch in small_batches(batches):
            z = np.array([model.bias + sum(weight[i] for i in sorted(reader.features(x))) if x else model.bias for x in text_strs(batch, text)])
            p = 1 / (1 + np.exp(-np.clip(z, -700, 700)))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(p, pa.float64()), pa.array((p >= 0.5).astype(np.int32), pa.int32())], [*keep, "__score", "__predicted"])

    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema if f.name in keep]
    return source.mapInArrow(run, ", ".join([*fields, "__score double", "__predicted int"]))


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir).select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    return score(docs, fit(docs, labels)).select("doc_id", (fold() == 0).alias("held_out"), F.col("__score").alias("score"), F.col("__predicted").alias("predicted"))
