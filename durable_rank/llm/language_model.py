"""Scores of whole documents by a gated recurrent language model, beside a smoothed unigram base.

Words and their counts come from all training documents. The output is factored: the network gives the class of the next token, and
within the classes of the most frequent words, the word. All other words fall into tail classes by their last two bytes; a
tail word's probability within its class is its smoothed share there, so that every string has a probability. The network is a
gated recurrent unit in numpy; the state is carried across windows from a document's first token to its end.

Training is truncated backpropagation on all training documents, the longer ones in pieces of train_piece tokens that begin afresh: partitions train copies side by side,
and their weighted mean is the network. One task trains the copies' common start on documents of about start_tokens tokens before. Biases start at the counts' log shares, so that an
untrained network equals a class-wise unigram model. A copy learns from the documents in the order of its partition, so scores depend on how a table is cut into partitions.

The most frequent table_words words are broadcast with their counts. Occurrences of all others go, packed by block of documents, to
buckets by hash of the word, which count them over all training documents and send back sums per document. Those words are told apart by 64 bits of hash alone: among a billion of
them, some pair shares its hash with a probability of 3%, and would be counted as one word.

Cases: null and empty texts hold the end token alone; rows without id are held out iff crc32 of the empty text says so; repeated rows are scored each and counted each; extra
columns are ignored; without training documents all counts are 0.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import BLANKED, LOWER, byte_batches, documents, fold, numbered_words, text_buffer, written

END = b"\n"  # no word holds white space
TABLE = BLANKED[np.frombuffer(LOWER, np.uint8)]
SCHEMA = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
BLOCKS = "block long, bucket long, docs binary, held binary, tokens binary, known binary, base binary, model binary, words binary, owners binary, times binary"


@dataclass(frozen=True)
class Shape:
    """Sizes of the network and of its training."""

    classes: int = 16
    per_class: int = 40
    tails: int = 16
    embed: int = 16
    hidden: int = 24
    window: int = 24
    lanes: int = 512
    train_lanes: int = 256
    train_piece: int = 2048
    start_tokens: int = 1 << 20
    rounds: int = 1
    rate: float = 1.2e-2
    table_words: int = 1 << 17
    buffer_tokens: int = 1_500_000
    seed: int = 3

    @property
    def heads(self) -> int:
        return self.classes * self.per_class


def tail_class(word: bytes, tails: int) -> int:
    return zlib.crc32(word[-2:]) % tails


@lru_cache(maxsize=4)
def tail_tables(tails: int) -> tuple[np.ndarray, np.ndarray]:
    """tail_class by last byte, for words of one byte, and by the last two."""
    one = np.array([tail_class(bytes([a]), tails) for a in range(256)], np.int32)
    return one, np.array([tail_class(bytes([a, b]), tails) for a in range(256) for b in range(256)], np.int32)


def tail_classes(words: pa.BinaryArray, tails: int) -> np.ndarray:
    one, two = tail_tables(tails)
    bounds, data = text_buffer(words)
    end, last = bounds[1:], data[bounds[1:] - 1].astype(np.int64)
    return np.where(np.diff(bounds) > 1, two[256 * data[np.maximum(end - 2, 0)].astype(np.int64) + last], one[last])


@dataclass
class Lexicon:
    """Frequent words: number of each, and by number symbol (head words by rank, then tail classes) and log of count + 1/2; sizes of the corpus and tail classes."""

    number: dict[bytes, int]
    symbol: np.ndarray
    log_count: np.ndarray
    tokens: int
    types: int
    tail_log_size: np.ndarray
    head_counts: np.ndarray
    tail_counts: np.ndarray


def count_words(docs: DataFrame) -> DataFrame:
    """word, n over all rows of docs (text); the end token is the word of one line feed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def flush():
            return pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.binary()), pa.array(seen.values(), pa.int64())], ["word", "n"])

        for batch in byte_batches(batches):
            distinct, number, _ = numbered_words(batch.column("text"), TABLE)
            for w, n in zip(distinct.to_pylist(), np.bincount(number, minlength=len(distinct)).tolist(), strict=True):
                seen[w] += n
            seen[END] += batch.num_rows
            if len(seen) > 600_000:
                yield flush()
                seen.clear()
        yield flush()

    return docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def lexicon(counts: DataFrame, shape: Shape) -> Lexicon:
    """The table holds all words from the least count on that leaves at most table_words of them; counts are told apart by eighths of their log."""
    total = counts.agg(F.sum("n").alias("n"), F.count("*").alias("v")).first()
    step = F.floor(8 * F.log2("n")).cast("int")
    room, least = shape.table_words, None
    for r in sorted(counts.groupBy(step.alias("step")).count().collect(), key=lambda r: -r.step):  # at most 8 * 63 rows
        room -= r["count"]
        if room < 0:
            break
        least = r.step
    kept = counts.where(step >= least).collect() if least is not None else []
    frequent = sorted(((bytes(r.word), r.n) for r in kept), key=lambda x: (-x[1], x[0]))
    known = dict(frequent)
    head = [END, *[w for w, _ in frequent if w != END][: shape.heads - 1]]
    rank = {w: i for i, w in enumerate(head)}
    number = {w: i for i, (w, _) in enumerate(frequent)}
    symbol = np.array([rank[w] if w in rank else shape.heads + tail_class(w, shape.tails) for w, _ in frequent], np.int32)
    tail_n, tail_v = np.zeros(shape.tails), np.zeros(shape.tails)
    for r in counts.groupBy((F.crc32(F.substring("word", -2, 2)) % shape.tails).alias("tail")).agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect():
        tail_n[r.tail], tail_v[r.tail] = r.n or 0, r.v
    for w in head:
        if w in known:
            tail_n[tail_class(w, shape.tails)] -= known[w]
            tail_v[tail_class(w, shape.tails)] -= 1
    head_counts = np.array([known.get(w, 0) for w in head] + [0] * (shape.heads - len(head)), float)
    return Lexicon(number, symbol, np.log(np.array([n for _, n in frequent]) + 0.5), int(total.n or 0), int(total.v or 0), np.log(tail_n + 0.5 * (tail_v + 1)), head_counts, tail_n)


def start_weights(words: Lexicon, shape: Shape) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(shape.seed)
    e, h, c = shape.embed, shape.hidden, shape.classes + shape.tails
    draw = lambda *size: rng.normal(0, 1 / math.sqrt(size[-1] if len(size) > 2 else size[0]), size).astype(np.float32)
    grouped = words.head_counts.reshape(shape.classes, shape.per_class) + 0.5
    return {
        "embed": rng.normal(0, 0.3, (shape.heads + shape.tails, e)).astype(np.float32), "wx": draw(e, 3 * h), "wh": draw(h, 3 * h), "b": np.zeros(3 * h, np.float32),
        "wc": np.zeros((h, c), np.float32), "bc": np.log(np.append(grouped.sum(1), words.tail_counts + 0.5)).astype(np.float32),
        "ww": np.zeros((shape.classes, h, shape.per_class), np.float32), "bw": np.log(grouped).astype(np.float32),
    }


def log_softmax(x: np.ndarray) -> np.ndarray:
    x = x - x.max(-1, keepdims=True)
    return x - np.log(np.exp(x).sum(-1, keepdims=True))


def shares(x: np.ndarray) -> np.ndarray:
    """Softmax of x, which is overwritten."""
    x -= x.max(-1, keepdims=True)
    np.exp(x, out=x)
    x /= x.sum(-1, keepdims=True)
    return x


class Network:
    """The unit and its factored output. Symbols: head words by class, then one for each tail class."""

    def __init__(self, weights: dict[str, np.ndarray], shape: Shape):
        self.w, self.shape = weights, shape

    def states(self, inputs: np.ndarray, fresh: np.ndarray, h: np.ndarray, keep: np.ndarray | None = None) -> np.ndarray:
        """Hidden states of a window (steps, lanes); fresh lanes forget before the step. keep gets a step's former state, its part of the candidate, both gates, the candidate."""
        w, n = self.w, self.shape.hidden
        x = (w["embed"] @ w["wx"] + w["b"])[inputs]
        out = np.empty((*inputs.shape, n), np.float32)
        for t in range(len(inputs)):
            h = h * fresh[t][:, None]
            y = h @ w["wh"]
            gates = x[t, :, : 2 * n] + y[:, : 2 * n]
            np.negative(gates, out=gates)
            np.exp(gates, out=gates)
            gates += 1
            np.reciprocal(gates, out=gates)
            r, z = gates[:, :n], gates[:, n:]
            m = np.tanh(x[t, :, 2 * n :] + r * y[:, 2 * n :])
            if keep is not None:
                for i, part in enumerate((h, y[:, 2 * n :], r, z, m)):
                    keep[i, t] = part
            h = m + z * (h - m)
            out[t] = h
        return out

    def log_probs(self, h: np.ndarray, target: np.ndarray) -> np.ndarray:
        """Natural log of class, and for head words of word within class."""
        s = self.shape
        classes = np.where(target < s.heads, target // s.per_class, target - s.heads + s.classes)
        top = log_softmax(h @ self.w["wc"] + self.w["bc"])
        out = top[np.arange(len(target)), classes].astype(float)
        order = np.argsort(classes, kind="stable")
        cuts = np.searchsorted(classes[order], np.arange(s.classes + 1))
        for c in range(s.classes):
            rows = order[cuts[c] : cuts[c + 1]]
            if len(rows):
                inner = log_softmax(h[rows] @ self.w["ww"][c] + self.w["bw"][c])
                out[rows] += inner[np.arange(len(rows)), target[rows] - c * s.per_class]
        return out

    def gradient(self, inputs: np.ndarray, target: np.ndarray, fresh: np.ndarray, live: np.ndarray, h0: np.ndarray) -> tuple[dict[str, np.ndarray], np.ndarray]:
        """Gradient of the mean loss of a window's live tokens, and its last states."""
        s, w, n = self.shape, self.w, self.shape.hidden
        kept = np.empty((5, *inputs.shape, n), np.float32)
        hs = self.states(inputs, fresh, h0, kept)
        flat, t_flat, mask = hs.reshape(-1, n), target.reshape(-1), live.reshape(-1)
        scale = np.float32(1 / max(1, mask.sum()))
        classes = np.where(t_flat < s.heads, t_flat // s.per_class, t_flat - s.heads + s.classes)
        g = {k: np.zeros_like(v) for k, v in w.items()}
        d = shares(flat @ w["wc"] + w["bc"])
        d[np.arange(len(d)), classes] -= 1
        d *= (mask * scale)[:, None]
        g["wc"], g["bc"], dh = flat.T @ d, d.sum(0), d @ w["wc"].T
        order = np.argsort(at := np.where(mask, classes, s.classes + s.tails).astype(np.uint16), kind="stable")
        cuts = np.searchsorted(at[order], np.arange(s.classes + 1))
        for c in range(s.classes):
            rows = order[cuts[c] : cuts[c + 1]]
            if len(rows):
                own = flat[rows]
                d = shares(own @ w["ww"][c] + w["bw"][c])
                d[np.arange(len(rows)), t_flat[rows] - c * s.per_class] -= 1
                d *= scale
                g["ww"][c], g["bw"][c] = own.T @ d, d.sum(0)
                dh[rows] += d @ w["ww"][c].T
        dh = dh.reshape(hs.shape)
        h, y, r, z, m = kept
        # what a step's gradient is multiplied by, for all steps at once
        by_m, by_z, by_r = (1 - z) * (1 - m * m), (h - m) * z * (1 - z), y * r * (1 - r)
        carry, back = np.zeros_like(h0), np.ascontiguousarray(w["wh"].T)
        dx, dy = (np.empty((*inputs.shape, 3 * n), np.float32) for _ in range(2))
        for t in range(len(inputs) - 1, -1, -1):
            dt = dh[t] + carry
            dm = dt * by_m[t]
            dx[t, :, 2 * n :] = dm
            dx[t, :, n : 2 * n] = dt * by_z[t]
            dx[t, :, :n] = dm * by_r[t]
            dy[t, :, : 2 * n] = dx[t, :, : 2 * n]
            dy[t, :, 2 * n :] = dm * r[t]
            carry = (dt * z[t] + dy[t] @ back) * fresh[t][:, None]
        g["wh"] = h.reshape(-1, n).T @ dy.reshape(-1, 3 * n)
        # sums by input symbol first: all that comes before the gates is one row a symbol
        seen = inputs.reshape(-1).astype(np.uint16)
        order = np.argsort(seen, kind="stable")
        sorted_seen = seen[order]
        begin = np.flatnonzero(np.append(True, sorted_seen[1:] != sorted_seen[:-1]))
        symbols, rows = sorted_seen[begin], np.add.reduceat(dx.reshape(-1, 3 * n)[order], begin, axis=0)
        g["b"], g["wx"] = rows.sum(0), w["embed"][symbols].T @ rows
        g["embed"][symbols] = rows @ w["wx"].T
        return g, hs[-1]


def laid_out(sizes: np.ndarray, lanes: int) -> list[list[int]]:
    """Documents in lanes of about equal length, the longest lane first."""
    import heapq

    heap = [(0, i) for i in range(min(lanes, max(1, len(sizes))))]
    out: list[list[int]] = [[] for _ in heap]
    for d in np.argsort(-sizes, kind="stable").tolist():
        n, i = heapq.heappop(heap)
        out[i].append(d)
        heapq.heappush(heap, (n + int(sizes[d]), i))
    return sorted((x for x in out if x), key=lambda x: -sum(int(sizes[d]) for d in x))


def windows(symbols: list[np.ndarray], shape: Shape, lanes: int, even: bool = False) -> Iterator[tuple[np.ndarray, ...]]:
    """inputs, targets, fresh (0 where a document begins) and document of each token, window by window; finished lanes go.

    Held are a few numbers a token, in the order of the lanes, and one window, however long the longest document is. even: windows get longer as lanes
    get fewer, so that each has about as many tokens.
    """
    sizes = np.array([len(x) for x in symbols], np.int64)
    lay = laid_out(sizes, lanes)
    if not lay:
        return
    order = [d for x in lay for d in x]
    lengths = np.array([int(sizes[x].sum()) for x in lay])
    starts = np.cumsum(lengths) - lengths
    targets, owners = np.concatenate([symbols[d] for d in order]).astype(np.int32), np.repeat(np.array(order, np.int32), sizes[order])
    fresh = np.ones(len(targets), np.float32)
    fresh[np.cumsum(sizes[order]) - sizes[order]] = 0
    # a document begins after an end token; an idle place has document -1
    inputs = np.append(0, targets[:-1]).astype(np.int32) * (fresh > 0)
    at, longest = 0, int(lengths[0])
    while at < longest:
        n = int((lengths > at).sum())
        step = np.arange(at, at := min(longest, at + shape.window * (max(1, len(lay) // n) if even else 1)))[:, None]
        idle = step >= lengths[:n]
        place = np.where(idle, 0, starts[:n] + step)
        yield np.where(idle, 0, inputs[place]), np.where(idle, 0, targets[place]), np.where(idle, np.float32(0), fresh[place]), np.where(idle, -1, owners[place])


def document_logs(symbols: list[np.ndarray], network: Network) -> np.ndarray:
    """Natural log of each document's classes and head words."""
    total, h = np.zeros(len(symbols)), np.zeros((0, network.shape.hidden), np.float32)
    for inputs, target, fresh, owner in windows(symbols, network.shape, network.shape.lanes, even=True):
        n = inputs.shape[1]
        h = h[:n] if len(h) else np.zeros((n, network.shape.hidden), np.float32)
        hs = network.states(inputs, fresh, h)
        h = hs[-1]
        live = owner.reshape(-1) >= 0
        logs = network.log_probs(hs.reshape(-1, hs.shape[-1])[live], target.reshape(-1)[live])
        total += np.bincount(owner.reshape(-1)[live], logs, len(total))
    return total


def train_on(symbols: list[np.ndarray], network: Network) -> None:
    """One pass of truncated backpropagation with adaptive moments; states carry over from window to window."""
    w, shape = network.w, network.shape
    m, v = ({k: np.zeros_like(x) for k, x in w.items()} for _ in range(2))
    step, h = 0, np.zeros((0, shape.hidden), np.float32)
    for inputs, target, fresh, owner in windows(symbols, shape, shape.train_lanes):
        n = inputs.shape[1]
        h = h[:n] if len(h) else np.zeros((n, shape.hidden), np.float32)
        g, h = network.gradient(inputs, target, fresh, owner >= 0, h)
        step += 1
        norm = math.sqrt(sum(float((x * x).sum()) for x in g.values()))
        clip = min(1.0, 1.0 / (norm + 1e-9))
        for k in w:
            x = g[k] * clip
            m[k] = 0.9 * m[k] + 0.1 * x
            v[k] = 0.99 * v[k] + 0.01 * x * x
            w[k] -= shape.rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)


@dataclass
class Words:
    """A batch's distinct words, of each its table number (-1: none) and symbol, the words' numbers among them, and each text's bounds."""

    distinct: list[bytes]
    known: np.ndarray
    symbol: np.ndarray
    number: np.ndarray
    bounds: np.ndarray

    def documents(self) -> list[np.ndarray]:
        """Symbols of each text, with the end token's behind them."""
        flat = self.symbol[self.number]
        out = []
        for a, b in zip(self.bounds[:-1].tolist(), self.bounds[1:].tolist(), strict=True):
            own = np.zeros(b - a + 1, np.int32)
            own[:-1] = flat[a:b]
            out.append(own)
        return out


def read_words(texts: pa.StringArray, lex: Lexicon, shape: Shape) -> Words:
    words, number, bounds = numbered_words(texts, TABLE)
    distinct = words.to_pylist()
    known = np.fromiter(map(lex.number.get, distinct, repeat(-1)), np.int64, len(distinct))
    symbol = lex.symbol[known] if len(lex.symbol) else np.zeros(len(distinct), np.int32)
    if len(distinct):
        symbol = np.where(known < 0, shape.heads + tail_classes(words, shape.tails), symbol)
    return Words(distinct, known, symbol.astype(np.int32), number, bounds)


def fit(train: DataFrame, words, weights: dict[str, np.ndarray], shape: Shape) -> dict[str, np.ndarray]:
    """train: doc_id, text. A start from few documents in one task, so that copies begin close to each other, then rounds over all in all tasks, each a mean of its copies."""
    share = min(1.0, shape.start_tokens / max(1, words.value.tokens))
    some = train.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 31)) < F.lit(math.ceil(share * (1 << 31)))).select(F.col("text").cast("string").alias("text"))
    weights = mean_of_copies(some.distinct().repartition(1), words, weights, shape)
    for _ in range(shape.rounds):
        weights = mean_of_copies(train.select(F.col("text").cast("string").alias("text")), words, weights, shape)
    return weights


def mean_of_copies(texts: DataFrame, words, weights: dict[str, np.ndarray], shape: Shape, fan: int = 64) -> dict[str, np.ndarray]:
    """Each partition trains a copy on all its texts; weights are averaged by the tokens that copies have seen, `fan` copies to a task and step, the last few here."""
    names, sizes = list(weights), [weights[k].size for k in weights]
    shared = texts.sparkSession.sparkContext.broadcast(weights)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        network, seen, held, tokens = Network({k: x.copy() for k, x in shared.value.items()}, shape), 0, [], 0
        for batch in byte_batches(batches):
            for own in read_words(batch.column("text"), words.value, shape).documents():
                held += [own[at : at + shape.train_piece] for at in range(0, len(own), shape.train_piece)]
                tokens += len(own)
                if tokens >= shape.buffer_tokens:
                    train_on(held, network)
                    seen, held, tokens = seen + tokens, [], 0
        if held:
            train_on(held, network)
            seen += tokens
        if seen:
            flat = np.concatenate([network.w[k].reshape(-1) for k in names]).astype("<f8")
            yield pa.RecordBatch.from_arrays([pa.array([seen]), pa.array([(seen * flat).tobytes()], pa.binary())], ["seen", "total"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, total = 0, np.zeros(sum(sizes))
        for batch in batches:
            for n, raw in zip(batch.column("seen").to_pylist(), batch.column("total").to_pylist(), strict=True):
                seen, total = seen + n, total + np.frombuffer(raw, "<f8")
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array([seen]), pa.array([total.tobytes()], pa.binary())], ["seen", "total"])

    kind = "seen long, total binary"
    copies, n = texts.mapInArrow(run, kind), texts.rdd.getNumPartitions()
    while n > 16:
        n = -(-n // fan)
        copies = copies.repartition(n).mapInArrow(add, kind)
    rows = copies.collect()  # at most 16, each of the network's size
    if not rows:
        return weights
    flat = (sum(np.frombuffer(r.total, "<f8") for r in sorted(rows)) / sum(r.seen for r in rows)).astype(np.float32)
    return {k: part.reshape(weights[k].shape) for k, part in zip(names, np.split(flat, np.cumsum(sizes)[:-1]), strict=True)}


def put(x: np.ndarray, kind: str) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(np.asarray(x).astype(kind).tobytes())


def got(raw: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), kind)


def score_blocks(docs: DataFrame, words, weights, shape: Shape, buckets: int) -> DataFrame:
    """Blocks of scored documents (bucket null), and the occurrences of words outside the table by bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex, network = words.value, Network(weights.value, shape)
        base_block, made = TaskContext.get().partitionId() << 33, 0
        digest, log_count, log_tail = xxhash.xxh64_intdigest, lex.log_count, lex.tail_log_size
        ids: list = []
        held: list = []
        rows: list[tuple] = []
        symbols: list[np.ndarray] = []
        rare: list[tuple[np.ndarray, ...]] = []
        tokens = 0

        def flush():
            model = document_logs(symbols, network) + np.array([r[3] for r in rows])
            out = [(base_block + made, None, put([NO_ID if i is None else i for i in ids], "<i8"), bytes(held), put([r[0] for r in rows], "<i8"), put([r[1] for r in rows], "<i8"), put([r[2] for r in rows], "<f8"), put(model, "<f8"), None, None, None)]
            key, owner, times = (np.concatenate(x) for x in zip(*rare, strict=True))
            bucket = (key % np.uint64(buckets)).astype(np.int64)
            order = np.lexsort((owner, key, bucket))
            cuts = np.searchsorted(bucket[order], np.arange(buckets + 1))
            for b in range(buckets):
                at = order[cuts[b] : cuts[b + 1]]
                if len(at):
                    out.append((base_block + made, b, None, bytes(held), None, None, None, None, put(key[at], "<u8"), put(owner[at], "<u4"), put(times[at], "<u4")))
            kinds = [pa.int64(), pa.int64(), *[pa.binary()] * 9]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], [f.split()[0] for f in BLOCKS.split(", ")])

        end = lex.number.get(END)
        end_log = math.log(0.5) if end is None else float(log_count[end])
        for batch in byte_batches(batches):
            own = read_words(batch.column("text"), lex, shape)
            n, d = np.diff(own.bounds), len(own.bounds) - 1
            doc, sym, known = np.repeat(np.arange(d), n), own.symbol[own.number], own.known[own.number]
            there, tail = known >= 0, sym >= shape.heads
            logs = np.where(there, log_count[known], 0.0) if len(log_count) else np.zeros(len(known))
            # tail words of the table give their count's log to both sums; those outside get it from the buckets
            inner = np.bincount(doc, np.where(tail, logs - log_tail[np.where(tail, sym - shape.heads, 0)], 0.0), d)
            rows += zip((n + 1).tolist(), (np.bincount(doc, there, d).astype(int) + (end is not None)).tolist(), (np.bincount(doc, logs, d) + end_log).tolist(), inner.tolist(), strict=True)
            pair, times = np.unique(doc[~there] * len(own.distinct) + own.number[~there], return_counts=True)
            word = pair % max(1, len(own.distinct))
            digests = np.zeros(len(own.distinct), np.uint64)
            some = np.unique(word)
            digests[some] = [digest(own.distinct[i], 42) for i in some.tolist()]
            rare.append((digests[word], len(ids) + pair // max(1, len(own.distinct)), times))
            ids += batch.column("doc_id").to_pylist()
            held += batch.column("held_out").to_pylist()
            symbols += own.documents()
            tokens += int(n.sum()) + d
            if tokens >= shape.buffer_tokens:
                yield flush()
                made += 1
                ids, held, rows, symbols, rare, tokens = [], [], [], [], [], 0
        if ids:
            yield flush()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), (fold() == 1).alias("held_out"), F.col("text").cast("string").alias("text")).mapInArrow(run, BLOCKS)


NO_ID = np.iinfo(np.int64).min


def count_rare(table: pa.Table) -> pa.Table:
    """Of one bucket: counts its words over training documents, and sums logs and known occurrences per document."""
    rows = table.select(["block", "held", "words", "owners", "times"]).sort_by("block").to_pylist()
    key, owner, times = ([got(r[c], k) for r in rows] for c, k in (("words", "<u8"), ("owners", "<u4"), ("times", "<u4")))
    train = [1 - np.frombuffer(r["held"], np.uint8)[o] for r, o in zip(rows, owner, strict=True)]
    _, name = np.unique(np.concatenate(key), return_inverse=True)
    n = np.bincount(name, np.concatenate(times) * np.concatenate(train))
    log = np.log(n + 0.5)
    out, at = [], 0
    for r, o, t in zip(rows, owner, times, strict=True):
        own = name[at : at + len(o)]
        at += len(o)
        who, back = np.unique(o, return_inverse=True)
        out.append((r["block"], put(who, "<u4"), put(np.bincount(back, t * log[own]), "<f8"), put(np.bincount(back, t * (n[own] > 0)), "<i8")))
    return pa.table(dict(zip(["block", "who", "logs", "seen"], zip(*out, strict=True), strict=True)), schema=pa.schema([("block", pa.int64()), ("who", pa.binary()), ("logs", pa.binary()), ("seen", pa.binary())]))


def score_documents(docs: DataFrame, shape: Shape = Shape(), bucket_bytes: int = 16 << 20) -> DataFrame:
    """One row for each row of docs (doc_id, text)."""
    sc = docs.sparkSession.sparkContext
    train = docs.where(fold() != 1)
    counts = written(count_words(train), "counts")
    lex = lexicon(counts, shape)
    words = sc.broadcast(lex)  # at most table_words words
    weights = sc.broadcast(fit(train, words, start_weights(lex, shape), shape))
    size = docs.agg(F.sum(F.octet_length(F.col("text").cast("string")))).first()[0] or 0
    buckets = max(12, size // bucket_bytes)
    blocks = written(score_blocks(docs, words, weights, shape, buckets), "scored")
    rare = blocks.where("bucket is not null").groupBy("bucket").applyInArrow(count_rare, "block long, who binary, logs binary, seen binary")
    rare = rare.groupBy("block").agg(F.sort_array(F.collect_list(F.struct("who", "logs", "seen"))).alias("rare"))
    per_token = math.log(lex.tokens + 0.5 * (lex.types + 1))
    total = lex.tokens

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                ids, n, known, base, model = got(r["docs"], "<i8"), got(r["tokens"], "<i8"), got(r["known"], "<i8").copy(), got(r["base"], "<f8").copy(), got(r["model"], "<f8").copy()
                for x in r["rare"] or []:
                    who, logs = got(x["who"], "<u4"), got(x["logs"], "<f8")
                    known[who] += got(x["seen"], "<i8")
                    base[who] += logs
                    model[who] += logs
                arrays = [pa.array([None if i == NO_ID else i for i in ids.tolist()], pa.int64()), pa.array([bool(h) for h in r["held"]]), pa.array(n), pa.array(known), pa.array(np.full(len(n), total)), pa.array((base - n * per_token) / math.log(10)), pa.array(model / math.log(10))]
                yield pa.RecordBatch.from_arrays(arrays, [f.split()[0] for f in SCHEMA.split(", ")])

    return blocks.where("bucket is null").select("block", "docs", "held", "tokens", "known", "base", "model").join(rare, "block", "left").mapInArrow(run, SCHEMA)


def op2_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(documents(spark, sf_dir).select("doc_id", "text"))
