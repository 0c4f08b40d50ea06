"""Vector bin packing of examples into training sequences.

Each example is a vector (tokens, segments, loss-bearing tokens). The open sequence takes, among the pooled examples that fit
in every dimension, the one whose vector has the largest dot product with what is left of the limits, both taken relative to
the limits. When none fits, the example with the most tokens is cut so that the sequence becomes full. Examples longer than
a sequence give full sequences first. A task packs the rows it reads; nothing is shuffled and the pool is bounded. What is
left at the end of a task, or when the segment limit closes a sequence early, is cut into sequences whose lengths are powers of two,
which need no padding.

For documents every token bears loss, so the loss limit equals the token limit; pack_conversations marks the tokens of one role, and all
three limits bind.

Cases: a null or empty text is its closing id alone; an example without tokens gets no piece; repeated rows are packed each;
extra columns are ignored; an empty table gives no rows. Sequence ids are unique in a result: the task's number times 2^33
plus a counter.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import BLANKED, byte_batches, documents, numbered_words, text_buffer
from durable_rank.llm.token_counts import byte_alphabet

MEMO = 200_000
TURNS = 64
LONG = 256
#: Fixed value: white space in ASCII, as the library cuts at it.
BLANKS = b" \t\n\v\f\r"
SPACE = np.array([b in BLANKS for b in range(256)])
#: What the arithmetic on bytes leaves to the library: marks of special tokens and contractions, control characters, and all letters beyond Latin Extended-A ...
ODD = np.array([b < 32 and b not in BLANKS or b in b"<'\x7f" or b == 0xC2 or b >= 0xC6 for b in range(256)])
#: ... and, among its two-byte characters, the two signs and the one capital that isn't lower-cased to one character.
PAIR = np.zeros((256, 256), bool)
PAIR[0xC3, [0x97, 0xB7]] = PAIR[0xC4, 0xB0] = True
#: Kinds of bytes, as the vocabulary's pre-tokens tell them apart: line ends, letters, digits (each alone), marks.
LETTER, DIGIT, MARK = 1, 2, 3
KIND = np.array([0 if b == 10 else DIGIT if 48 <= b <= 57 else LETTER if 65 <= b <= 90 or 97 <= b <= 122 or b >= 128 else MARK for b in range(256)], np.uint8)
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


@dataclass(frozen=True)
class Limits:
    """What one sequence may hold. loss: tokens that bear loss; None: as many as tokens."""

    tokens: int = 4096
    segments: int = 512
    loss: int | None = None
    pool: int = 2048


class DotPacker:
    """Streaming packer over one task's examples; place(key, start, length, sequence, offset) gets every piece.

    loss of an example: prefix sums of its loss marks (length tokens + 1), or None where every token bears loss.
    """

    def __init__(self, limits: Limits, place):
        self.lim, self.place = limits, place
        self.loss_cap = limits.tokens if limits.loss is None else limits.loss
        self.caps = np.array([limits.tokens, limits.segments, self.loss_cap], float)
        self.keys: list = []
        self.at: list[int] = []
        self.size: list[int] = []
        self.marks: list = []
        self.sequence = 0
        self.open: list[tuple] = []
        self.used = np.zeros(3)

    def _loss(self, marks, start: int, length: int) -> int:
        return length if marks is None else int(marks[start + length] - marks[start])

    def _fitting(self, marks, start: int, length: int, tokens: int, loss: int) -> int:
        """Longest cut from start within both limits."""
        n = min(length, tokens)
        if marks is None:
            return min(n, loss)
        return min(n, int(np.searchsorted(marks[start : start + length + 1], marks[start] + loss, "right")) - 1)

    def add(self, key, length: int, marks=None) -> None:
        start, lim = 0, self.lim
        while length - start >= lim.tokens and self._loss(marks, start, lim.tokens) <= self.loss_cap:
            self.place(key, start, lim.tokens, self.sequence, 0)
            self.sequence += 1
            start += lim.tokens
        while start < length:
            n = self._fitting(marks, start, length - start, lim.tokens, self.loss_cap)
            n = max(n, 1)
            self.keys.append(key), self.at.append(start), self.size.append(n), self.marks.append(marks)
            start += n
            if len(self.keys) >= lim.pool:
                self._drain(lim.pool // 2)

    def _drain(self, keep: int) -> None:
        n = len(self.keys)
        if not n:
            return
        size, at = np.array(self.size), np.array(self.at)
        loss = np.array([self._loss(m, a, s) for m, a, s in zip(self.marks, self.at, self.size, strict=True)])
        alive, left = np.ones(n, bool), n
        while left > keep:
            rest = self.caps - self.used
            if rest[0] < 1 or rest[1] < 1:
                self._close()
                continue
            if (i := self.choose(size, loss, alive, rest)) is not None:
                self._take(self.keys[i], int(at[i]), int(size[i]), int(loss[i]))
                alive[i], left = False, left - 1
                continue
            i = int(np.argmax(np.where(alive, size, -1)))
            cut = self._fitting(self.marks[i], int(at[i]), int(size[i]), int(rest[0]), int(rest[2]))
            if cut < 1:
                self._close()
                continue
            part = self._loss(self.marks[i], int(at[i]), cut)
            self._take(self.keys[i], int(at[i]), cut, part)
            at[i] += cut
            size[i] -= cut
            loss[i] -= part
        for name in ("keys", "marks"):
            setattr(self, name, [x for x, a in zip(getattr(self, name), alive, strict=True) if a])
        self.at, self.size = at[alive].tolist(), size[alive].tolist()

    def choose(self, size: np.ndarray, loss: np.ndarray, alive: np.ndarray, rest: np.ndarray) -> int | None:
        """Of the examples that fit in all dimensions, the first whose vector has the largest dot product with what is left."""
        fits = alive & (size <= rest[0]) & (loss <= rest[2])
        if not fits.any():
            return None
        caps = np.maximum(self.caps, 1)
        gain = size * (rest[0] / caps[0] ** 2) + rest[1] / caps[1] ** 2 + loss * (rest[2] / caps[2] ** 2)
        return int(np.argmax(np.where(fits, gain, -1.0)))

    def _take(self, key, start: int, length: int, loss: int) -> None:
        self.open.append((key, start, length))
        self.used += (length, 1, loss)

    def _close(self) -> None:
        """Write the open sequence; one that isn't full goes into sequences of power-of-two lengths."""
        total = int(self.used[0])
        room = self.lim.tokens if total == self.lim.tokens else 1 << max(total.bit_length() - 1, 0)
        offset = 0
        for key, start, length in self.open:
            while length:
                n = min(length, room - offset)
                self.place(key, start, n, self.sequence, offset)
                start, length, offset, total = start + n, length - n, offset + n, total - n
                if offset == room:
                    self.sequence, offset = self.sequence + 1, 0
                    room = 1 << max(total.bit_length() - 1, 0)
        self.open, self.used = [], np.zeros(3)

    def finish(self) -> None:
        self._drain(0)
        if self.open:
            self._close()


class WordIds:
    """Token ids of texts by the tokenizers library; words between white space are independent, so each distinct one of a batch is merged once.

    Plain words, of Latin letters, digits and marks, are lower-cased and cut into pre-tokens by arithmetic on their bytes, and merged all at once with
    the library's own merges, each pre-token ending at its end-of-word token. All others go to the library as they are; a bounded table keeps them.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        self.native = self._word_merges(path)
        self.memo: dict[bytes, bytes] = {}

    def _word_merges(self, path: str):
        """The same merges over bytes, the end of a word being a zero byte that joins its last byte before all else; ids by rank."""
        import tiktoken

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)["model"]
        back = {c: bytes([b]) for b, c in enumerate(byte_alphabet())}
        raw = lambda t: b"".join(back[c] for c in t.removesuffix("</w>")) + (b"\0" if t.endswith("</w>") else b"")
        tokens = [*back, *(c + "</w>" for c, b in back.items() if b != b"\0")]
        for m in spec["merges"]:
            a, b = m if isinstance(m, list) else m.split(" ")
            tokens.append(a + b)
        ranks: dict[bytes, int] = {}
        ids = []
        for t in tokens:
            if (r := raw(t)) not in ranks:
                ranks[r] = len(ids)
                ids.append(spec["vocab"][t])
        self.by_rank, self.line = np.array(ids, "<u4"), ranks[b"\n"]
        return tiktoken.Encoding("words", pat_str="[^\0\n]+\0|\n", mergeable_ranks=ranks, special_tokens={})

    def ids(self, texts: pa.StringArray, end: int) -> list[bytes]:
        """Ids of each text (null: empty) and then end, as little-endian unsigned 32-bit.

        Words are found in the texts' bytes, each with the white space behind it, and numbered by Arrow.
        """
        tail = end.to_bytes(4, "little")
        words, number, bounds = numbered_words(texts, BLANKED)
        if not len(number):
            return [tail] * len(texts)
        ids, first, size = self.words(words)
        many = size[number]
        ends = np.cumsum(many)
        whole = ids[np.repeat(first[number] - ends + many, many) + np.arange(ends[-1])].tobytes()
        cuts = (4 * np.append(0, ends)[bounds]).tolist()
        return [whole[a:b] + tail for a, b in zip(cuts, cuts[1:], strict=False)]

    def words(self, words: pa.BinaryArray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of the words, each of which may end in white space, and of each word its first place in them and their number."""
        bounds, data = text_buffer(words)
        keep = ~SPACE[data]
        far = np.flatnonzero(ODD[data] | np.append(PAIR[data[:-1], data[1:]], False))
        odd = np.unique(np.append(np.searchsorted(bounds, far, "right") - 1, np.flatnonzero(np.diff(bounds) > LONG)))
        other = [bytes(data[bounds[i] : bounds[i + 1]]).strip(BLANKS) for i in odd.tolist()]
        for i in odd.tolist():
            keep[bounds[i] : bounds[i + 1]] = False
        # one line a word; odd ones leave theirs empty
        left = np.append(0, np.cumsum(keep))[bounds[1:]]
        low = np.frombuffer(np.insert(data[keep], left, 10).tobytes().decode().lower().encode(), np.uint8)
        kind = KIND[low]
        last = np.flatnonzero((kind[:-1] > 0) & ((kind[1:] != kind[:-1]) | (kind[:-1] == DIGIT)))
        rank = self.native.encode_to_numpy(np.insert(low, last + 1, 0).tobytes().decode(), disallowed_special=())
        ids = self.by_rank[rank]
        stops = np.flatnonzero(rank == self.line)
        first = np.append(0, stops[:-1] + 1)
        size = stops - first
        if other:
            raw = self.others(other)
            size[odd] = np.fromiter(map(len, raw), np.int64, len(raw)) // 4
            first[odd] = len(ids) + np.cumsum(size[odd]) - size[odd]
            ids = np.append(ids, np.frombuffer(b"".join(raw), "<u4"))
        return ids, first, size

    def others(self, words: list[bytes]) -> list[bytes]:
        if len(self.memo) > MEMO:
            self.memo = {}
        new = list(set(words).difference(self.memo))
        found = self.lib.encode_batch([w.decode() for w in new], add_special_tokens=False)
        own = dict(zip(new, (np.array(e.ids, "<u4").tobytes() for e in found), strict=True))
        self.memo.update((w, i) for w, i in own.items() if len(w) <= LONG)
        return [self.memo[w] if w in self.memo else own[w] for w in words]


_LOADED: dict[str, WordIds] = {}


def loaded(path: str) -> WordIds:
    """The words' table of this worker; it stays from task to task."""
    if path not in _LOADED:
        _LOADED[path] = WordIds(path)
    return _LOADED[path]


def packed(examples: Iterator[tuple[tuple, bytes, np.ndarray | None]], limits: Limits, names: list[str]) -> Iterator[pa.RecordBatch]:
    """Pieces of one task's examples (key, ids, prefix sums of loss marks); names: the key's columns, then a piece's."""
    base, out = TaskContext.get().partitionId() << 33, []

    def place(example, start: int, n: int, sequence: int, offset: int) -> None:
        key, ids, marks = example
        own = () if marks is None else (int(marks[start + n] - marks[start]),)
        out.append((*key, start, n, zlib.crc32(memoryview(ids)[4 * start : 4 * (start + n)]), len(ids) // 4, base + sequence, offset, *own))

    def flush() -> pa.RecordBatch:
        columns = [pa.array(c, pa.int64()) for c in zip(*out, strict=True)]
        out.clear()
        return pa.RecordBatch.from_arrays(columns, names)

    packer = DotPacker(limits, place)
    for example in examples:
        packer.add(example, len(example[1]) // 4, example[2])
        if len(out) > 4096:
            yield flush()
    packer.finish()
    if out:
        yield flush()


def pack_documents(docs: DataFrame, path: str, limits: Limits = Limits(), end_id: int = 2) -> DataFrame:
    """One row per piece of the documents' ids (doc_id, text), with the place it has in its sequence. Every token bears loss."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = loaded(path)
        examples = (((doc,), ids, None) for b in byte_batches(batches) for doc, ids in zip(b.column("doc_id").to_pylist(), words.ids(b.column("text"), end_id), strict=True))
        yield from packed(examples, limits, [f.split()[0] for f in SCHEMA.split(", ")])

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(run, SCHEMA)


def pack_conversations(turns: DataFrame, path: str, limits: Limits = Limits(loss=1024), bears: tuple[str, ...] = ("assistant",), end_id: int = 2) -> DataFrame:
    """Instruction data (conv_id, turn, role, text): pieces of conversations, where only tokens of the roles that bear loss count against the loss limit.

    A conversation's turns follow each other by turn number, each closed by end_id. An example is a run of up to TURNS turns of a conversation, numbered by part,
    so that a long conversation is dealt to many tasks; a part of more than 16 sequences gives several examples, each with starts of its own.
    """
    part = F.coalesce(F.floor(F.col("turn").cast("long") / TURNS), F.lit(-1))
    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), part.alias("part"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").isin(*bears), F.lit(False)).alias("bears"), F.col("text").cast("string").alias("text"))
    dealt = rows.repartition("conv_id", "part").sortWithinPartitions("conv_id", "part", "turn", "bears", "text")
    names = ["conv_id", "part", *(f.split()[0] for f in SCHEMA.split(", ")[1:]), "loss_tokens"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, most = loaded(path), 16 * limits.tokens

        def examples() -> Iterator[tuple[tuple, bytes, np.ndarray]]:
            own, held, marks = None, [], [0]
            for b in byte_batches(batches):
                keys = zip(b.column("conv_id").to_pylist(), b.column("part").to_pylist(), strict=True)
                for key, lossy, ids in zip(keys, b.column("bears").to_pylist(), words.ids(b.column("text"), end_id), strict=True):
                    if held and (key != own or len(marks) > most):
                        yield own, b"".join(held), np.array(marks)
                        held, marks = [], [0]
                    own = key
                    held.append(ids)
                    n = len(ids) // 4
                    marks.extend(range(marks[-1] + 1, marks[-1] + n + 1) if lossy else [marks[-1]] * n)
            if held:
                yield own, b"".join(held), np.array(marks)

        yield from packed(examples(), limits, names)

    return dealt.mapInArrow(run, ", ".join(f"{n} long" for n in names))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from durable_rank import _tokenizer_assets

    return pack_documents(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))
