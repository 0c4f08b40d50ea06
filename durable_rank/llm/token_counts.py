"""Token counts by the whole-token shortcut.

Offline, every vocabulary string is merged on its own; those that end as one token form the whole-token set. A text is cut
into pre-tokens; a pre-token in that set counts one without merging, and only the rest is merged. Texts are first cut at
single blanks between non-blank characters (the cutting pattern can't join across those), so that repeated pieces are
looked up at once.

Cases: null and empty texts have 0 bytes and 0 tokens; repeated rows each give a row; extra columns are ignored; special
strings inside a text are one token each, as in the library's default; very long pre-tokens are merged with a heap.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession

from durable_rank.llm.common import documents, small_batches

#: Fixed value: the byte-level pre-token pattern of this vocabulary.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
TOKEN_LIMIT = 1024
MEMO = 400_000
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: visible bytes for themselves, others from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in own else next(spare)) for b in range(256)]


class ByteMerges:
    """Vocabulary, merge ranks and specials of a byte-level BPE file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.vocab: dict[str, int] = spec["model"]["vocab"]
        self.ranks = {tuple(m if isinstance(m, list) else m.split(" ")): r for r, m in enumerate(spec["model"]["merges"])}
        self.special = sorted((t["content"] for t in spec["added_tokens"]), key=len, reverse=True)
        self.letters = byte_alphabet()
        self.whole: frozenset[str] = frozenset()

    def symbols(self, piece: str) -> list[str]:
        letters = self.letters
        return [letters[b] for b in piece.encode("utf-8")]

    def merged(self, parts: list[str]) -> int:
        """Number of tokens left after all merges, lowest rank first, leftmost first among equals."""
        if len(parts) > 48:
            return self._merged_long(parts)
        ranks = self.ranks
        while len(parts) > 1:
            best = min((r for r in map(ranks.get, zip(parts, parts[1:], strict=False)) if r is not None), default=None)
            if best is None:
                break
            out, i, n = [], 0, len(parts)
            while i < n:
                if i + 1 < n and ranks.get((parts[i], parts[i + 1])) == best:
                    out.append(parts[i] + parts[i + 1])
                    i += 2
                else:
                    out.append(parts[i])
                    i += 1
            parts = out
        return len(parts)

    def _merged_long(self, parts: list[str]) -> int:
        n, ranks = len(parts), self.ranks
        parts, after, before = list(parts), list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r, i, parts[i], parts[i + 1]) for i in range(n - 1) if (r := ranks.get((parts[i], parts[i + 1]))) is not None]
        heapq.heapify(heap)
        left = n
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if parts[i] != a or j >= n or parts[j] != b:
                continue
            parts[i], parts[j], left = a + b, "", left - 1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
            for x, y in ((before[i], i), (i, k)):
                if x >= 0 and y < n and (r := ranks.get((parts[x], parts[y]))) is not None:
                    heapq.heappush(heap, (r, x, parts[x], parts[y]))
        return left

    def fast_merger(self):
        """Merges a pre-token in native code where ids follow the order of merges, as ranks; else as above."""
        import tiktoken

        back = {c: b for b, c in enumerate(self.letters)}
        ranks = {bytes(back[c] for c in t): i for t, i in self.vocab.items() if t not in self.special and all(c in back for c in t)}
        made = sorted(self.ranks, key=self.ranks.__getitem__)
        ids = [self.vocab[a + b] for a, b in made]
        if ids != sorted(ids) or ids and ids[0] < 256 or len(ids) + 256 != len(ranks):
            return lambda piece: self.merged(self.symbols(piece))
        own = tiktoken.Encoding("own", pat_str="(?s:.+)", mergeable_ranks=ranks, special_tokens={})  # a pre-token stays whole
        return lambda piece: len(own.encode_ordinary(piece))

    def prove_whole(self) -> frozenset[str]:
        """Texts of the vocabulary strings that alone are one pre-token and merge to one token."""
        back, cut, found = {c: b for b, c in enumerate(self.letters)}, regex.compile(PRE_TOKEN), []
        for token in self.vocab:
            if token in self.special or any(c not in back for c in token):
                continue
            try:
                text = bytes(back[c] for c in token).decode("utf-8")
            except UnicodeDecodeError:
                continue
            if cut.findall(text) == [text] and self.merged(list(token)) == 1:
                found.append(text)
        self.whole = frozenset(found)
        return self.whole


class Counter:
    """Counts tokens of texts. Two generations of looked-up pieces are kept: frequent ones stay, and memory is bounded."""

    def __init__(self, path: str, whole: frozenset[str]):
        self.merges, self.whole = ByteMerges(path), whole
        self.cut = regex.compile(PRE_TOKEN)
        self.at_special = regex.compile("|".join(map(regex.escape, self.merges.special))) if self.merges.special else None
        self.near_blank = regex.compile(r" [\s\x1c-\x1f]|[\s\x1c-\x1f] ")
        self.blank = regex.compile(r"(?<=[^\s\x1c-\x1f]) (?=[^\s\x1c-\x1f])")
        self.merged = self.merges.fast_merger()
        outer = self

        class Memo(dict):
            def __init__(self):
                self.old: dict[str, int] = {}

            def __missing__(self, piece: str) -> int:
                n = self.old.get(piece)
                if n is None:
                    n = outer.exact(piece)
                if len(piece) <= 64:
                    if len(self) >= MEMO:
                        self.old = dict(self)
                        self.clear()
                    self[piece] = n
                return n

        self.memo = Memo()
        self.rest: dict[str, int] = {}

    def exact(self, text: str) -> int:
        """Whole tokens count one; the rest is merged."""
        whole, rest = self.whole, self.rest
        if text in whole:
            return 1
        n = 0
        for piece in [text] if text[:1] == " " and text[1:].isalpha() else self.cut.findall(text):
            if piece in whole:
                n += 1
            elif piece in rest:
                n += rest[piece]
            else:
                n += (k := self.merged(piece))
                if len(piece) <= 64:
                    if len(rest) >= MEMO:
                        rest.clear()
                    rest[piece] = k
        return n

    def plain(self, text: str) -> int:
        if not text:
            return 0
        if text[0] == " " or text[-1] == " " or self.near_blank.search(text):
            first, *others = self.blank.split(text)
        else:
            first, *others = text.split(" ")
        # the blank belongs to the piece that follows it
        return self.exact(first) + sum(map(self.memo.__getitem__, [" " + x for x in others]))

    def count(self, text: str) -> int:
        special = self.at_special
        if special is None or not any(s in text for s in self.merges.special):
            return self.plain(text)
        found = len(special.findall(text))
        return found + sum(map(self.plain, special.split(text)))


_LOADED: dict[str, Counter] = {}


def token_counts(docs: DataFrame, path: str, limit: int = TOKEN_LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of every row of docs (doc_id, text). One scan, no shuffle."""
    whole = docs.sparkSession.sparkContext.broadcast(ByteMerges(path).prove_whole())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _LOADED.get(path)
        if counter is None:
            counter = _LOADED[path] = Counter(path, whole.value)
        for batch in small_batches(batches):
            text = batch.column("text")
            n = [counter.count(x) if x else 0 for x in text.to_pylist()]
            size = pc.fill_null(pc.cast(pc.binary_length(text), pa.int64()), 0)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), size, pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(run, SCHEMA)


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from durable_rank import _tokenizer_assets

    return token_counts(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))
