"""Score-ordered lists read from the top, and lines of disjoint segments."""

from __future__ import annotations

import time
from array import array
from bisect import bisect_right
from collections.abc import Callable, Iterator
from dataclasses import dataclass, fields
from itertools import pairwise
from operator import itemgetter

import numpy as np


@dataclass
class Trace:
    """What a search did. entries counts live bookkeeping; pieces are parts of the interval kept apart; tests are looks at a piece's, or the whole interval's, stop condition.

    pages, repeated_pages and false_hits count what was read of a tree of boxes: nodes, those of them read before by another source, and postings outside the query.
    """

    accesses: int = 0
    overlapping: int = 0
    pieces: int = 0
    peak_entries: int = 0
    inserts: int = 0
    removals: int = 0
    tests: int = 0
    pages: int = 0
    repeated_pages: int = 0
    false_hits: int = 0

    def entries(self, n: int) -> None:
        self.peak_entries = max(self.peak_entries, n)


TRACE = [f.name for f in fields(Trace)]


class Unread(Exception):
    """A search came to a posting that its lists' prefixes don't hold."""


BLOCK = 1024  # postings of a prefix that become tuples at a time
STEP = 1 << 17  # postings of a feed that come in at a time


class Prefix:
    """The best postings of a list in columns, in the order of a cursor. It is as long as the whole list, whose counts by region are known; what lies beyond the prefix raises Unread."""

    def __init__(self, columns: list, counts: dict[str, int]):
        self.columns, self.counts = columns, counts
        self.n = sum(counts.values())
        self.first, self.rows = 0, []

    @classmethod
    def of(cls, score, obj, version, a, b, counts: dict[str, int]) -> Prefix:
        order = np.lexsort((a, version, obj, -score))
        return cls([np.asarray(x, dtype="int64")[order] for x in (score, obj, version, a, b)], counts)

    def __len__(self) -> int:
        return self.n

    def __getitem__(self, i: int) -> tuple:
        if 0 <= (at := i - self.first) < len(self.rows):
            return self.rows[at]
        if i >= len(self.columns[0]):
            raise Unread if i < self.n else IndexError
        self.first, self.rows = i, list(zip(*(x[i : i + BLOCK].tolist() for x in self.columns), strict=True))
        return self.rows[0]

    def by_region(self, qb: int, qe: int) -> Callable[..., Prefix]:
        """Makes the list of some regions only."""
        early, late = self.columns[3] <= qb, self.columns[4] >= qe
        number = np.where(early, np.where(late, 0, 1), np.where(late, 2, 3))

        def part(*names: str) -> Prefix:
            held = np.isin(number, [("I", "II", "III", "IV").index(x) for x in names])
            return Prefix([x[held] for x in self.columns], {x: self.counts[x] for x in names})

        return part


class Numbers:
    """Numbers of versions (object, version), given as they come in: sorted columns in place of a dictionary of tuples."""

    def __init__(self):
        # of objects, versions and pairs of their numbers: what is known, ascending, and its numbers
        self.known = [(np.empty(0, "int64"), np.empty(0, "int32")) for _ in range(3)]
        self.obj, self.version = array("q"), array("q")  # by number

    def __len__(self) -> int:
        return len(self.obj)

    def _of(self, place: int, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The numbers of values, and where in them those are that weren't known, in the order of their numbers."""
        keys, numbers = self.known[place]
        own, first, back = np.unique(values, return_index=True, return_inverse=True)
        at = np.searchsorted(keys, own)
        new = np.ones(len(own), bool)
        new[at < len(keys)] = keys[at[at < len(keys)]] != own[at < len(keys)]
        found = np.empty(len(own), "int32")
        found[~new] = numbers[at[~new]]
        found[new] = np.arange(len(keys), len(keys) + int(new.sum()))
        self.known[place] = (np.insert(keys, at[new], own[new]), np.insert(numbers, at[new], found[new]))
        return found[back], first[new]

    def of(self, obj: np.ndarray, version: np.ndarray) -> np.ndarray:
        o, v = self._of(0, obj)[0].astype("int64"), self._of(1, version)[0]
        found, first = self._of(2, o << 32 | v)
        self.obj.frombytes(obj[first].astype("int64").tobytes())
        self.version.frombytes(version[first].astype("int64").tobytes())
        return found

    def find(self, obj: int, version: int) -> int:
        """The number of a version that came in."""
        o, v = (int(numbers[np.searchsorted(keys, x)]) for (keys, numbers), x in zip(self.known, (obj, version), strict=False))
        keys, numbers = self.known[2]
        return int(numbers[np.searchsorted(keys, o << 32 | v)])


class Feed:
    """Lists that come in while they are read: batches of postings, each list's in the order of a cursor. A search takes no more of them than it reads, and a step ahead."""

    def __init__(self, batches: Iterator[tuple[np.ndarray, ...]], counts: list[dict[str, int]], times: str = "int64"):
        """batches: list, score, object, version, a, b. times: the type that a and b are kept in."""
        self.batches, self.numbers, self.times, self.took = batches, Numbers(), times, 0.0
        self.lists = [Fed(self, c) for c in counts]

    def more(self) -> bool:
        """Takes a step's postings in; False at the end."""
        began, own, n = time.perf_counter(), [], 0
        for x in self.batches:
            own.append(x)
            n += len(x[0])
            if n >= STEP:
                break
        if own:
            which, score, obj, version, a, b = (np.concatenate(x) for x in zip(*own, strict=True))
            number = self.numbers.of(obj, version)
            for i, x in enumerate(self.lists):
                if (at := np.flatnonzero(which == i)).size:
                    x.take_in([c[at] for c in (score, a, b, number)])
        self.took += time.perf_counter() - began
        return bool(own)


class Fed(Prefix):
    """A list of a feed, as far as it has come in. What the feed ends without raises Unread."""

    def __init__(self, feed: Feed, counts: dict[str, int]):
        # score, a, b and the version's number; memory is taken where it is written
        super().__init__([np.empty(sum(counts.values()), x) for x in ("int64", feed.times, feed.times, "int32")], counts)
        self.feed, self.filled = feed, 0

    def take_in(self, columns: list[np.ndarray]) -> None:
        end = self.filled + len(columns[0])
        for held, x in zip(self.columns, columns, strict=True):
            held[self.filled : end] = x
        self.filled = end

    def __getitem__(self, i: int) -> tuple:
        if 0 <= (at := i - self.first) < len(self.rows):
            return self.rows[at]
        if i >= self.n:
            raise IndexError
        at = self.places(i)
        score, a, b, number = (x[at] for x in self.columns)
        obj, version = (np.frombuffer(x, "int64")[number] for x in (self.feed.numbers.obj, self.feed.numbers.version))
        self.first, self.rows, self.window = i, list(zip(*(x.tolist() for x in (score, obj, version, a, b)), strict=True)), number.tolist()
        return self.rows[0]

    def places(self, i: int) -> slice | np.ndarray:
        """Where the postings from i on are, up to a block of them."""
        while i >= self.filled:
            if not self.feed.more():
                raise Unread
        return slice(i, min(i + BLOCK, self.filled))

    def number(self, i: int) -> int:
        """The number of the version of the posting read last."""
        return self.window[i - self.first]

    def by_region(self, qb: int, qe: int) -> Callable[..., Prefix]:
        return lambda *names: FedPart(self, names, qb, qe)


class FedPart(Fed):
    """A fed list's postings of some regions."""

    def __init__(self, whole: Fed, names: tuple[str, ...], qb: int, qe: int):
        Prefix.__init__(self, whole.columns, {x: whole.counts[x] for x in names})
        self.whole, self.feed, self.names, self.qb, self.qe = whole, whole.feed, names, qb, qe
        self.looked, self.at = 0, array("q")  # postings of the whole list looked at, and the places of those of the regions

    def places(self, i: int) -> np.ndarray:
        while i >= len(self.at):
            if self.looked >= self.whole.filled and not self.feed.more():
                raise Unread
            a, b = (x[self.looked : self.whole.filled] for x in self.columns[1:3])
            early, late = a <= self.qb, b >= self.qe
            number = np.where(early, np.where(late, 0, 1), np.where(late, 2, 3))
            held = np.flatnonzero(np.isin(number, [("I", "II", "III", "IV").index(x) for x in self.names])) + self.looked
            self.at.frombytes(held.astype("int64").tobytes())
            self.looked = self.whole.filled
        return np.array(self.at[i : i + BLOCK])


def best_of(postings: list[tuple] | Prefix) -> int:
    return postings[0][0] if isinstance(postings, Prefix) else max(p[0] for p in postings)


class Cursor:
    """Sorted access to lists of (score, object, version, a, b): one posting a turn, in rotation or from the list with the highest next score."""

    def __init__(self, lists: list[list[tuple]], access: str = "round_robin", start_bound: int | None = None):
        self.at, self.access = [0] * len(lists), access
        self.lists = [x if isinstance(x, Prefix) else sorted(x, key=lambda p: (-p[0], p[1], p[2], p[3])) for x in lists]
        self.last = [(start_bound if start_bound is not None else x[0][0]) if len(x) else 0 for x in self.lists]
        self.turn = 0
        self.psi = sum(self.last)  # no unseen posting's version can score more
        self.sums: dict[int, int] = {}  # what is missing, by mask, until a last score changes

    @property
    def lists(self) -> list[list[tuple] | Prefix]:
        return self._lists

    @lists.setter
    def lists(self, lists: list[list[tuple] | Prefix]) -> None:
        self._lists, self.sizes = lists, [len(x) for x in lists]
        self.left = sum(self.sizes) - sum(self.at)

    @property
    def done(self) -> bool:
        return not self.left

    def missing(self, mask: int) -> int:
        known = self.sums.get(mask)
        if known is None:
            known = self.sums[mask] = sum(s for i, s in enumerate(self.last) if not mask >> i & 1)
        return known

    def next(self) -> tuple[int, tuple] | None:
        if not self.left:
            return None
        n, at, sizes = len(self._lists), self.at, self.sizes
        if self.access == "best_list":
            i = max((i for i in range(n) if at[i] < sizes[i]), key=lambda i: (self._lists[i][at[i]][0], -i))
        else:
            i = self.turn
            while at[i] >= sizes[i]:
                i = (i + 1) % n
            self.turn = (i + 1) % n
        p = self._lists[i][at[i]]
        at[i] += 1
        self.left -= 1
        last = p[0] if at[i] < sizes[i] else 0
        if last != self.last[i]:
            self.psi += last - self.last[i]
            self.last[i] = last
            self.sums.clear()
        return i, p


class Line:
    """Disjoint segments over time, each with an item; items are tuples that compare as (score, -object, ...)."""

    def __init__(self):
        self.starts: list[int] = []
        self.rows: list[tuple[int, int, tuple]] = []
        self.worst: tuple | None = None  # what least found; changes undo it

    def __len__(self) -> int:
        return len(self.rows)

    def least(self) -> tuple[int, int, int, tuple | None]:
        """Begin and end of the line, and a moment with its worst item; no item if the line is empty or has gaps."""
        if self.worst is None:
            rows = self.rows
            if not rows or any(x[1] != y[0] for x, y in pairwise(rows)):
                self.worst = (0, 0, 0, None)
            else:
                t, _, item = min(rows, key=itemgetter(2))
                self.worst = (rows[0][0], rows[-1][1], t, item)
        return self.worst

    def better(self, a: int, b: int, item: tuple) -> bool:
        """Whether better items hold all of [a, b)."""
        if (w := self.worst) is not None and w[3] is not None and w[0] <= a and b <= w[1] and w[3] > item:
            return True
        rows, i = self.rows, bisect_right(self.starts, a) - 1
        if i < 0:
            return False
        n = len(rows)
        while a < b:
            if i >= n:
                return False
            s, e, held = rows[i]
            if s > a or e <= a or held <= item:
                return False
            a, i = e, i + 1
        return True

    def _first(self, a: int) -> int:
        """Number of the first segment that ends after a."""
        i = bisect_right(self.starts, a) - 1
        return i if i >= 0 and self.rows[i][1] > a else i + 1

    def at(self, t: int) -> tuple | None:
        i = bisect_right(self.starts, t) - 1
        return self.rows[i][2] if i >= 0 and self.rows[i][1] > t else None

    def over(self, a: int, b: int) -> Iterator[tuple[int, int, tuple | None]]:
        """Segments and gaps (None) that cover [a, b), cut to it."""
        i, t = self._first(a), a
        while t < b:
            if i >= len(self.rows) or self.rows[i][0] >= b:
                yield t, b, None
                return
            s, e, item = self.rows[i]
            if s > t:
                yield t, s, None
                t = s
            z = min(e, b)
            yield t, z, item
            t, i = z, i + 1

    def _replace(self, lo: int, hi: int, rows: list[tuple[int, int, tuple]]) -> None:
        """Rows take the place of segments lo to hi; touching segments of one item become one, neighbours included."""
        self.worst = None
        if lo > 0 and rows and self.rows[lo - 1][1] == rows[0][0] and self.rows[lo - 1][2] == rows[0][2]:
            lo -= 1
            rows.insert(0, self.rows[lo])
        if hi < len(self.rows) and rows and self.rows[hi][0] == rows[-1][1] and self.rows[hi][2] == rows[-1][2]:
            rows.append(self.rows[hi])
            hi += 1
        made: list[tuple[int, int, tuple]] = []
        for s, e, item in rows:
            if made and made[-1][1] == s and made[-1][2] == item:
                made[-1] = (made[-1][0], e, item)
            else:
                made.append((s, e, item))
        self.rows[lo:hi] = made
        self.starts[lo:hi] = [m[0] for m in made]

    def put(self, a: int, b: int, item: tuple) -> list[tuple[int, int, tuple]]:
        """The better item holds each part of [a, b); gaps are filled. Returns the parts that lost."""
        lo = hi = self._first(a)
        kept, lost = [], []
        for s, e, old in list(self.over(a, b)):
            if old is None:
                kept.append((s, e, item))
                continue
            if item > old:
                kept.append((s, e, item))
                lost.append((s, e, old))
            else:
                kept.append((s, e, old))
                lost.append((s, e, item))
        while hi < len(self.rows) and self.rows[hi][0] < b:
            hi += 1
        if hi > lo:
            s, _, old = self.rows[lo]
            if s < a:
                kept.insert(0, (s, a, old))
            _, e, old = self.rows[hi - 1]
            if e > b:
                kept.append((b, e, old))
        self._replace(lo, hi, kept)
        return lost

    def take(self, a: int, b: int, key: tuple) -> list[tuple[int, int]]:
        """Removes the parts of [a, b) whose item has that key (its part from the third on)."""
        lo = hi = self._first(a)
        for at in range(lo, len(self.rows)):
            s, _, item = self.rows[at]
            if s >= b:
                return []
            if item[2:4] == key:
                break
        else:
            return []
        kept, gone = [], []
        while hi < len(self.rows) and self.rows[hi][0] < b:
            s, e, item = self.rows[hi]
            if item[2:4] == key:
                if s < a:
                    kept.append((s, a, item))
                if e > b:
                    kept.append((b, e, item))
                gone.append((max(s, a), min(e, b)))
            else:
                kept.append((s, e, item))
            hi += 1
        if gone:
            self._replace(lo, hi, kept)
        return gone
