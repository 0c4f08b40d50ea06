"""Band search: lower bounds in k bands, all else in candidate containers, and a stop once no moment can change.

Plain: one container whose upper bounds are compared one by one. Lattice: a container for each set of lists seen, holding lower
bounds and its top line; a grid of score stripes (or stripes by time cells) finds what replaces a removed part of that line.
Lists of a feed have their versions numbered; the containers are then kept in columns, each in the order of its lower bounds.
Region search adds sources that give whole scores of versions that cover the interval (region I), or one of its ends (II, III).
"""

from __future__ import annotations

from array import array
from bisect import bisect_left, insort
from heapq import heappop, heappush

import numpy as np

from durable_rank.kernels.bands import Bands, item
from durable_rank.kernels.bounded import Stream
from durable_rank.kernels.boxes import REGIONS
from durable_rank.kernels.lists import Cursor, Fed, Feed, Line, Prefix, Trace, best_of


class PlainContainer:
    """Segments outside the bands, by key. Upper bounds never rise and the last line never falls, so a key that doesn't block won't until it gets another segment."""

    def __init__(self, search: BandSearch):
        self.search, self.parts = search, {}
        self.waiting: dict[tuple, None] = {}  # keys that may block
        self.blocker: tuple[tuple, int] | None = None  # one that does, and where
        self.size = 0

    def __len__(self) -> int:
        return self.size

    def add(self, a: int, b: int, it: tuple) -> None:
        self.parts.setdefault(it[2:4], []).append((a, b))
        self.waiting[it[2:4]] = None
        self.size += 1

    def remove(self, key: tuple) -> int:
        n = len(self.parts.pop(key, ()))
        self.waiting.pop(key, None)
        if self.blocker and self.blocker[0] == key:
            self.blocker = None
        self.size -= n
        return n

    def blocked(self) -> bool:
        s = self.search

        def upper(key) -> int:
            mask, lb = s.seen[key][:2]
            return lb + s.missing(mask)

        if self.blocker:
            key, t = self.blocker
            if s.beats(upper(key), key[0], s.last_line.at(t)):
                return True
            self.blocker = None
        while self.waiting:
            key, _ = self.waiting.popitem()
            ub = upper(key)
            if (t := next((t for a, b in self.parts[key] if (t := s.passes(ub, key[0], a, b)) is not None), None)) is not None:
                self.waiting[key], self.blocker = None, (key, t)
                return True
        return False

    def bound_at(self, t: int) -> int:
        s = self.search
        return max((s.seen[k][1] + s.missing(s.seen[k][0]) for k, parts in self.parts.items() if any(a <= t < b for a, b in parts)), default=0)


class Begins:
    """Segments by begin; the begins are ordered."""

    def __init__(self):
        self.order: list[int] = []
        self.at: dict[int, set] = {}

    def add(self, a: int, rest: tuple) -> None:
        own = self.at.get(a)
        if own is None:
            own = self.at[a] = set()
            insort(self.order, a)
        own.add(rest)

    def remove(self, a: int, rest: tuple) -> None:
        own = self.at[a]
        own.remove(rest)
        if not own:
            del self.at[a], self.order[bisect_left(self.order, a)]


class Grid:
    """Segments of one container in stripes of scores, by begin; with cells, a segment is in each time cell it meets."""

    def __init__(self, height: int, cell: int | None):
        self.height, self.cell = max(1, height), cell
        self.stripes: dict[int, dict[int, Begins]] = {}

    def _cells(self, a: int, b: int) -> range:
        return range(a // self.cell, (b - 1) // self.cell + 1) if self.cell else range(1)

    def add(self, a: int, b: int, it: tuple) -> None:
        stripe = it[0] // self.height
        cells = self.stripes.get(stripe)
        if cells is None:
            cells = self.stripes[stripe] = {}
        for c in self._cells(a, b):
            if c not in cells:
                cells[c] = Begins()
            cells[c].add(a, (b, it))

    def remove(self, a: int, b: int, it: tuple) -> None:
        stripe = it[0] // self.height
        cells = self.stripes[stripe]
        for c in self._cells(a, b):
            cells[c].remove(a, (b, it))
            if not cells[c].order:
                del cells[c]
        if not cells:
            del self.stripes[stripe]

    def refill(self, line: Line, gaps: list[tuple[int, int]]) -> None:
        """Fills the gaps of the line from the highest stripe down; below a stripe only what is still open is looked at."""
        for stripe in sorted(self.stripes, reverse=True):
            cells = self.stripes[stripe]
            for a, b in gaps:
                for c in self._cells(a, b):
                    for s in cells[c].order if c in cells else ():
                        if s >= b:
                            break
                        lo = max(s, a)
                        for e, it in cells[c].at[s]:
                            if e > a and not line.better(lo, min(e, b), it):
                                line.put(lo, min(e, b), it)
            gaps = [(s, e) for a, b in gaps for s, e, it in line.over(a, b) if it is None]
            if not gaps:
                return


class Lattice:
    """A container for each set of lists seen."""

    def __init__(self, search: BandSearch, height: int, cell: int | None):
        self.search, self.height, self.cell = search, height, cell
        self.lines: dict[int, Line] = {}
        self.grids: dict[int, Grid] = {}
        self.parts: dict[tuple, tuple[int, list]] = {}
        self.blocker: tuple[int, int] | None = None
        self.size = 0

    def __len__(self) -> int:
        return self.size

    def add(self, a: int, b: int, it: tuple) -> None:
        mask = self.search.seen[it[2:4]][0]
        line = self.lines.get(mask)
        if line is None:
            line, self.grids[mask] = self.lines.setdefault(mask, Line()), Grid(self.height, self.cell)
        if not line.better(a, b, it):
            line.put(a, b, it)
        self.grids[mask].add(a, b, it)
        self.parts.setdefault(it[2:4], (mask, []))[1].append((a, b, it))
        self.size += 1

    def remove(self, key: tuple) -> int:
        mask, parts = self.parts.pop(key, (0, ()))
        for a, b, it in parts:
            self.grids[mask].remove(a, b, it)
        for a, b, _ in parts:
            if gaps := self.lines[mask].take(a, b, key):
                self.grids[mask].refill(self.lines[mask], gaps)
        self.size -= len(parts)
        return len(parts)

    def blocked(self) -> bool:
        s = self.search
        if self.blocker:
            mask, t = self.blocker
            top = self.lines[mask].at(t)
            if top and s.beats(top[0] + s.missing(mask), top[2], s.last_line.at(t)):
                return True
        for mask, line in self.lines.items():
            more = s.missing(mask)
            for a, b, top in line.rows:
                if (t := s.passes(top[0] + more, top[2], a, b)) is not None:
                    self.blocker = (mask, t)
                    return True
        self.blocker = None
        return False

    def bound_at(self, t: int) -> int:
        s = self.search
        return max((top[0] + s.missing(mask) for mask, line in self.lines.items() if (top := line.at(t))), default=0)


class Columns:
    """As Lattice, for lists of a feed: versions are numbered and kept in columns. From the first look on, a container gives its segments best first.

    Until then what no line took is only counted. Upper bounds never rise and the last line never falls, so a version that doesn't block won't until it gets another segment,
    and where a container's best can't pass the weakest moment the rest of it can't.
    """

    def __init__(self, search: BandSearch, feed: Feed):
        self.search, self.numbers = search, feed.numbers
        wide = "i" if search.qe < 1 << 31 and search.qb >= -(1 << 31) else "q"
        self.mask, self.lower, self.a, self.b, self.held = (array(x) for x in ("i" if search.full < 1 << 30 else "q", "q", wide, wide, "i"))
        self.parts: dict[int, list[tuple[int, int]]] = {}  # of versions that hold anything but one whole interval
        self.banded: dict[tuple, int] = {}  # numbers of versions that a line may have taken
        self.looked = False
        self.waiting: dict[int, np.ndarray] = {}  # numbers by set, the best at the end
        self.left: dict[int, int] = {}
        self.late: dict[int, list[tuple[int, int, int]]] = {}  # heaps by set, of segments that came after the first look
        self.blocker: tuple[int, int, int] | None = None  # number, lower bound, moment
        self.size = 0

    def __len__(self) -> int:
        return self.size

    def grow(self) -> None:
        n = len(self.numbers) - len(self.mask)
        for x in (self.mask, self.lower, self.a, self.b, self.held):
            x.frombytes(bytes(n * x.itemsize))

    def hold(self, n: int) -> None:
        """Takes in a version's whole interval."""
        self.held[n] = 1
        self.size += 1
        if self.looked:
            self._late(n)

    def add(self, a: int, b: int, it: tuple) -> None:
        n = self.banded[it[2:4]]
        if not self.held[n] and (a, b) == (self.a[n], self.b[n]):
            self.hold(n)
            return
        if n not in self.parts:
            self.parts[n] = [(self.a[n], self.b[n])] if self.held[n] else []
        self.parts[n].append((a, b))
        self.held[n] += 1
        self.size += 1
        if self.looked:
            self._late(n)

    def remove(self, n: int) -> int:
        held = self.held[n]
        if held:
            self.held[n] = 0
            self.size -= held
            self.parts.pop(n, None)
        return held

    def _late(self, n: int) -> None:
        mask, o = self.mask[n], self.numbers.obj[n]
        if not self._hopeless(self.lower[n] + self.search.missing(mask), o):
            heappush(self.late.setdefault(mask, []), (-self.lower[n], o, n))

    def _hopeless(self, bound: int, obj: int) -> bool:
        """Whether something with that upper bound can't rank at any moment."""
        s = self.search
        begin, end, _, worst = s.last_line.least()
        return worst is not None and begin <= s.qb and s.qe <= end and not s.beats(bound, obj, worst)

    def _look(self) -> None:
        mask, lower, held, obj = (np.frombuffer(x, x.typecode) for x in (self.mask, self.lower, self.held, self.numbers.obj))
        for m in np.unique(mask[held > 0]).tolist():
            own = np.flatnonzero((mask == m) & (held > 0)).astype("int32")
            self.waiting[m] = own[np.lexsort((-obj[own], lower[own]))]
            self.left[m] = len(own)
        self.looked = True

    def _passes(self, n: int, bound: int, obj: int) -> bool:
        parts = self.parts.get(n) or ((self.a[n], self.b[n]),)
        t = next((t for a, b in parts if (t := self.search.passes(bound, obj, a, b)) is not None), None)
        if t is not None:
            self.blocker = (n, self.lower[n], t)
        return t is not None

    def blocked(self) -> bool:
        s, obj = self.search, self.numbers.obj
        if self.blocker:
            n, lb, t = self.blocker
            if self.held[n] and self.lower[n] == lb and s.beats(lb + s.missing(self.mask[n]), obj[n], s.last_line.at(t)):
                return True
            self.blocker = None
        if not self.looked and self.size:
            self._look()
        for m, own in self.waiting.items():
            more, left = s.missing(m), self.left[m]
            while left:
                n = int(own[left - 1])
                if self.held[n] and self.mask[n] == m:
                    bound = self.lower[n] + more
                    if self._hopeless(bound, obj[n]) or self._passes(n, bound, obj[n]):
                        break
                left -= 1
            self.left[m] = left
            if self.blocker:
                return True
        for m, heap in self.late.items():
            more = s.missing(m)
            while heap:
                low, o, n = heap[0]
                if self.held[n] and self.lower[n] == -low:
                    if self._hopeless(more - low, o):
                        break
                    if self._passes(n, more - low, o):
                        return True
                heappop(heap)
        return False

    def bound_at(self, t: int) -> int:
        s = self.search
        over = (n for n, held in enumerate(self.held) if held and any(a <= t < b for a, b in self.parts.get(n) or ((self.a[n], self.b[n]),)))
        return max((self.lower[n] + s.missing(self.mask[n]) for n in over), default=0)


class BandSearch:
    """Search over one slab [qb, qe)."""

    def __init__(self, lists: list[list[tuple]], qb: int, qe: int, k: int, match_all: bool = False, tie: str = "total", lattice: bool = True, grid: str = "stripes", stop: bool = True, access: str = "round_robin", start_bound: int | None = None, cursor=None):
        self.qb, self.qe, self.tie, self.stop = qb, qe, tie, stop
        self.cursor = cursor or Cursor(lists, access, start_bound)
        self.full = (1 << len(lists)) - 1
        self.match_all = match_all
        self.seen: dict[tuple, list] = {}
        self.bands = Bands(k)
        self.last_line = self.bands.lines[-1]
        top = max((best_of(x) for x in lists if len(x)), default=1)
        self.fed = lattice and grid == "stripes" and cursor is None and bool(lists) and all(isinstance(x, Fed) for x in lists)
        self.rest = Columns(self, lists[0].feed) if self.fed else Lattice(self, top // 16, max(1, (qe - qb) // 8) if grid == "cells" else None) if lattice else PlainContainer(self)
        self.trace = Trace(overlapping=sum(map(len, lists)))
        self.weak: int | None = None
        self.streams: list[Stream] = []

    # ---- bounds

    def missing(self, mask: int) -> int:
        return 0 if mask < 0 else self.cursor.missing(mask)

    def beats(self, bound: int, obj: int, kth: tuple | None) -> bool:
        """Whether something with that upper bound could still rank before the k-th."""
        if bound <= 0:
            return False
        if kth is None:
            return True
        return bound > kth[0] if self.tie == "loose" else (bound, -obj) >= kth[:2]

    def passes(self, bound: int, obj: int, a: int, b: int) -> int | None:
        """A moment of [a, b) where something with that upper bound could still rank before the k-th."""
        begin, end, _, worst = self.last_line.least()
        if worst is not None and begin <= a and b <= end and not self.beats(bound, obj, worst):
            return None
        return next((t for t, _, kth in self.last_line.over(a, b) if self.beats(bound, obj, kth)), None)

    @property
    def unseen(self) -> int:
        """What no version that hasn't been met can exceed."""
        return max([self.psi, *(s.bound for s in self.streams)]) if self.streams else self.psi

    @property
    def psi(self) -> int:
        return self.cursor.psi

    def proven(self) -> bool:
        self.trace.tests += 1
        bound = self.unseen
        if self.weak is not None and self._below(bound, self.last_line.at(self.weak)):
            return False
        begin, end, t, worst = self.last_line.least()
        if worst is not None and begin <= self.qb and self.qe <= end:
            if self._below(bound, worst):
                self.weak = t
                return False
        else:
            for a, _, kth in self.last_line.over(self.qb, self.qe):
                if self._below(bound, kth):
                    self.weak = a
                    return False
        return not self.rest.blocked()

    def _below(self, bound: int, kth: tuple | None) -> bool:
        if bound <= 0:
            return False
        return kth is None or (bound > kth[0] if self.tie == "loose" else bound >= kth[0])

    # ---- steps

    def place(self, key: tuple[int, int], mask: int, lb: int, a: int, b: int) -> None:
        """A version's whole interval with its new lower bound. mask -1: its score is final."""
        if self.fed:
            self.place_number(self.rest.numbers.find(*key), key, mask, lb, a, b)
            return
        if key in self.seen:
            self.trace.removals += self.bands.remove(a, b, key) + self.rest.remove(key)
        self.seen[key] = [mask, lb, a, b]
        self.trace.inserts += 1
        it = item(lb, *key)
        ranked = not self.match_all or mask < 0 or mask == self.full
        for part in self.bands.insert([(a, b, it)]) if ranked else [(a, b, it)]:
            self.rest.add(*part)
        held = self.rest.size + (len(self.bands) if self.bands.size is None else self.bands.size)
        if held > self.trace.peak_entries:
            self.trace.peak_entries = held

    def place_number(self, n: int, key: tuple[int, int], mask: int, lb: int, a: int, b: int) -> None:
        """As place, for a numbered version."""
        rest, trace = self.rest, self.trace
        if n >= len(rest.mask):
            rest.grow()
        if rest.mask[n]:
            trace.removals += (self.bands.remove(a, b, key) if key in self.bands.came else 0) + rest.remove(n)
        rest.mask[n], rest.lower[n], rest.a[n], rest.b[n] = mask, lb, a, b
        trace.inserts += 1
        it = item(lb, *key)
        if self.match_all and mask >= 0 and mask != self.full or self.last_line.better(a, b, it):
            rest.hold(n)
        else:
            rest.banded[key] = n
            for part in self.bands.insert([(a, b, it)]):
                rest.add(*part)
        held = rest.size + (len(self.bands) if self.bands.size is None else self.bands.size)
        if held > trace.peak_entries:
            trace.peak_entries = held

    def access(self) -> bool:
        got = self.cursor.next()
        if got is None:
            return False
        i, (s, o, v, a, b) = got
        if self.fed:
            rest, n = self.rest, self.cursor.lists[i].number(self.cursor.at[i] - 1)
            mask, lb = (rest.mask[n], rest.lower[n]) if n < len(rest.mask) else (0, 0)
            self.trace.accesses += 1
            self.place_number(n, (o, v), mask | 1 << i, lb + s, a, b)
            return True
        mask, lb = self.seen.get((o, v), (0, 0))[:2]
        self.trace.accesses += 1
        self.place((o, v), mask | 1 << i, lb + s, a, b)
        return True

    def run(self) -> tuple[dict[int, int], Trace]:
        while self.access():
            if self.stop and self.proven():
                break
        return self.finish()

    def sources(self) -> list:
        return [self.cursor]

    def finish(self) -> tuple[dict[int, int], Trace]:
        self.trace.pieces = len(self.bands)
        for i in range(len(getattr(self.cursor, "scans", ()))):  # of trees of boxes
            read = [s.scans[i] for s in self.sources()]
            self.trace.pages += sum(len(x.pages) for x in read)
            self.trace.repeated_pages += sum(len(x.pages) for x in read) - len(set().union(*(x.pages for x in read)))
            self.trace.false_hits += sum(x.false_hits for x in read)
        return self.bands.units(), self.trace


class RegionSearch(BandSearch):
    """Versions of the named regions come from streams of full scores, each inserted once; the rest is read by the bands' cursor.

    psi: 'max' takes each list's highest last-seen score over all sources, 'per_region' the bands' own cursor only (streams
    have their own bound). order: 'best_bound' serves the source with the higher bound, 'alternate' takes turns. cursors: of some regions of trees of boxes, in place of lists;
    the constrained searches then scan the same trees as the rest. aggregator: 'lattice' or 'plain', that of the constrained searches.
    """

    def __init__(self, lists, qb, qe, k, regions: str = "I", psi: str = "max", order: str = "best_bound", mode: str = "merged", match_all: bool = False, cursors=None, aggregator: str = "lattice", **options):
        names = regions.split(",")

        def where(p) -> str:
            early, late = p[3] <= qb, p[4] >= qe
            return "I" if early and late else "II" if early else "III" if late else "IV"

        parts = [x.by_region(qb, qe) if isinstance(x, Prefix) else None for x in lists]
        apart = {n: [[p for p in x if where(p) == n] if own is None else own(n) for x, own in zip(lists, parts, strict=True)] for n in names}
        rest = [[p for p in x if where(p) not in names] if own is None else own(*(r for r in REGIONS if r not in names)) for x, own in zip(lists, parts, strict=True)]
        others = tuple(r for r in REGIONS if r not in names)
        super().__init__(rest, qb, qe, k, match_all, cursor=cursors(others) if cursors else None, **options)
        if match_all:  # a stream's version without all keywords isn't ranked
            for n, own in apart.items():
                ok = set.intersection(*({(p[1], p[2]) for p in x} for x in own))
                apart[n] = [[p for p in x if (p[1], p[2]) in ok] for x in own]
        # only region I may be cut at k: its versions cover every moment
        need = self.full if match_all and cursors else 0
        self.streams = [Stream(apart[n], options.get("access", "round_robin"), k if n == "I" else None, cursors((n,)) if cursors else None, need, aggregator == "lattice") for n in names]
        self.all_streams = list(self.streams)
        self.trace.overlapping = sum(map(len, lists))
        self.mode, self.psi_mode, self.order, self.turn = mode, psi, order, 0
        self.lasts: list[int] | None = None  # the streams' highest last score of each list, until one is read from

    @property
    def psi(self) -> int:
        if self.psi_mode == "per_region":
            return self.cursor.psi
        if self.cursor.done:
            return 0
        if self.lasts is None:
            self.lasts = [max(x) for x in zip(*(s.cursor.last for s in self.streams), strict=True)]
        return sum(map(max, self.cursor.last, self.lasts))

    def sources(self) -> list:
        return [self.cursor, *(s.cursor for s in self.all_streams)]

    def serve(self, s: Stream) -> bool:
        before, self.lasts = s.accesses, None
        got = s.advance()
        self.trace.accesses += s.accesses - before
        if got is None:
            return False
        score, key, (a, b) = got
        self.place(key, -1, score, a, b)
        return True

    def run(self) -> tuple[dict[int, int], Trace]:
        if self.mode == "separate":  # all of the streams first, then the partial search
            for s in self.streams:
                while self.serve(s):
                    pass
        while True:
            live = [s for s in self.streams if s.bound > 0]
            if not live and self.cursor.done:
                break
            best = max(live, key=lambda s: s.bound, default=None)
            self.turn += 1
            use_stream = best is not None and (self.cursor.done or (self.turn % 2 if self.order == "alternate" else best.bound >= self.cursor.psi))
            if use_stream:
                if not self.serve(best):
                    self.streams, self.lasts = [s for s in self.streams if s is not best] or [best], None
            else:
                self.access()
            if self.stop and self.proven():
                break
        return self.finish()
