"""Splitting the interval while reading: bounds in every piece, which freezes once its top k is proven."""

from __future__ import annotations

from array import array
from bisect import bisect_left, bisect_right, insort
from itertools import accumulate

import numpy as np

from durable_rank.kernels.lists import Cursor, Trace


class Piece:
    """Bounds of the objects seen in one part of the interval."""

    def __init__(self, a: int, b: int):
        self.a, self.b = a, b
        self.bounds: dict[tuple[int, int], tuple[int, int]] = {}  # key -> mask, lower
        self.top: list[tuple[int, int, tuple]] = []  # ascending (-lower, object, key)
        self.blocker: tuple | None = None
        self.frozen = False

    def copy(self, a: int, b: int) -> Piece:
        new = Piece(a, b)
        new.bounds, new.top, new.blocker = dict(self.bounds), list(self.top), self.blocker
        return new

    def feed(self, key, bit: int, score: int, k: int, full: int) -> None:
        """full: the mask without which an object isn't ranked; 0 where any list will do."""
        mask, lb = self.bounds.get(key, (0, 0))
        ranked = (-lb, key[0], key)
        if (i := bisect_left(self.top, ranked)) < len(self.top) and self.top[i] == ranked:
            del self.top[i]
        mask, lb = mask | bit, lb + score
        self.bounds[key] = (mask, lb)
        if mask & full == full:
            insort(self.top, (-lb, key[0], key))
            del self.top[k:]

    def proven(self, cursor: Cursor, k: int, tie: str, lattice: bool) -> bool:
        psi = cursor.psi
        if len(self.top) < k:
            return cursor.done
        low, obj, _ = self.top[-1]
        if not (psi < -low or psi == 0 or tie == "loose" and psi <= -low):
            return False
        worst = (low, obj)

        def blocks(key) -> bool:
            mask, lb = self.bounds[key]
            ub = lb + cursor.missing(mask)
            return ub > -low if tie == "loose" else (-ub, key[0]) <= worst

        inside = {t[2] for t in self.top}
        if cursor.done:
            return True
        if self.blocker is not None and self.blocker not in inside and blocks(self.blocker):
            return False
        if lattice:  # the best of each set of lists seen
            groups: dict[int, tuple] = {}
            for key, (mask, lb) in self.bounds.items():
                if key not in inside and (mask not in groups or (-lb, key[0]) < groups[mask][:2]):
                    groups[mask] = (-lb, key[0], key)
            self.blocker = next((g[2] for g in groups.values() if blocks(g[2])), None)
        else:
            self.blocker = next((key for key in self.bounds if key not in inside and blocks(key)), None)
        return self.blocker is None


def decided(pieces: list[Piece], needed: int) -> bool:
    """Whether what isn't frozen yet can't make any object an answer that isn't one already."""
    left = sum(p.b - p.a for p in pieces if not p.frozen)
    if left >= needed:
        return False
    units: dict[int, int] = {}
    for p in pieces:
        if p.frozen:
            for _, obj, _ in p.top:
                units[obj] = units.get(obj, 0) + p.b - p.a
    return not any(n < needed <= n + left for n in units.values())


class Mixed(Exception):
    """Postings of a version with different intervals."""


class Part:
    """One part of the interval in a search that keeps a version's bounds once for all parts.

    held: versions seen. From the time that no unseen version can rank here (ripe) what may block only shrinks: waiting[:left], numbers of versions by ascending upper bound,
    and what has been pushed out of the top since.
    """

    def __init__(self, a: int, b: int):
        self.a, self.b, self.held = a, b, 0
        self.top: list[tuple[int, int, tuple]] = []  # ascending (-lower, object, key)
        self.frozen = self.ripe = False
        self.waiting, self.left, self.out = np.empty(0, "int32"), 0, []
        self.blocker: int | None = None

    def copy(self, a: int, b: int) -> Part:
        new = Part(a, b)
        new.held, new.top, new.frozen, new.ripe = self.held, list(self.top), self.frozen, self.ripe
        new.waiting, new.left, new.out, new.blocker = self.waiting, self.left, list(self.out), self.blocker
        return new


class Shared:
    """The lattice search: as a version has one interval, it has the same bounds in every part it was fed to, and is kept once.

    A part is looked at again only when its top or its blocker has changed, or when a set of lists seen has come down to what the blockers with that set need.
    """

    def __init__(self, cursor, trace: Trace, qb: int, qe: int, k: int, full: int, loose: bool, freeze: bool):
        self.cursor, self.trace, self.k, self.full, self.loose, self.freeze = cursor, trace, k, full, loose, freeze
        self.parts, self.starts = [Part(qb, qe)], [qb]
        self.number: dict[tuple[int, int], int] = {}
        self.mask, self.lower, self.a, self.b, self.obj = (array("q") for _ in range(5))
        self.held = 0  # of all parts
        self.changed()

    def changed(self) -> None:
        """After a part was split or frozen."""
        fed = [not (p.frozen and self.freeze) for p in self.parts]
        self.fed, self.before = np.array(fed, "int64"), [0, *accumulate(fed)]
        self.counts = np.array([p.held for p in self.parts], "int64")
        # what a lower bound must reach to matter in a part
        self.kth = [(-p.top[-1][0] if len(p.top) == self.k else -1) if x else None for p, x in zip(self.parts, fed, strict=True)]
        self.tops_changed()
        self.needs()

    def tops_changed(self) -> None:
        self.floor = min((x for x in self.kth if x is not None), default=0)
        self.ceiling = max((-p.top[-1][0] for p in self.parts if not (p.frozen or p.ripe) and len(p.top) == self.k), default=-1)

    def needs(self) -> None:
        self.need: dict[int, int] = {}
        self.blockers = set()
        for p in self.parts:
            if p.ripe and not p.frozen and p.blocker is not None:
                mask, n = self.mask[p.blocker], -p.top[-1][0] - self.lower[p.blocker]
                self.need[mask] = max(n, self.need.get(mask, n))
                self.blockers.add(p.blocker)
        self.stale = False

    def split(self, t: int) -> int:
        at = bisect_right(self.starts, t) - 1
        p = self.parts[at]
        if not p.a < t < p.b or p.frozen and self.freeze:
            return 0
        for x, n in zip(self.parts, self.counts.tolist(), strict=True):
            x.held = n
        right = p.copy(t, p.b)
        p.b = t
        self.parts.insert(at + 1, right)
        self.starts.insert(at + 1, t)
        self.held += right.held
        self.changed()
        return not p.frozen

    def feed(self, bit: int, posting: tuple) -> None:
        s, o, v, a, b = posting
        lo, hi = max(0, bisect_right(self.starts, a) - 1), bisect_left(self.starts, b)
        fed = self.before[hi] - self.before[lo] if hi > lo else 0
        self.trace.inserts += fed
        key = (o, v)
        n = self.number.get(key)
        if n is None:
            n = self.number[key] = len(self.mask)
            for x, y in ((self.mask, bit), (self.lower, s), (self.a, a), (self.b, b), (self.obj, o)):
                x.append(y)
            if fed:
                self.counts[lo:hi] += self.fed[lo:hi]
                self.held += fed
            old = 0
        else:
            if self.a[n] != a or self.b[n] != b:
                raise Mixed
            old = self.lower[n]
            self.mask[n] |= bit
            self.lower[n] = old + s
            if n in self.blockers:
                self.stale = True
        lb = self.lower[n]
        if not fed or lb < self.floor or self.mask[n] & self.full != self.full:
            return
        was, now, better = (-old, o, key), (-lb, o, key), False
        for at in range(lo, hi):
            kth = self.kth[at]
            if kth is None or lb < kth:
                continue
            p = self.parts[at]
            if len(p.top) == self.k and now > p.top[-1]:
                continue
            if (i := bisect_left(p.top, was)) < len(p.top) and p.top[i] == was:
                del p.top[i]
            insort(p.top, now)
            if len(p.top) > self.k:
                p.out.append(self.number[p.top.pop()[2]])
            if len(p.top) == self.k:
                self.kth[at] = -p.top[-1][0]
            better = True
            self.stale |= p.ripe
        if better:
            self.tops_changed()

    def blocks(self, n: int, p: Part) -> bool:
        low, obj, key = p.top[-1]
        lb, o = self.lower[n], self.obj[n]
        if (-lb, o) <= (low, obj) and self.mask[n] & self.full == self.full and any(self.number[t[2]] == n for t in p.top):
            return False
        ub = lb + self.cursor.missing(self.mask[n])
        return ub > -low if self.loose else (-ub, o) <= (low, obj)

    def ripen(self, p: Part) -> None:
        mask, lower, a, b = (np.array(x) for x in (self.mask, self.lower, self.a, self.b))
        sets, at = np.unique(mask, return_inverse=True)
        upper = lower + np.array([self.cursor.missing(int(m)) for m in sets], "int64")[at]
        held = np.flatnonzero((a <= p.a) & (b >= p.b) & (upper >= -p.top[-1][0]))
        p.waiting = held[np.argsort(upper[held], kind="stable")].astype("int32")
        p.left, p.out, p.ripe, p.blocker = len(held), [], True, None

    def blocked(self, p: Part) -> bool:
        """Upper bounds never rise and a top never gets worse, so what doesn't block won't, unless it was in the top and is pushed out."""
        if p.blocker is not None and self.blocks(p.blocker, p):
            return True
        while p.out:
            p.blocker = p.out.pop()
            if self.blocks(p.blocker, p):
                return True
        while p.left:
            p.left -= 1
            p.blocker = int(p.waiting[p.left])
            if self.blocks(p.blocker, p):
                return True
        p.blocker = None
        return False

    def prove(self) -> int:
        """Freezes the parts whose top k is proven, and says how many."""
        psi, done, froze = self.cursor.psi, self.cursor.done, 0
        if done or psi == 0 or psi < self.ceiling or self.loose and psi <= self.ceiling:
            for p in self.parts:
                if p.frozen or p.ripe and not done:
                    continue
                if len(p.top) < self.k:
                    proven = done
                else:
                    kth = -p.top[-1][0]
                    proven = False
                    if psi < kth or psi == 0 or self.loose and psi <= kth:
                        self.ripen(p)
                        proven = done or not self.blocked(p)
                        p.ripe = psi < kth or self.loose and psi <= kth  # at no score left, versions may still come
                        self.stale = True
                if proven:
                    p.frozen, froze = True, froze + 1
            if not froze:
                self.tops_changed()
        met = {m for m, n in self.need.items() if self.cursor.missing(m) <= n}
        if met or self.stale:
            for p in self.parts:
                if p.ripe and not p.frozen and (self.stale or p.blocker is None or self.mask[p.blocker] in met) and not self.blocked(p):
                    p.frozen, froze = True, froze + 1
            if not froze:
                self.needs()
        if froze:
            for x, n in zip(self.parts, self.counts.tolist(), strict=True):
                x.held = n
            self.changed()
        return froze

    def run(self, needed: int) -> tuple[dict[int, int], Trace]:
        waiting = 1
        while waiting:
            got = self.cursor.next()
            if got is not None:
                i, posting = got
                self.trace.accesses += 1
                waiting += self.split(posting[3]) + self.split(posting[4])
                self.feed(1 << i, posting)
            self.trace.tests += waiting
            froze = self.prove()
            waiting -= froze
            if needed and froze and decided(self.parts, needed):
                self.parts = [p for p in self.parts if p.frozen]
                break
            self.trace.entries(self.held + len(self.parts))
            if got is None:
                break
        return units_of(self.parts, self.trace)


def units_of(pieces: list[Piece] | list[Part], trace: Trace) -> tuple[dict[int, int], Trace]:
    units: dict[int, int] = {}
    for p in pieces:
        for _, obj, _ in p.top:
            units[obj] = units.get(obj, 0) + p.b - p.a
    trace.pieces = len(pieces)
    return units, trace


def adaptive_search(lists: list[list[tuple]], qb: int, qe: int, k: int, match_all: bool = False, tie: str = "total", freeze: bool = True, aggregator: str = "plain", access: str = "round_robin", start_bound: int | None = None, cursor=None, needed: int = 0) -> tuple[dict[int, int], Trace]:
    """Units in the top k of each object, and the trace. Pieces that are frozen are neither split nor fed unless freeze is off.

    needed: units an answer has; the search then ends as soon as frozen pieces decide every object, and units count over those only.
    """
    given = cursor is not None
    cursor, trace = cursor or Cursor(lists, access, start_bound), Trace(overlapping=sum(map(len, lists)))
    full = (1 << len(lists)) - 1 if match_all else 0
    if aggregator == "lattice" and not given:
        try:
            return Shared(cursor, trace, qb, qe, k, full, tie == "loose", freeze).run(needed)
        except Mixed:  # bounds differ between a version's pieces, each keeps its own
            cursor, trace = Cursor(lists, access, start_bound), Trace(overlapping=trace.overlapping)
    pieces, starts, waiting = [Piece(qb, qe)], [qb], 1
    while waiting:
        got = cursor.next()
        if got is not None:
            i, (s, o, v, a, b) = got
            trace.accesses += 1
            for t in (a, b):
                at = bisect_right(starts, t) - 1
                p = pieces[at]
                if p.a < t < p.b and not (p.frozen and freeze):
                    right = p.copy(t, p.b)
                    right.frozen = p.frozen
                    p.b = t
                    pieces.insert(at + 1, right)
                    starts.insert(at + 1, t)
                    waiting += not p.frozen
            for at in range(max(0, bisect_right(starts, a) - 1), bisect_left(starts, b)):
                p = pieces[at]
                if p.a >= a and p.b <= b and not (p.frozen and freeze):
                    p.feed((o, v), 1 << i, s, k, full)
                    trace.inserts += 1
        froze = False
        for p in pieces:
            if not p.frozen:
                trace.tests += 1
                if p.proven(cursor, k, tie, aggregator == "lattice"):
                    p.frozen, waiting, froze = True, waiting - 1, True
        if needed and froze and decided(pieces, needed):
            pieces = [p for p in pieces if p.frozen]
            break
        trace.entries(sum(len(p.bounds) for p in pieces) + len(pieces))
        if got is None:
            break
    return units_of(pieces, trace)
