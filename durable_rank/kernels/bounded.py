"""Top k of summed lists by sorted access only, with lower and upper bounds; whole or one at a time."""

from __future__ import annotations

import heapq
from array import array
from bisect import bisect_left, insort
from collections.abc import Iterator
from struct import Struct

from durable_rank.kernels.lists import Cursor, Fed, Trace


class Bounded:
    """Keys are (object, version). lower: sum seen; upper: lower plus the last-seen scores of the lists not seen.

    lattice: keys are grouped by the set of lists seen, so that only the best of each group is compared.
    """

    def __init__(self, lists: list[list[tuple]], lattice: bool = False, access: str = "round_robin", tie: str = "total"):
        self.cursor, self.lattice, self.tie = Cursor(lists, access), lattice, tie
        self.seen: dict[tuple[int, int], list] = {}
        self.trace = Trace(overlapping=sum(map(len, lists)))

    def step(self) -> tuple[tuple | None, tuple] | None:
        """Reads a posting: its key's rank before (none, if it is new) and now; None at the end."""
        got = self.cursor.next()
        if got is None:
            return None
        i, (s, o, v, *_) = got
        old = self.rank((o, v)) if (o, v) in self.seen else None
        state = self.seen.setdefault((o, v), [0, 0])
        state[0] |= 1 << i
        state[1] += s
        self.trace.accesses += 1
        self.trace.entries(len(self.seen))
        return old, self.rank((o, v))

    def rank(self, key: tuple[int, int]) -> tuple[int, int, int]:
        return (self.seen[key][1], -key[0], -key[1])

    def others_best(self, top: set) -> tuple | None:
        """Upper bound of the best key outside top, as a rank."""
        best = None
        if self.lattice:
            groups: dict[int, tuple] = {}
            for key, (mask, lb) in self.seen.items():
                if key not in top and (mask not in groups or (lb, -key[0], -key[1]) > groups[mask]):
                    groups[mask] = (lb, -key[0], -key[1])
            ranks = [(lb + self.cursor.missing(mask), *rest) for mask, (lb, *rest) in groups.items()]
            return max(ranks, default=None)
        for key, (mask, lb) in self.seen.items():
            if key not in top:
                ub = (lb + self.cursor.missing(mask), -key[0], -key[1])
                best = ub if best is None or ub > best else best
        return best

    def topk(self, k: int) -> list[tuple[int, int, int, int]]:
        """(object, version, lower, upper) of the k best, known as a set. The k best are kept in order; a key outside them that may still come in is looked at until it can't."""
        top: list[tuple] = []  # ranks, ascending
        blocker: tuple | None = None
        while True:
            if len(top) == k:
                kth = top[0]
                psi = self.cursor.psi
                if psi < kth[0] or self.tie == "loose" and psi <= kth[0]:
                    if blocker is None or not self.may_pass(blocker, kth, top):
                        other = self.others_best({(-o, -v) for _, o, v in top})
                        blocker = (-other[1], -other[2]) if other is not None else None
                        if other is None or (other < kth if self.tie == "total" else other[0] <= kth[0]):
                            break
            before = self.step()
            if before is None:
                break
            old, new = before
            if old is not None and (at := bisect_left(top, old)) < len(top) and top[at] == old:
                del top[at]
            if len(top) < k or new > top[0]:
                insort(top, new)
                del top[:-k]
        keys = [(-o, -v) for _, o, v in reversed(top)]
        return [(*key, self.seen[key][1], self.seen[key][1] + self.cursor.missing(self.seen[key][0])) for key in keys]

    def may_pass(self, key: tuple[int, int], kth: tuple, top: list[tuple]) -> bool:
        mask, lb = self.seen[key]
        now = (lb, -key[0], -key[1])
        if now >= kth:  # among the k best by now
            return False
        bound = (lb + self.cursor.missing(mask), *now[1:])
        return bound >= kth if self.tie == "total" else bound[0] > kth[0]


ENTRY, SHIFT = Struct(">QQQI"), 1 << 63  # of a stream's heaps, in the order of (-lower, object, version): a third of the room of a tuple


class Stream:
    """Keys with their full scores, best first, on demand; bound is what no key still to come exceeds.

    need: lists that a key must be in, others are passed over. lattice: the best of each set of lists seen is kept apart, so that upper bounds, which
    change with every posting read, are worked out for one key of a set only.
    """

    def __init__(self, lists: list[list[tuple]], access: str = "round_robin", limit: int | None = None, cursor=None, need: int = 0, lattice: bool = False):
        self.cursor = cursor or Cursor(lists, access)
        self.spans: dict[tuple[int, int], tuple[int, int]] = {}
        self.seen: dict[tuple[int, int], list] = {}
        self.heaps: dict[int, list[tuple[int, int, int]]] = {}
        self.given: set = set()
        self.served, self.need, self.lattice = 0, need, lattice
        self.limit, self.accesses = limit, 0
        self.best: int | None = None  # bound, until a posting is read or a key given
        self.settled: tuple | None = None  # what _settle found, until a posting is read or a key given; (None,): nothing
        # of a feed, keys are numbered and what is known of them is in columns
        self.numbers = lists[0].feed.numbers if lattice and cursor is None and lists and all(isinstance(x, Fed) for x in lists) else None
        small = "i" if self.numbers is not None and lists[0].feed.times == "int32" and len(lists) < 31 else "q"
        self.mask, self.lower, self.begin, self.end = (array(x) for x in (small, "q", small, small))
        self.tops: dict[int, tuple] = {}  # of each heap, its first entry and what it says

    def _upper(self, key) -> int:
        mask, lb = self.seen[key]
        return lb + self.cursor.missing(mask)

    def _settle(self) -> tuple[int, tuple] | None:
        """Brings the heaps' tops up to date: (upper bound, key). Plain: one heap by upper bound. Lattice: a heap by lower bound for each set of lists."""
        if self.settled is None:
            self.settled = (self._settled(),)
        return self.settled[0]

    def _settled_numbers(self) -> tuple[int, tuple] | None:
        best = None
        for mask, heap in self.heaps.items():
            while heap:
                held = self.tops.get(mask)
                if held is None or held[0] is not heap[0]:
                    low, o, v, n = ENTRY.unpack(heap[0])
                    held = self.tops[mask] = (heap[0], low - SHIFT, o - SHIFT, v - SHIFT, n)
                _, low, o, v, n = held
                if self.mask[n] != mask or self.lower[n] != -low or (o, v) in self.given:
                    heapq.heappop(heap)
                    continue
                upper = self.cursor.missing(mask) - low
                if best is None or (-upper, (o, v)) < best[:2]:
                    best = (-upper, (o, v), n)
                break
        return (-best[0], best[1], best[2]) if best else None

    def _settled(self) -> tuple[int, tuple] | None:
        if self.numbers is not None:
            return self._settled_numbers()
        best = None
        for mask, heap in self.heaps.items():
            while heap:
                low, o, v = heap[0]
                key = (o, v)
                if key in self.given or self.lattice and self.seen[key] != [mask, -low]:
                    heapq.heappop(heap)
                    continue
                now = self._upper(key)
                if not self.lattice and now != -low:
                    heapq.heapreplace(heap, (-now, o, v))
                    continue
                if best is None or (-now, key) < best:
                    best = (-now, key)
                break
        return (-best[0], best[1]) if best else None

    def _keep(self, key: tuple[int, int]) -> None:
        mask, lb = self.seen[key]
        heapq.heappush(self.heaps.setdefault(mask if self.lattice else 0, []), (-(lb if self.lattice else self._upper(key)), *key))

    @property
    def bound(self) -> int:
        if self.best is None:
            top = None if (over := self.limit is not None and self.served >= self.limit) else self._settle()
            self.best = 0 if over else max(self.cursor.psi, top[0] if top else 0)
        return self.best

    def advance(self) -> tuple[int, tuple[int, int], tuple[int, int]] | None:
        """Reads until the next key is certain: (score, key, span); None at the end."""
        if self.limit is not None and self.served >= self.limit:
            return None
        self.best = None
        if self.numbers is not None:
            return self._advance_numbers()
        while True:
            top = self._settle()
            if top and top[0] == self.seen[top[1]][1] and (self.cursor.psi < top[0] or self.cursor.done):
                ties = [key for key, (_, lb) in self.seen.items() if key not in self.given and key != top[1] and self._upper(key) == top[0] and lb < top[0] and key < top[1]] if not self.cursor.done else []
                if not ties:
                    self.given.add(top[1])
                    self.settled = None
                    if self.seen[top[1]][0] & self.need != self.need:
                        continue
                    self.served += 1
                    return top[0], top[1], self.spans[top[1]]
            got, self.settled = self.cursor.next(), None
            if got is None:
                if top is None:
                    return None
                continue
            self.accesses += 1
            i, (s, o, v, a, b) = got
            self.spans[o, v] = (a, b)
            state = self.seen.setdefault((o, v), [0, 0])
            state[0] |= 1 << i
            state[1] += s
            self._keep((o, v))

    def _advance_numbers(self) -> tuple[int, tuple[int, int], tuple[int, int]] | None:
        """As advance. Of keys with the best upper bound the settled one is the smallest, so no other may come first."""
        while True:
            top = self._settle()
            if top and top[0] == self.lower[top[2]] and (self.cursor.psi < top[0] or self.cursor.done):
                self.given.add(top[1])
                self.settled = None
                if self.mask[top[2]] & self.need != self.need:
                    continue
                self.served += 1
                return top[0], top[1], (self.begin[top[2]], self.end[top[2]])
            got, self.settled = self.cursor.next(), None
            if got is None:
                if top is None:
                    return None
                continue
            self.accesses += 1
            i, (s, o, v, a, b) = got
            n = self.cursor.lists[i].number(self.cursor.at[i] - 1)
            if n >= len(self.mask):
                for x in (self.mask, self.lower, self.begin, self.end):
                    x.frombytes(bytes(x.itemsize * (len(self.numbers) - len(x))))
            self.mask[n] |= 1 << i
            self.lower[n] += s
            self.begin[n], self.end[n] = a, b
            heapq.heappush(self.heaps.setdefault(self.mask[n], []), ENTRY.pack(SHIFT - self.lower[n], o + SHIFT, v + SHIFT, n))

    def __iter__(self) -> Iterator:
        while (got := self.advance()) is not None:
            yield got
