"""A tree of boxes over one list's postings, read best first: the next overlapping posting in descending score, a page at a time.

Postings are points (begin, end), or segments in time at a score; leaves are tiles of a page, and every node has the bounds of both ends and the best score below.
A queue holds nodes and postings by that score; a node is read when it comes out, a posting that comes out is the next one.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np

from durable_rank.kernels.lists import Prefix

FANOUT = 128
#: Which postings belong to which of the four regions of a query, and which boxes may hold some, by the bounds (tb_lo, tb_hi, te_lo, te_hi).
REGIONS = ("I", "II", "III", "IV")


def region_of(tb: int, te: int, qb: int, qe: int) -> str:
    return ("I" if te >= qe else "II") if tb <= qb else ("III" if te >= qe else "IV")


def may_hold(region: str, box: tuple[int, int, int, int], qb: int, qe: int) -> bool:
    tb_lo, tb_hi, te_lo, te_hi = box
    if region in ("I", "II") and tb_lo > qb or region in ("III", "IV") and tb_hi <= qb:
        return False
    return te_hi >= qe if region in ("I", "III") else te_lo < qe


@dataclass
class Box:
    """number (level, node), bounds, best score, and what is below: other boxes, or at level 0 postings (score, object, version, begin, end)."""

    number: tuple[int, int]
    bounds: tuple[int, int, int, int]
    best: int
    below: list


class BoxTree:
    """Leaves are the tiles that have postings; a node of a level is numbered by its first tile's number divided by FANOUT once for each level."""

    def __init__(self, tiles: dict[int, list[tuple]], fanout: int = FANOUT):
        boxes = [_box((0, n), [(p[3], p[3], p[4], p[4]) for p in t], max(p[0] for p in t), t) for n, t in sorted(tiles.items()) if t]
        self.leaves = self.size = len(boxes)
        while len(boxes) > 1:
            groups: dict[int, list[Box]] = {}
            for b in boxes:
                groups.setdefault(b.number[1] // fanout, []).append(b)
            boxes = [_box((own[0].number[0] + 1, n), [b.bounds for b in own], max(b.best for b in own), own) for n, own in groups.items()]
            self.size += len(boxes)
        self.root = boxes[0] if boxes else None


def _box(number: tuple[int, int], bounds: list[tuple], best: int, below: list) -> Box:
    low, high = [min(x) for x in zip(*bounds, strict=True)], [max(x) for x in zip(*bounds, strict=True)]
    return Box(number, (low[0], high[1], low[2], high[3]), best, below)


class BoxScan:
    """Postings that overlap [qb, qe) and lie in one of the regions, best first. pages: numbers of the nodes read, in order; false_hits: postings read in vain."""

    def __init__(self, tree: BoxTree, qb: int, qe: int, regions: tuple[str, ...] = REGIONS):
        self.qb, self.qe, self.regions = qb, qe, regions
        self.pages: list[tuple[int, int]] = []
        self.false_hits = 0
        self.heap: list[tuple] = []
        if tree.root is not None:
            self._offer(tree.root)

    def _offer(self, box: Box) -> None:
        tb_lo, _, _, te_hi = box.bounds
        if tb_lo < self.qe and te_hi > self.qb and any(may_hold(r, box.bounds, self.qb, self.qe) for r in self.regions):
            heapq.heappush(self.heap, (-box.best, 0, box.number, box))

    @property
    def bound(self) -> int:
        """No posting still to come scores more."""
        return -self.heap[0][0] if self.heap else 0

    def next(self) -> tuple | None:
        while self.heap:
            low, kind, _, *rest = heapq.heappop(self.heap)
            if kind:
                return (-low, *rest[0])
            box = rest[0]
            self.pages.append(box.number)
            if box.number[0]:
                for b in box.below:
                    self._offer(b)
                continue
            for s, o, v, tb, te in box.below:
                if tb < self.qe and te > self.qb and region_of(tb, te, self.qb, self.qe) in self.regions:
                    # among equal scores nodes come out first, then postings by object and version
                    heapq.heappush(self.heap, (-s, 1, (o, v, tb), (o, v, tb, te)))
                else:
                    self.false_hits += 1
        return None


class BoxCursor:
    """Sorted access to several trees, as Cursor gives it to sorted lists; intervals come clipped to the query."""

    def __init__(self, scans: list[BoxScan], access: str = "round_robin"):
        self.scans, self.access = scans, access
        self.at = [0] * len(scans)
        self.last = [s.bound for s in scans]
        self.turn = 0

    @property
    def psi(self) -> int:
        return sum(self.last)

    @property
    def done(self) -> bool:
        return not any(s.heap for s in self.scans)

    def missing(self, mask: int) -> int:
        return sum(s for i, s in enumerate(self.last) if not mask >> i & 1)

    def next(self) -> tuple[int, tuple] | None:
        n = len(self.scans)
        while open_ := [i for i in range(n) if self.scans[i].heap]:
            if self.access == "best_list":
                i = max(open_, key=lambda i: (self.scans[i].bound, -i))
            else:
                i = min(open_, key=lambda i: (i - self.turn) % n)
                self.turn = (i + 1) % n
            scan = self.scans[i]
            p = scan.next()
            self.last[i] = min(p[0], scan.bound) if p is not None and scan.heap else 0
            if p is not None:
                self.at[i] += 1
                s, o, v, tb, te = p
                return i, (s, o, v, max(tb, scan.qb), min(te, scan.qe))
        return None


def tree_cursors(trees: list[BoxTree], qb: int, qe: int) -> Callable[[tuple[str, ...]], BoxCursor]:
    return lambda regions, access="round_robin": BoxCursor([BoxScan(t, qb, qe, regions) for t in trees], access)


class Nodes:
    """All nodes of a tree but no postings, in columns: level, number, bounds (tb_lo, tb_hi, te_lo, te_hi), best score, and of leaves the postings in each region and in all."""

    def __init__(self, tile, bounds: list, best, counts: dict[str, list], n, fanout: int = FANOUT):
        order = np.argsort(np.asarray(tile, dtype="int64"))
        level = [np.asarray(x, dtype="int64")[order] for x in (tile, *bounds, best)]
        levels = [level]
        while len(level[0]) > 1:
            up = level[0] // fanout
            first = np.flatnonzero(np.r_[True, up[1:] != up[:-1]])
            level = [up[first], *(f.reduceat(x, first) for f, x in zip((np.minimum, np.maximum, np.minimum, np.maximum, np.maximum), level[1:], strict=True))]
            levels.append(level)
        self.level = np.concatenate([np.full(len(x[0]), i) for i, x in enumerate(levels)])
        self.number, *self.bounds, self.best = (np.concatenate(x) for x in zip(*levels, strict=True))
        inner = np.zeros(len(self.level) - len(order), dtype="int64")
        self.counts = {r: np.concatenate([np.asarray(x, dtype="int64")[order], inner]) for r, x in counts.items()}
        self.n = np.concatenate([np.asarray(n, dtype="int64")[order], inner])


class NodeScan:
    """What a BoxScan gives, from nodes and the postings sorted apart: before a posting all nodes of at least its score come out, and they come out once, best first."""

    def __init__(self, nodes: Nodes, postings: Prefix, qb: int, qe: int, regions: tuple[str, ...] = REGIONS):
        self.postings, self.qb, self.qe, self.at, self.read = postings, qb, qe, 0, 0
        tb_lo, tb_hi, te_lo, te_hi = nodes.bounds
        starts = {"I": tb_lo <= qb, "II": tb_lo <= qb, "III": tb_hi > qb, "IV": tb_hi > qb}
        ends = {"I": te_hi >= qe, "III": te_hi >= qe, "II": te_lo < qe, "IV": te_lo < qe}
        held = np.zeros(len(tb_lo), dtype=bool)
        for r in regions:
            held |= starts[r] & ends[r]
        own = np.flatnonzero(held & (tb_lo < qe) & (te_hi > qb))
        own = own[np.lexsort((nodes.number[own], -nodes.level[own], -nodes.best[own]))]
        self.level, self.number, self.best = nodes.level[own], nodes.number[own], nodes.best[own].tolist()
        self.false = np.r_[0, np.cumsum(nodes.n[own] - sum(nodes.counts[r][own] for r in regions))]

    @property
    def heap(self) -> bool:
        return self.read < len(self.best) or self.at < len(self.postings)

    @property
    def bound(self) -> int:
        score = self.postings[self.at][0] if self.at < len(self.postings) else 0
        return max(score, self.best[self.read]) if self.read < len(self.best) else score

    @property
    def pages(self) -> list[tuple[int, int]]:
        return list(zip(self.level[: self.read].tolist(), self.number[: self.read].tolist(), strict=True))

    @property
    def false_hits(self) -> int:
        return int(self.false[self.read])

    def next(self) -> tuple | None:
        if self.at >= len(self.postings):
            self.read = len(self.best)
            return None
        p = self.postings[self.at]
        while self.read < len(self.best) and self.best[self.read] >= p[0]:
            self.read += 1
        self.at += 1
        return p


def node_cursors(trees: list[Nodes], lists: list[Prefix], qb: int, qe: int) -> Callable[[tuple[str, ...]], BoxCursor]:
    parts = [x.by_region(qb, qe) for x in lists]
    return lambda regions, access="round_robin": BoxCursor([NodeScan(t, part(*regions), qb, qe, regions) for t, part in zip(trees, parts, strict=True)], access)
