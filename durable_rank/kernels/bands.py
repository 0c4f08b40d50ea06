"""Bands: for every moment the first, second, ... k-th best segment, kept as k lines of disjoint segments."""

from __future__ import annotations

from durable_rank.kernels.lists import Line


def joined(segments: list[tuple[int, int, tuple]], a: int, b: int, item: tuple) -> None:
    """Appends a segment, or lengthens the last one if it goes on with the same item."""
    if segments and segments[-1][1] == a and segments[-1][2] == item:
        segments[-1] = (segments[-1][0], b, item)
    else:
        segments.append((a, b, item))


class Bands:
    """Items are (score, -object, object, version): higher scores first, then smaller objects."""

    def __init__(self, k: int):
        self.lines = [Line() for _ in range(k)]
        self.came: set[tuple] = set()  # keys that a line ever took; no other is there to be removed
        self.size: int | None = 0  # None: to be counted

    def __len__(self) -> int:
        if self.size is None:
            self.size = sum(map(len, self.lines))
        return self.size

    def insert(self, segments: list[tuple[int, int, tuple]]) -> list[tuple[int, int, tuple]]:
        """Each line keeps the better of what it holds and what comes; the rest goes down a line, and out at the end.

        Where a segment loses against the last line it loses against all, so those parts go out at once, in one piece as long as they touch.
        """
        out, rest = [], []
        for a, b, new in segments:
            if self.lines[-1].better(a, b, new):
                joined(out, a, b, new)
                continue
            for s, e, kth in self.lines[-1].over(a, b):
                joined(out if kth is not None and kth > new else rest, s, e, new)
        if rest:
            self.size = None
            self.came.update(x[2][2:4] for x in rest)
        for line in self.lines:
            if not rest:
                break
            lost: list[tuple[int, int, tuple]] = []
            for segment in rest:
                for x in line.put(*segment):
                    joined(lost, *x)
            rest = lost
        return out + rest

    def remove(self, a: int, b: int, key: tuple[int, int]) -> int:
        if key not in self.came:
            return 0
        self.size = None
        return sum(len(line.take(a, b, key)) for line in self.lines)

    def raise_score(self, a: int, b: int, key: tuple[int, int], item: tuple) -> list[tuple[int, int, tuple]]:
        """Takes a key's segments out and puts the whole of [a, b) back with a higher score; lines below where it stood stay as they are."""
        self.remove(a, b, key)
        return self.insert([(a, b, item)])

    def units(self) -> dict[int, int]:
        out: dict[int, int] = {}
        for line in self.lines:
            for a, b, item in line.rows:
                out[item[2]] = out.get(item[2], 0) + b - a
        return out


def item(score: int, obj: int, version: int) -> tuple[int, int, int, int]:
    return (score, -obj, obj, version)
