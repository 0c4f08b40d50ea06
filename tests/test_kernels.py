"""Worked examples and agreement of all searches on random postings."""

import random

import pytest

from durable_rank.kernels.adaptive import adaptive_search
from durable_rank.kernels.band_search import BandSearch, RegionSearch
from durable_rank.kernels.bands import Bands, item
from durable_rank.kernels.bounded import Bounded, Stream
from durable_rank.kernels.lists import Cursor, Line


def lines(bands):
    return [[(a, b, it[2]) for a, b, it in line.rows] for line in bands.lines]


def test_bands_fill_gaps_and_pass_losers_down():
    bands = Bands(2)
    for a, b, o, s in ((0, 3, 1, 90), (2, 9, 3, 80), (7, 10, 2, 85)):
        bands.insert([(a, b, item(s, o, 0))])
    assert lines(bands) == [[(0, 3, 1), (3, 7, 3), (7, 10, 2)], [(2, 3, 3), (7, 9, 3)]]


def test_insertion_replaces_part_of_a_line():
    bands = Bands(1)
    bands.insert([(0, 3, item(90, 1, 0)), (5, 9, item(60, 3, 0))])
    out = bands.insert([(1, 8, item(80, 4, 0))])
    assert lines(bands) == [[(0, 3, 1), (3, 8, 4), (8, 9, 3)]]
    assert sorted((a, b, it[2]) for a, b, it in out) == [(1, 3, 4), (5, 8, 3)]


LISTS = [[(80, 1, 0, 1, 5), (50, 3, 0, 1, 3)], [(90, 2, 0, 5, 8), (80, 1, 0, 1, 5)]]


def test_bounds_after_each_access():
    c, psi = Cursor(LISTS, start_bound=100), []
    c.lists = [[*LISTS[0], (1, 9, 9, 1, 2)], [*LISTS[1], (1, 9, 9, 1, 2)]]  # lists go on after the example
    for _ in range(4):
        c.next()
        psi.append(c.psi)
    assert psi == [180, 170, 140, 130]


@pytest.mark.parametrize("search", [lambda: adaptive_search(LISTS, 1, 8, 1)[0], lambda: BandSearch(LISTS, 1, 8, 1, lattice=False).run()[0], lambda: BandSearch(LISTS, 1, 8, 1).run()[0]])
def test_two_list_example(search):
    assert search() == {1: 4, 2: 3}


def test_candidate_bound_falls():
    long = [[*LISTS[0], (10, 8, 8, 1, 2)], [*LISTS[1], (10, 9, 9, 1, 2)]]
    s = BandSearch(long, 1, 8, 1, lattice=False, start_bound=100)
    for _ in range(3):
        s.access()
    assert s.rest.bound_at(2) == 140
    s.access()
    assert s.rest.bound_at(2) == 130


def test_region_example():
    lists = [[*LISTS[0], (70, 4, 0, 1, 8), (30, 7, 0, 1, 8)], [*LISTS[1], (60, 4, 0, 1, 8)]]
    for regions in ("I", "I,II,III"):
        s = RegionSearch(lists, 1, 8, 1, regions=regions)
        assert s.run()[0] == {1: 4, 4: 3}
    s = RegionSearch(lists, 1, 8, 1)
    s.run()
    assert sum(k == (4, 0) for k in s.seen) == 1


def test_pieces_of_the_split():
    lists = [[(9, 1, 0, 4, 12), (8, 2, 0, 6, 12), (7, 3, 0, 0, 9), (6, 4, 0, 5, 7)]]
    assert adaptive_search(lists, 0, 12, 4)[1].pieces == 6
    assert adaptive_search(lists, 0, 12, 1, tie="loose")[1].accesses == 3


def archive(rng, n, w, span, top=30):
    """Lists of versions that are disjoint for each object; each keyword takes part of them."""
    lists = [[] for _ in range(w)]
    for o in range(n):
        t, v = rng.randint(-5, span // 2), 0
        while t < span + 3:
            e = t + rng.randint(1, span)
            for i in range(w):
                if rng.random() < 0.7 and e > 0 and t < span:
                    lists[i].append((rng.randint(1, top), o, v, max(t, 0), min(e, span)))
            t, v = e + rng.choice([0, 0, 2]), v + 1
    return lists


def brute(lists, span, k, match_all):
    units = {}
    for t in range(span):
        score, mask = {}, {}
        for i, x in enumerate(lists):
            for s, o, _, a, b in x:
                if a <= t < b:
                    score[o] = score.get(o, 0) + s
                    mask[o] = mask.get(o, 0) | 1 << i
        ranked = sorted((-s, o) for o, s in score.items() if not match_all or mask[o] == (1 << len(lists)) - 1)
        for _, o in ranked[:k]:
            units[o] = units.get(o, 0) + 1
    return units


@pytest.mark.parametrize("seed", range(40))
def test_all_searches_agree(seed):
    rng = random.Random(seed)
    n, w, span, k, match_all = rng.randint(0, 25), rng.randint(1, 4), rng.randint(1, 30), rng.choice([1, 2, 5, 40]), rng.random() < 0.3
    lists = archive(rng, n, w, span, rng.choice([5, 30, 1000]))
    want = brute(lists, span, k, match_all)
    counts = set()
    for options in ({}, {"aggregator": "lattice"}, {"freeze": False}):
        got, trace = adaptive_search(lists, 0, span, k, match_all, **options)
        assert got == want
        counts.add(trace.accesses)
        assert trace.accesses <= trace.overlapping
    for options in ({"lattice": False}, {"lattice": True}, {"lattice": True, "grid": "cells"}):
        got, trace = BandSearch(lists, 0, span, k, match_all, **options).run()
        assert got == want
        counts.add(trace.accesses)
    assert len(counts) == 1  # a proven moment stays proven, so all stop alike
    assert BandSearch(lists, 0, span, k, match_all, stop=False).run()[0] == want
    assert BandSearch(lists, 0, span, k, match_all, access="best_list").run()[0] == want
    for regions in ("I", "I,II,III"):
        for more in ({}, {"psi": "per_region"}, {"order": "alternate"}, {"mode": "separate"}, {"lattice": False}):
            assert RegionSearch(lists, 0, span, k, regions=regions, match_all=match_all, **more).run()[0] == want


@pytest.mark.parametrize("seed", range(20))
def test_loose_ties_give_a_legal_top_k(seed):
    rng = random.Random(seed)
    lists = archive(rng, 12, 2, 10, 4)
    for got in (adaptive_search(lists, 0, 10, 2, tie="loose")[0], BandSearch(lists, 0, 10, 2, tie="loose").run()[0]):
        assert sum(got.values()) == sum(brute(lists, 10, 2, False).values())


@pytest.mark.parametrize("seed", range(20))
def test_bounded_and_stream(seed):
    rng = random.Random(seed)
    lists = archive(rng, 20, 3, 12, rng.choice([4, 100]))
    total = {}
    for x in lists:
        for s, o, v, *_ in x:
            total[(o, v)] = total.get((o, v), 0) + s
    ranked = sorted(total, key=lambda key: (-total[key], key))
    for lattice in (False, True):
        found = Bounded(lists, lattice).topk(5)
        assert {f[:2] for f in found} == set(ranked[:5])
        assert all(lo <= total[(o, v)] <= hi for o, v, lo, hi in found)
    assert [(s, key) for s, key, _ in Stream(lists)] == [(total[key], key) for key in ranked]


@pytest.mark.parametrize("seed", range(20))
def test_peeling_and_merging(seed):
    rng = random.Random(seed)
    parts = [(a := rng.randint(0, 20), a + rng.randint(1, 9), item(rng.randint(1, 9), o, 0)) for o in range(14)]
    whole, one = Bands(3), Bands(1)
    for p in parts:
        whole.insert([p])
    left = []
    for p in parts:
        left += one.insert([p])
    second = Bands(1)
    second.insert(left)
    assert second.lines[0].rows == whole.lines[1].rows  # the second line is the first of what remains
    a, b, both = Bands(3), Bands(3), Bands(3)
    for p in parts[:7]:
        a.insert([p])
    for p in parts[7:]:
        b.insert([p])
    both.insert([r for x in (b, a) for line in x.lines for r in line.rows])
    assert [x.rows for x in both.lines] == [x.rows for x in whole.lines]


def test_raising_leaves_deeper_lines():
    bands = Bands(3)
    for o, s in ((1, 9), (2, 7), (3, 5)):
        bands.insert([(0, 10, item(s, o, 0))])
    third = list(bands.lines[2].rows)
    assert bands.raise_score(0, 10, (2, 0), item(12, 2, 0)) == []
    assert [x.rows[0][2][2] for x in bands.lines] == [2, 1, 3] and bands.lines[2].rows == third


def test_line_take_and_gaps():
    line = Line()
    line.put(0, 10, item(5, 1, 0))
    line.put(3, 6, item(9, 2, 0))
    assert line.take(0, 10, (1, 0)) == [(0, 3), (6, 10)]
    assert [(a, b, it and it[2]) for a, b, it in line.over(0, 10)] == [(0, 3, None), (3, 6, 2), (6, 10, None)]


@pytest.mark.parametrize("lattice", [False, True])
def test_bounded_search_ranks_a_key_when_it_is_read_only(lattice):
    """The k best are kept, not picked anew from all keys at each posting."""
    from durable_rank.kernels.bounded import Bounded

    n = 3000
    lists = [[(n + 9 - i, i, i, 0, 1) for i in range(n)], [(n + 9 - i, n - i, n - i, 0, 1) for i in range(n)]]
    found, looks = Bounded(lists, lattice), [0]
    rank = found.rank

    def counted(key):
        looks[0] += 1
        return rank(key)

    found.rank = counted
    got = found.topk(5)
    total = {i: (n + 9 - i) * (i < n) + (9 + i) * (i > 0) for i in range(n + 1)}
    assert [x[0] for x in got] == sorted(total, key=lambda i: (-total[i], i))[:5]
    assert looks[0] <= 3 * found.trace.accesses


def test_reading_all_does_not_count_containers_anew():
    """A search without stop asks its container for its size at every posting: that mustn't go through the container."""
    from durable_rank.kernels.band_search import BandSearch

    lists = [[(500 - i, i, i, i % 7, i % 7 + 3) for i in range(400)], [(500 - i, 399 - i, 399 - i, (399 - i) % 7, (399 - i) % 7 + 3) for i in range(400)]]
    found = BandSearch(lists, 0, 10, 3, lattice=False, stop=False)

    class Parts(dict):
        def values(self):
            raise AssertionError("walked through")

    found.rest.parts = Parts()
    units, trace = found.run()
    assert trace.accesses == 800 and len(found.rest) == sum(len(found.rest.parts[key]) for key in found.rest.parts)
    assert units == BandSearch(lists, 0, 10, 3).run()[0]
