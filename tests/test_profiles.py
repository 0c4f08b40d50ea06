"""Layouts of counted postings in place of postings, and searches over nodes and prefixes in place of whole trees."""

import random

import numpy as np
import pytest

from durable_rank.kernels.boxes import REGIONS, BoxScan, BoxTree, Nodes, NodeScan, region_of
from durable_rank.kernels.lists import TRACE, Prefix, Unread
from durable_rank.operators import box_tree, layouts
from durable_rank.plans import workloads
from durable_rank.plans.workloads import BASE as Q
from durable_rank.sources import fixtures


@pytest.fixture(scope="module")
def postings(spark, sf):
    return fixtures.attribute_archive(spark, sf).persist()


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("regions", [REGIONS, ("I",), ("II", "IV"), ("III",)])
def test_nodes_and_sorted_postings_give_what_the_queue_gives(seed, regions):
    rng, qb, qe, tiles = random.Random(seed), 20, 33, {}
    for i in range(300):
        a = rng.randrange(60)
        tiles.setdefault(a // 7 * 5 + rng.randrange(5), []).append((rng.randint(1, 40), i % 97, i, a, a + rng.randint(1, 20)))
    meets = lambda p, names: p[3] < qe and p[4] > qb and region_of(p[3], p[4], qb, qe) in names
    tiles = {n: t for n, t in tiles.items() if min(p[3] for p in t) < qe and max(p[4] for p in t) > qb}
    order = sorted(tiles, key=lambda n: n % 3)
    bounds = [[f(p[c] for p in tiles[n]) for n in order] for c, f in ((3, min), (3, max), (4, min), (4, max))]
    counts = {r: [sum(meets(p, (r,)) for p in tiles[n]) for n in order] for r in REGIONS}
    nodes = Nodes(order, bounds, [max(p[0] for p in tiles[n]) for n in order], counts, [len(tiles[n]) for n in order], fanout=4)
    own = [(p[0], p[1], p[2], max(p[3], qb), min(p[4], qe)) for t in tiles.values() for p in t if meets(p, regions)]
    size = {r: sum(counts[r]) for r in regions}
    new = NodeScan(nodes, Prefix.of(*(np.array(x) for x in zip(*own, strict=True)), size), qb, qe, regions)
    old = BoxScan(BoxTree(tiles, fanout=4), qb, qe, regions)
    while True:
        assert (new.bound, bool(new.heap), set(new.pages), new.false_hits) == (old.bound, bool(old.heap), set(old.pages), old.false_hits)
        want, got = old.next(), new.next()
        if want is None:
            assert got is None and set(new.pages) == set(old.pages)
            break
        assert got == (*want[:3], max(want[3], qb), min(want[4], qe))
    few = sorted(own, key=lambda p: -p[0])[:4]
    scan = NodeScan(nodes, Prefix.of(*(np.array(x) for x in zip(*few, strict=True)), size), qb, qe, regions)
    with pytest.raises(Unread):
        for _ in own:
            assert scan.next() is not None


@pytest.mark.parametrize("layout", workloads.LAYOUTS)
def test_a_profile_has_the_tiles_of_its_postings(postings, layout):
    alike = layouts.profile(postings)
    one, two = (sorted(map(tuple, layouts.boxes(layouts.build(x, layout)).collect())) for x in (postings, alike))
    assert one == two and alike.count() < postings.count() + 1
    assert layouts.slices_for(alike, 1.5) == layouts.slices_for(postings, 1.5)


def test_a_scan_by_a_profile_gives_the_postings(postings):
    built = layouts.build(layouts.profile(postings), "segment").persist()
    want = postings.where(postings.keyword.isin(*Q.keywords) & (postings.t_begin < Q.qe) & (postings.t_end > Q.qb))
    assert sorted(map(tuple, layouts.scan(built, layouts.boxes(built), Q, postings).collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("method", ["band", "region"])
def test_tree_search_over_shares_of_lists(postings, method):
    built = layouts.build(layouts.profile(postings), "endpoint").persist()
    whole, parts = (box_tree.tree_trace(built, Q, method, postings=postings, depths=x).first() for x in ((1,), (1 / 512, 1 / 2, 1)))
    assert whole == parts and whole.pages > 0 and all(whole[c] is not None for c in TRACE)


def test_rows_of_measured_searches_are_short(postings, monkeypatch):
    """A search's rows have no text and no column that is the same for all of them but the search's number."""
    from pyspark.sql.group import GroupedData

    from durable_rank.operators import search

    seen, old = [], GroupedData.applyInPandas
    monkeypatch.setattr(GroupedData, "applyInPandas", lambda self, *x: (seen.append(dict(self._df.dtypes)), old(self, *x))[1])
    got = search.measured(postings, [(7, Q)], ("band_lattice",), False).first()
    want = search.trace(postings, Q, "band_lattice").first()
    assert all(got[c] == want[c] for c in TRACE)
    assert seen[0] == {"search": "int", "list": "tinyint", "object_id": "bigint", "version_id": "bigint", "a": "int", "b": "int", "score": "bigint"}
