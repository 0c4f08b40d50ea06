"""Trees of boxes: order of the scan, pages, and searches that read from them."""

import random

import pytest
from pyspark.sql import functions as F

from durable_rank.kernels.adaptive import adaptive_search
from durable_rank.kernels.band_search import BandSearch, RegionSearch
from durable_rank.kernels.boxes import REGIONS, BoxScan, BoxTree, may_hold, region_of, tree_cursors
from durable_rank.operators import box_tree, layouts, search
from durable_rank.plans.workloads import BASE
from durable_rank.sources import fixtures


def points(seed, n, span=60):
    rng = random.Random(seed)
    out = []
    for i in range(n):
        a = rng.randrange(span)
        out.append((rng.randint(1, 40), i % 97, i, a, a + rng.randint(1, 20)))
    return out


def tiled(rows, page=6, side=3):
    rows = sorted(rows, key=lambda p: p[3])
    stripe = -(-len(rows) // side)
    tiles, number = {}, 0
    for i in range(0, len(rows), stripe):
        own = sorted(rows[i : i + stripe], key=lambda p: p[4])
        for j in range(0, len(own), page):
            tiles[number] = own[j : j + page]
            number += 1
    return tiles


def test_worked_example():
    """Eleven postings in five leaves under two nodes: only leaves that hold something of the query are read."""
    tiles = {0: [(90, 1, 1, 5, 7), (20, 2, 2, 4, 6)], 1: [(80, 3, 3, 1, 2), (70, 4, 4, 2, 3)], 2: [(60, 5, 5, 6, 12)], 3: [(50, 6, 6, 9, 12)], 4: [(40, 7, 7, 5, 20)]}
    tree = BoxTree(tiles, fanout=3)
    assert tree.leaves == 5 and tree.size == 8
    scan, got = BoxScan(tree, 5, 7), []
    while (p := scan.next()) is not None:
        got.append(p[1])
    assert got == [1, 5, 7, 2] and {x[1] for x in scan.pages if x[0] == 0} == {0, 2, 4} and scan.false_hits == 0


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("regions", [REGIONS, ("I",), ("II", "IV"), ("III",)])
def test_scan_is_sorted_and_whole(seed, regions):
    rows, qb, qe = points(seed, 200), 20, 33
    want = sorted((p for p in rows if p[3] < qe and p[4] > qb and region_of(p[3], p[4], qb, qe) in regions), key=lambda p: (-p[0], p[1], p[2], p[3]))
    tree = BoxTree(tiled(rows), fanout=4)
    scan, got, bound = BoxScan(tree, qb, qe, regions), [], 10**9
    while (p := scan.next()) is not None:
        assert p[0] <= bound and scan.bound <= p[0]
        bound = scan.bound
        got.append(p)
    assert got == want and len(set(scan.pages)) == len(scan.pages) <= tree.size
    scan = BoxScan(tree, qb, qe, regions)
    for _ in range(3):
        scan.next()
    assert not got or len(scan.pages) < tree.size  # stops early, reads less


@pytest.mark.parametrize("seed", range(5))
def test_boxes_never_hide_a_region(seed):
    rows = points(seed, 60)
    box = (min(p[3] for p in rows), max(p[3] for p in rows), min(p[4] for p in rows), max(p[4] for p in rows))
    for qb, qe in ((10, 30), (0, 3), (50, 90), (5, 6)):
        for p in rows:
            assert may_hold(region_of(p[3], p[4], qb, qe), box, qb, qe)


@pytest.mark.parametrize("seed", range(8))
@pytest.mark.parametrize("all_of", [False, True])
@pytest.mark.parametrize("access", ["round_robin", "best_list"])
def test_searches_agree_with_sorted_lists(seed, all_of, access):
    qb, qe, k = 20, 40, 3
    raw = [points(seed * 10 + i, 120) for i in range(3)]
    raw = [list({(p[1], p[2]): (p[0], p[1], p[2], 20 + p[2] % 13, 26 + p[2] % 13 + p[2] % 9) for p in x}.values()) for x in raw]  # versions are alike in all lists
    lists = [[(s, o, v, max(a, qb), min(b, qe)) for s, o, v, a, b in x if a < qe and b > qb] for x in raw]
    cursors = tree_cursors([BoxTree(tiled(x), fanout=4) for x in raw], qb, qe)
    want = BandSearch(lists, qb, qe, k, all_of, lattice=False, stop=False).run()[0]
    for lattice in (False, True):
        units, trace = BandSearch(lists, qb, qe, k, all_of, lattice=lattice, cursor=cursors(REGIONS, access)).run()
        assert units == want and trace.pages > 0 and trace.repeated_pages == 0
    assert adaptive_search(lists, qb, qe, k, all_of, cursor=cursors(REGIONS, access))[0] == want
    for regions in ("I", "I,II,III"):
        for aggregator in ("plain", "lattice"):
            units, trace = RegionSearch(lists, qb, qe, k, regions, match_all=all_of, cursors=cursors, aggregator=aggregator, access=access).run()
            assert units == want and 0 <= trace.repeated_pages < trace.pages
            assert RegionSearch(lists, qb, qe, k, regions, match_all=all_of, aggregator=aggregator, access=access).run()[0] == want


@pytest.fixture(scope="module")
def built(spark, sf):
    return layouts.build(fixtures.attribute_archive(spark, sf), "endpoint").persist()


def test_nodes_bound_what_is_below(built):
    rows = box_tree.nodes(built, fanout=4).collect()
    by = {(r.keyword, r.level, r.node): r for r in rows}
    top = {}
    for r in rows:
        top[r.keyword] = max(top.get(r.keyword, 0), r.level)
        if (r.keyword, r.level + 1, r.node // 4) in by:
            u = by[r.keyword, r.level + 1, r.node // 4]
            assert u.tb_lo <= r.tb_lo and u.tb_hi >= r.tb_hi and u.te_lo <= r.te_lo and u.te_hi >= r.te_hi and u.s_max >= r.s_max
    assert all(sum(r.keyword == w and r.level == n for r in rows) == 1 for w, n in top.items())
    assert sum(r.n for r in rows if r.level == 0) == built.count()


@pytest.mark.parametrize("n", [1, 40, 5000])
def test_ordered_scan(built, n):
    own = [r for r in built.collect() if r.keyword in BASE.keywords and r.t_begin < BASE.qe and r.t_end > BASE.qb]
    want = []
    for w in BASE.keywords:
        rows = sorted((r for r in own if r.keyword == w), key=lambda r: (-r.score, r.object_id, r.version_id, r.t_begin))[:n]
        want += [(w, i + 1, r.object_id, r.version_id, r.score) for i, r in enumerate(rows)]
    assert sorted((r.keyword, r["rank"], r.object_id, r.version_id, r.score) for r in box_tree.ordered_scan(built, BASE, n).collect()) == sorted(want)


def test_ordered_scan_reads_tiles_down_to_its_bound(built):
    plan = box_tree.ordered_scan(built, BASE, 20)._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan and "Python" not in plan and "Cartesian" not in plan and "NestedLoop" not in plan


@pytest.mark.parametrize("method", ["band", "band_lattice", "adaptive_lattice", "region", "region_three", "region_separate"])
@pytest.mark.parametrize("width", [None, 20])
def test_tree_search_answers(built, method, width):
    want = sorted(tuple(r) for r in search.durable_topk(built.select(*box_tree.POSTING), BASE, "units").collect())
    assert sorted(tuple(r) for r in box_tree.tree_search(built, BASE, method, width).collect()) == want


def test_region_search_repeats_pages(built):
    one, two = (box_tree.tree_trace(built, BASE, m).collect()[0] for m in ("band_lattice", "region_separate"))
    assert one.repeated_pages == 0 < one.pages and two.repeated_pages > 0
    assert one.pages <= box_tree.nodes(built).where(F.col("keyword").isin(*BASE.keywords)).count()


def test_slices_within_budget(spark, sf):
    p = fixtures.attribute_archive(spark, sf)
    n = p.count()
    for budget in (1.05, 1.5, 3.0):
        k = layouts.slices_for(p, budget)
        assert k == 1 or layouts.build(p, "sliced", k).count() <= budget * n
    assert layouts.slices_for(p, 100.0) == 64 and layouts.slices_for(p) <= layouts.slices_for(p, 1.5)
    assert layouts.slices_for(p.limit(0)) == 1


@pytest.mark.parametrize("layout", ["endpoint", "segment"])
def test_tiles_do_not_depend_on_the_order_of_rows(spark, layout):
    """Postings by the thousand, dealt to tasks in other ways: every posting keeps its tile, and tiles hold a page each."""
    i = F.col("id")
    rows = spark.range(60_000).select(F.lit("w").alias("keyword"), i.alias("object_id"), i.alias("version_id"), (F.pmod(F.hash(i), F.lit(20_011))).cast("bigint").alias("t_begin"), F.pmod(F.hash(i + 7), F.lit(5_003)).cast("bigint").alias("score"))
    rows = rows.withColumn("t_end", F.col("t_begin") + 1 + F.pmod(F.hash(F.col("object_id") + 3), F.lit(9_001))).select("keyword", "object_id", "version_id", "t_begin", "t_end", "score")
    tiles = [{r.object_id: r.tile for r in layouts.build(x, layout).collect()} for x in (rows.repartition(7, "score"), rows.repartition(3, "object_id"))]
    assert len(tiles[0]) == 60_000 and tiles[0] == tiles[1]
    import collections

    sizes = collections.Counter(tiles[0].values())
    assert max(sizes.values()) < 2 * layouts.PAGE and len(sizes) > 200
