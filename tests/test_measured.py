"""Counters, pages and sizes that SQL can't say, worked out again in plain Python."""

import collections
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from durable_rank.kernels.adaptive import adaptive_search
from durable_rank.kernels.band_search import BandSearch, RegionSearch
from durable_rank.kernels.boxes import REGIONS, BoxTree, tree_cursors
from durable_rank.kernels.lists import TRACE
from durable_rank.operators import box_tree, index, layouts, rounds, search
from durable_rank.plans import workloads
from durable_rank.plans.workloads import BASE as Q
from durable_rank.sources import fixtures


@pytest.fixture(scope="module")
def postings(spark, sf):
    return fixtures.attribute_archive(spark, sf).persist()


@pytest.fixture(scope="module")
def rows(postings):
    return postings.collect()


def lists_of(rows):
    return [[(r.score, r.object_id, r.version_id, max(r.t_begin, Q.qb), min(r.t_end, Q.qe)) for r in rows if r.keyword == w and r.t_begin < Q.qe and r.t_end > Q.qb and r.score > 0] for w in Q.keywords]


RUNS = {
    "adaptive": lambda x: adaptive_search(x, Q.qb, Q.qe, Q.k)[1], "adaptive_lattice": lambda x: adaptive_search(x, Q.qb, Q.qe, Q.k, aggregator="lattice")[1], "band": lambda x: BandSearch(x, Q.qb, Q.qe, Q.k, lattice=False).run()[1],
    "band_lattice": lambda x: BandSearch(x, Q.qb, Q.qe, Q.k).run()[1], "region": lambda x: RegionSearch(x, Q.qb, Q.qe, Q.k).run()[1], "region_three": lambda x: RegionSearch(x, Q.qb, Q.qe, Q.k, regions="I,II,III").run()[1],
}


@pytest.mark.parametrize("method", sorted(RUNS))
def test_traces(postings, rows, method):
    want = RUNS[method](lists_of(rows))
    got = search.trace(postings, Q, method).first()
    assert {c: got[c] for c in TRACE} == {c: getattr(want, c) for c in TRACE}
    assert got.share_read == pytest.approx(want.accesses / sum(map(len, lists_of(rows))))


def test_measured_means(postings, rows):
    got = {r.method: r for r in search.measured(postings, [(7, Q)], ("band", "band_lattice")).collect()}
    for method, r in got.items():
        want = RUNS[method](lists_of(rows))
        assert r.query_id == 7 and all(r[c] == getattr(want, c) for c in TRACE) and r.micros > 0 and r.peak_bytes > 0
    assert len(got) == 2
    mean = workloads.means(postings, [(("a",), Q), (("a",), Q.but(qb=700, qe=760))], "name string", ("band",)).collect()
    assert len(mean) == 1 and mean[0].queries == 2 and mean[0].accesses == pytest.approx(sum(search.trace(postings, q, "band").first().accesses for q in (Q, Q.but(qb=700, qe=760))) / 2)


@pytest.mark.parametrize("layout", ["endpoint", "segment"])
@pytest.mark.parametrize("method", ["band_lattice", "region"])
def test_tree_traces(postings, rows, layout, method):
    built = layouts.build(postings, layout).persist()
    tiles = [collections.defaultdict(list) for _ in Q.keywords]
    for r in built.collect():
        if r.keyword in Q.keywords:
            tiles[Q.keywords.index(r.keyword)][r.tile].append((r.score, r.object_id, r.version_id, r.t_begin, r.t_end))
    touched = [{n: t for n, t in own.items() if min(p[3] for p in t) < Q.qe and max(p[4] for p in t) > Q.qb} for own in tiles]
    cursors = tree_cursors([BoxTree(t) for t in touched], Q.qb, Q.qe)
    made = RegionSearch(lists_of(rows), Q.qb, Q.qe, Q.k, cursors=cursors) if method == "region" else BandSearch(lists_of(rows), Q.qb, Q.qe, Q.k, cursor=cursors(REGIONS))
    want = made.run()[1]
    got = box_tree.tree_trace(built, Q, method).first()
    assert {c: got[c] for c in TRACE} == {c: getattr(want, c) for c in TRACE} and want.pages > 0
    built.unpersist()


def test_rounds_trace(postings, rows):
    at = rounds.depth_thresholds(postings, Q, [1 / 64, 1 / 16, 1 / 4])
    own = [r for r in rows if r.keyword in Q.keywords and r.t_begin < Q.qe and r.t_end > Q.qb and r.score > 0]
    got = {r["round"]: r.read for r in rounds.rounds_trace(postings, Q).collect()}
    assert got == {i: sum(r.score >= at[r.keyword][i] for r in own) for i in range(3)}


@pytest.mark.parametrize("layout", workloads.LAYOUTS)
def test_sizes(postings, rows, layout):
    built = workloads.layout_table(postings, layout)
    got = {r.layout: r for r in workloads.layout_sizes(postings).collect()}[layout]
    tiles = collections.Counter((r.keyword, r.tile) for r in built.collect())
    assert (got.postings, got.boxes, got.bytes) == (sum(tiles.values()), len(tiles), 16 * sum(tiles.values()) + 44 * len(tiles))
    assert got.postings == len(rows) or layout == "sliced"


@pytest.mark.parametrize("layout", ["flat", "sliced"])
def test_list_pages(postings, layout):
    built, stops = layouts.build(postings, layout), workloads.stop_scores(postings, Q)
    stop = {r.keyword: r.stop for r in stops.collect()}
    per, false = collections.Counter(), 0
    for r in built.collect():
        if r.keyword in stop and r.score >= stop[r.keyword] and (layout == "flat" or r.s < Q.qe and r.e > Q.qb):
            per[r.keyword, r.tile] += 1
            false += not (r.t_begin < Q.qe and r.t_end > Q.qb)
    got = layouts.pages(built, layouts.boxes(built), Q, stops, layout).first()
    assert (got.pages, got.read, got.false_hits) == (sum(-(-n // 256) for n in per.values()), sum(per.values()), false)


@pytest.mark.parametrize("layout", ["interval_tree", "segment_tree"])
@pytest.mark.parametrize("depth", [1, 4, 7])
def test_tree_models(postings, rows, layout, depth):
    own = [r for r in rows if r.keyword in Q.keywords and r.t_end > r.t_begin]
    lo, hi = min(r.t_begin for r in own), max(r.t_end for r in own)
    per = collections.Counter()
    for r in own:
        found = []

        def walk(level, node, r=r, found=found):
            w = (hi - lo) / 2**level
            a, b = node * w + lo, (node + 1) * w + lo
            if r.t_begin <= a and b <= r.t_end or level == depth:
                found.append((level, node))
                return
            for child in (2 * node, 2 * node + 1):
                first, last = (math.floor((t - lo) / (w / 2)) for t in (r.t_begin, r.t_end - 1))
                if first <= child <= last:
                    walk(level + 1, child)

        if layout == "segment_tree":
            walk(0, 0)
        else:
            for level in range(depth + 1):
                w = (hi - lo) / 2**level
                first, last = (math.floor((t - lo) / w) for t in (r.t_begin, r.t_end - 1))
                if first == last:
                    found = [(level, first)]
        for level, node in found:
            w = (hi - lo) / 2**level
            if node * w + lo < Q.qe and (node + 1) * w + lo > Q.qb:
                per[r.keyword, level, node] += 1
    got = layouts.interval_tree_pages(postings, Q, layout, depth).first()
    assert (got.pages, got.read) == (sum(-(-n // 256) for n in per.values()), sum(per.values()))


def test_cube_margins(spark, sf):
    got = workloads.cube(spark, sf).collect()
    cells = {(r.w, r.length): r.share_read for r in got if r.level == 0}
    assert len(cells) == 20
    whole = next(r.share_read for r in got if r.level == 3)
    assert whole == pytest.approx(sum(cells.values()) / 20)
    assert all(r.share_read == pytest.approx(sum(v for (w, _), v in cells.items() if w == r.w) / 5) for r in got if r.level == 1)
    p = fixtures.attribute_archive(spark, sf)
    assert cells[2, 30] == pytest.approx(search.trace(p, Q.but(keywords=workloads.ATTRIBUTE_WORDS[:2], qe=Q.qb + 30), "band_lattice").first().share_read)


def test_classes_are_the_measured_ones(spark, sf):
    rows = workloads.by_class(spark, sf).collect()
    assert {r["class"] for r in rows} <= {"HH", "HL", "LH", "LL"} and all(1 <= r.queries <= 5 for r in rows)
    assert all(sum(x["class"] == r["class"] for x in rows) == 4 for r in rows)


@pytest.mark.parametrize("method", sorted(RUNS))
def test_a_search_over_prefixes_is_the_search_over_whole_lists(postings, rows, method):
    """Rounds over ever deeper shares of the lists: the same counters, and a share that is too small says so."""
    from durable_rank.kernels.lists import Prefix, Unread

    whole, counts = lists_of(rows), []
    for x in whole:
        at = [("I" if p[4] >= Q.qe else "II") if p[3] <= Q.qb else ("III" if p[4] >= Q.qe else "IV") for p in x]
        counts.append({r: at.count(r) for r in REGIONS})
    few = [Prefix.of(*(np.array(v) for v in zip(*sorted(x, key=lambda p: -p[0])[:3], strict=True)), c) for x, c in zip(whole, counts, strict=True)]
    with pytest.raises(Unread):
        RUNS[method](few)
    want = RUNS[method](whole)
    for depths in ((1,), (1 / 256, 1 / 2, 1)):
        got = search.measured(postings, [(7, Q), (8, Q.but(k=3))], (method,), False, depths).where("query_id = 7").collect()
        assert len(got) == 1 and all(got[0][c] == getattr(want, c) for c in TRACE)


def test_plain_containers_look_at_a_key_again_only_with_a_new_segment():
    """Postings by the thousand on one moment each: the looks at upper bounds grow as the accesses, not as their square."""
    n = 4000
    lists = [[(n + 50 - i, i, i, 0, 10) for i in range(n)], [(n + 50 - i // 2, n - i, n - i, 0, 10) for i in range(n)]]
    search_ = BandSearch(lists, 0, 10, 3, lattice=False)
    looks, beats = [0], search_.beats

    def counted(*x):
        looks[0] += 1
        return beats(*x)

    search_.beats = counted
    units, trace = search_.run()
    assert units == BandSearch(lists, 0, 10, 3).run()[0] and len(search_.rest) == sum(map(len, search_.rest.parts.values()))
    assert looks[0] < 6 * trace.inserts


@pytest.mark.parametrize("options", [{}, {"lattice": True}, {"incremental": True}, {"only": "I"}])
def test_bounded_search_over_shares_of_lists(postings, options):
    """Shares that are too small are followed by whole lists: the same rows, bounds included where whole lists are read."""
    whole = sorted(map(tuple, search.bounded_topk(postings, Q, depths=(1,), **options).collect()))
    assert whole and whole == sorted(map(tuple, search.bounded_topk(postings, Q, depths=(1 / 512, 1 / 2, 1), **options).collect()))


def test_a_lattice_search_looks_at_versions_not_at_pieces(monkeypatch):
    """A version's bounds are kept once for all pieces: the same units and counters as piece by piece, with a few looks at upper bounds a posting."""
    from durable_rank.kernels.lists import Cursor

    def made(mixed):
        own = [(i, 10 * i + j, a, b) for i in range(300) for j, (a, b) in enumerate(((0, 3 + i % 50), (3 + i % 50, 60)))]
        return [[(1 + (i * f) % 997, i, v, a, b - (mixed and v % 7 == 0 and f > 400)) for i, v, a, b in own if (i + v) % f] for f in (389, 401, 419)]

    looks, missing = [0], Cursor.missing

    def counted(self, mask):
        looks[0] += 1
        return missing(self, mask)

    for mixed in (False, True):
        for options in ({}, {"tie": "loose"}, {"match_all": True}, {"freeze": False}, {"needed": 30}):
            want = adaptive_search(made(mixed), 0, 60, 5, aggregator="plain", **options)
            monkeypatch.setattr(Cursor, "missing", counted)
            looks[0] = 0
            got = adaptive_search(made(mixed), 0, 60, 5, aggregator="lattice", **options)
            monkeypatch.undo()
            assert got == want
            assert mixed or looks[0] < 12 * got[1].accesses


def test_few_lists_are_searched_whole_at_once(postings, monkeypatch):
    """Where whole lists fit a task no round over a share of them comes first, and its searches are not done twice."""
    steps, written = [], search.written
    monkeypatch.setattr(search, "written", lambda df, name: steps.append(name) or written(df, name))
    got = search.measured(postings, [(1, Q), (2, Q.but(k=40))], ("band", "band_lattice"), False)
    assert got.count() == 4 and steps == ["lists", "measured"]


def test_bands_take_out_only_keys_they_took_in(monkeypatch):
    """A posting whose version never ranked isn't looked for in each of the k lines; lengths are as counted."""
    from durable_rank.kernels.lists import Line

    lists = [[(1000 - i, i, i, i % 5, 10) for i in range(500)], [(500 - i // 2, i, i, i % 5, 10) for i in range(500)]]
    takes, take = [0], Line.take

    def counted(self, a, b, key):
        takes[0] += 1
        return take(self, a, b, key)

    monkeypatch.setattr(Line, "take", counted)
    made = BandSearch(lists, 0, 10, 10, lattice=False, stop=False)
    units, trace = made.run()
    assert trace.accesses == 1000 and takes[0] < 2 * 10 * 60 and len(made.bands) == sum(map(len, made.bands.lines))
    assert units == BandSearch(lists, 0, 10, 10).run()[0]


def test_a_search_of_unstated_width_makes_its_postings_once(postings, monkeypatch):
    steps, written = [], search.written
    monkeypatch.setattr(search, "written", lambda df, name: steps.append(name) or written(df, name))
    want = sorted(map(tuple, search.search(postings, Q, "band_read_all", Q.length).collect()))
    assert not steps and want == sorted(map(tuple, search.search(postings, Q, "band_read_all").collect())) and steps == ["own"]


def test_counted_texts_give_the_archive_of_the_texts(spark, sf):
    """Words are counted where the texts are read: what follows neither reads the texts nor moves them."""
    words = ["the", "of", "and", "des", "et", "nosuchword"]
    made = fixtures.counted_archive(spark, sf, words)
    want = sorted(map(tuple, fixtures.text_archive(spark, sf, keywords=words).select(made.columns).collect()))
    assert want and want == sorted(map(tuple, made.collect()))
    assert not any("documents.parquet" in f for f in made.inputFiles())


def test_words_are_counted_where_texts_are_taken_apart(spark):
    """A keyword is one entry with its number, as tokens finds it; odd letters, empty and missing texts included."""
    texts = ["The the THE end", "\u212aing\u0130stan the\u00e9the", "", None, "1a2a_a-A\n\ta\x00a", "x" * 70000 + " the"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    want = {r.doc_id: collections.Counter(r.w or []) for r in docs.select("doc_id", index.tokens(F.col("text")).alias("w")).collect()}
    keywords = ["the", "a", "king", "i", "stan", "istan", "nosuchword"]
    got = index.counted_words(docs, "doc_id", "text", keywords).collect()
    assert {r.doc_id: (r.dl, {x.keyword: x.tf for x in r.words}) for r in got} == {i: (sum(w.values()), {x: w[x] for x in keywords if x in w}) for i, w in want.items()}
    assert all(len({x.keyword for x in r.words}) == len(r.words) for r in got) and got[0].words[0].tf == 3


def test_panels_read_texts_once_and_search_whole_lists_once(spark, sf, monkeypatch):
    """The searches of neighbouring words of two classes: one round, over an archive of counted words."""
    steps, written = [], search.written
    for m in (search, workloads, fixtures):
        monkeypatch.setattr(m, "written", lambda df, name: steps.append(name) or written(df, name))
    rows = workloads.panels(spark, sf).collect()
    assert steps == ["bags", "pool", "lists", "measured"] and {r["class"] for r in rows} <= {"HH", "HL"}
    assert all({r.method for r in rows if (r["class"], r.w) == (x["class"], x.w)} == {*workloads.THREE, "region"} for x in rows)


@pytest.mark.parametrize(("made", "most"), [(lambda x: BandSearch(x, 0, 60, 5, lattice=False), 0.5), (lambda x: BandSearch(x, 0, 60, 5), 2), (lambda x: BandSearch(x, 0, 60, 5, grid="cells"), 2), (lambda x: RegionSearch(x, 0, 60, 5), 2)])
def test_postings_that_rank_nowhere_dont_walk_lines(made, most, monkeypatch):
    """Most postings lose everywhere and the last line seldom changes: lines aren't walked to place them, nor for each look at the stop."""
    from durable_rank.kernels.lists import Line

    n = 3000
    lists = [[(9000 - i * f % n, i, i, i % 50, i % 50 + 10) for i in range(n)] for f in (1, 7, 11)]
    lists[0] += [(5, n, n, 0, 60)]
    walks, over = [0], Line.over

    def counted(self, a, b):
        walks[0] += 1
        return over(self, a, b)

    want = adaptive_search(lists, 0, 60, 5, aggregator="lattice")[0]
    search_ = made(lists)
    monkeypatch.setattr(Line, "over", counted)
    units, trace = search_.run()
    assert units == want and trace.accesses > 2 * n and walks[0] < most * trace.accesses


def test_tasks_start_with_the_largest(spark):
    """Numbers go to partitions of their own, in order; a kernel runs without searches for cycles, which go on after it."""
    import gc

    for n in (1, 2, 27):
        numbers = search.numbers_in_order(spark, n)
        rows = spark.createDataFrame([(i, x) for i, x in enumerate(numbers)], "i int, search int").repartition(n, "search")
        assert len(set(numbers)) == n and all(r.i == r.at for r in rows.selectExpr("i", "spark_partition_id() AS at").collect())
    with pytest.raises(ZeroDivisionError), search.uncollected():
        assert not gc.isenabled()
        raise ZeroDivisionError
    assert gc.isenabled()


def fed(lists, steps=(0.5, 0), batch=7):
    """Lists of tuples as a feed gives them, and what it has given."""
    from durable_rank.kernels.lists import Feed

    at = lambda p: REGIONS[2 * (p[3] > Q.qb) + (p[4] < Q.qe)]
    rows, given = [], [0]
    for j, x in enumerate(lists):
        cuts = [sorted((p[0] for p in x), reverse=True)[int(len(x) * s)] for s in steps]
        rows += [(sum(p[0] < c for c in cuts), j, -p[0], *p[1:]) for p in x]
    rows.sort()

    def batches():
        for i in range(0, len(rows), batch):
            given[0] += len(rows[i : i + batch])
            _, which, score, *rest = (np.array(c) for c in zip(*rows[i : i + batch], strict=True))
            yield which, -score, *rest

    return Feed(batches(), [{r: sum(at(p) == r for p in x) for r in REGIONS} for x in lists]), given


@pytest.mark.parametrize("method", sorted(RUNS))
def test_a_search_of_a_feed_is_the_search_of_lists(rows, method, monkeypatch):
    """The same counters over lists that come in as they are read, and again over what has come in."""
    from durable_rank.kernels import lists

    monkeypatch.setattr(lists, "STEP", 20)
    whole = lists_of(rows)
    feed, _ = fed(whole)
    want = RUNS[method](whole)
    assert RUNS[method](feed.lists) == want and RUNS[method](feed.lists) == want


def test_a_feed_is_taken_in_as_far_as_it_is_read(monkeypatch):
    """Lists whose best postings decide: what lies below stays where it is."""
    from durable_rank.kernels import lists

    monkeypatch.setattr(lists, "STEP", 50)
    n = 4000
    long = [[(2 * n - i, (i * f) % n, (i * f) % n, Q.qb, Q.qe) for i in range(n)] for f in (1, 3, 7)]
    feed, given = fed(long, tuple(i / 16 for i in range(1, 16)), 50)
    search_ = BandSearch(feed.lists, Q.qb, Q.qe, Q.k)
    trace = search_.run()[1]
    assert given[0] < trace.accesses + 2 * 3 * n / 16 and sum(x.filled for x in feed.lists) == given[0] and trace.overlapping == 3 * n
    assert trace.accesses == RUNS["band"](long).accesses
