"""Searches, layouts, rounds, streams and SQL functions on the smallest tables; plans that must hold at scale."""

import random

import pytest
from pyspark.sql import functions as F

from durable_rank import DurableQuery
from durable_rank.functions.registry import durable_sql, register_all
from durable_rank.functions.scoring import cosine, cosine_of
from durable_rank.model import POSTING
from durable_rank.operators import aggregate_rank, extensions, index, layouts, measures, regions, search
from durable_rank.operators.exact import exact_split, exact_units
from durable_rank.operators.timeline import pieces, slab_bounds, version_scores
from durable_rank.plans import workloads
from durable_rank.sources import fixtures, tables
from durable_rank.streaming import versions as streaming

Q = DurableQuery(("price", "quantity", "discount"), 730, 790)


def show(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def attribute(spark, sf):
    return fixtures.attribute_archive(spark, sf).persist()


def archive(spark, rows):
    """rows: keyword, object, begin, end, score."""
    return spark.createDataFrame([(w, o, i, a, b, s) for i, (w, o, a, b, s) in enumerate(rows)], POSTING)


FIVE = [("x", 1, 0, 8, 60), ("x", 1, 8, 10, 45), ("x", 2, 0, 5, 95), ("x", 2, 5, 10, 80), ("x", 3, 0, 10, 50), ("x", 4, 0, 2, 100), ("x", 4, 2, 3, 70), ("x", 4, 3, 7, 40), ("x", 4, 7, 10, 25), ("x", 5, 0, 3, 30), ("x", 5, 3, 10, 75)]


@pytest.mark.parametrize("method", ["exact", "units", "sweep", "bands", "slab_regions", "rounds", "adaptive", "band", "band_lattice", "region", "region_three"])
def test_five_documents(spark, method):
    p, q = archive(spark, FIVE), DurableQuery(("x",), 0, 10, 3)
    assert {(r.object_id, r.durable_units) for r in search.durable_topk(p, q.but(r=0.1), method).collect()} == {(2, 10), (1, 8), (5, 7), (4, 3), (3, 2)}
    assert {r.object_id for r in search.durable_topk(p, q.but(r=1.0), method).collect()} == {2}
    assert {r.object_id for r in search.durable_topk(p, q.but(r=0.6), method).collect()} == {1, 2, 5}


def test_five_documents_by_aggregates(spark):
    p, q = archive(spark, FIVE), DurableQuery(("x",), 0, 10, 3, 0.6)
    top = {how: [r.object_id for r in aggregate_rank.interval_topk(p, q, how).orderBy("rank").collect()] for how in ("max", "min", "avg")}
    assert top == {"max": [4, 2, 5], "min": [2, 3, 1], "avg": [2, 5, 1]} or {k: set(v) for k, v in top.items()} == {"max": {4, 2, 5}, "min": {2, 3, 1}, "avg": {2, 5, 1}}
    answers = search.durable_topk(p, q)
    share = {how: aggregate_rank.missing_share(answers, aggregate_rank.interval_topk(p, q, how)).first() for how in top}
    assert (share["max"].missing, share["min"].missing, share["avg"].missing) == (1, 1, 0)


def test_regions(spark):
    p = archive(spark, [("x", 1, 1, 9, 5), ("x", 2, 2, 5, 5), ("x", 3, 6, 10, 5), ("x", 4, 5, 7, 5), ("x", 5, 1, 4, 5), ("x", 6, 8, 9, 5)])
    got = {r.object_id: r.region for r in regions.label_regions(p, DurableQuery(("x",), 4, 8)).collect()}
    assert got == {1: "I", 2: "II", 3: "III", 4: "IV"}


@pytest.mark.parametrize("rows", [[], [("x", 1, 0, 5, 0)], [("y", 1, 0, 5, 3)], [("x", 1, 20, 30, 3)]])
@pytest.mark.parametrize("method", ["exact", "units", "sweep", "bands", "slab_regions", "rounds", "band_lattice", "adaptive", "region"])
def test_nothing_to_rank(spark, rows, method):
    assert search.durable_topk(archive(spark, rows), DurableQuery(("x", "z"), 0, 10, 3), method).count() == 0


def test_query_is_checked():
    for bad in ({"k": 0}, {"r": 0}, {"r": 1.1}, {"qe": 0}, {"keywords": ()}, {"keywords": ("a", "a")}, {"match": "some"}):
        with pytest.raises(ValueError):
            DurableQuery(("a",), 0, 10).but(**bad)
    assert DurableQuery(("a",), 0, 7, r=0.5).needed == 4 and DurableQuery(("a",), 0, 10, r=0.3).needed == 3


def test_ties_go_to_the_smaller_object(spark):
    p, q = archive(spark, [("x", o, 0, 10, 7) for o in range(6)]), DurableQuery(("x",), 0, 10, 2)
    for method in ("exact", "units", "sweep", "bands", "slab_regions", "rounds", "adaptive", "band", "band_lattice", "region"):
        assert [r[0] for r in show(search.durable_topk(p, q, method))] == [0, 1]


def test_open_versions_end_at_the_horizon(spark):
    p = spark.createDataFrame([("x", 1, 1, 3, None, 5)], POSTING)
    assert show(version_scores(p, DurableQuery(("x",), 0, 10), horizon=8).select("a", "b")) == [(3, 8)]


@pytest.mark.parametrize("width", [1, 7, 60, 500])
def test_slab_width_does_not_matter(attribute, width):
    want = show(exact_units(attribute, Q))
    assert show(exact_split(attribute, Q, width)) == want
    assert show(regions.slab_regions(attribute, Q, width)) == want
    if width > 1:
        assert show(search.search(attribute, Q, "band_lattice", width)) == want


def test_pieces_cover_the_interval(attribute):
    rows = show(pieces(version_scores(attribute, Q), Q, 20).select("a", "b"))
    assert rows[0][0] == Q.qb and rows[-1][1] == Q.qe and all(x[1] == y[0] for x, y in zip(rows, rows[1:], strict=False))
    bounds = slab_bounds(version_scores(attribute, Q), Q, 10**9, 5)
    assert bounds[0] == Q.qb and bounds[-1] == Q.qe and len(bounds) <= 6


def test_durations_and_share(attribute):
    full = search.durability(attribute, Q)
    assert full.agg(F.sum("durable_units")).first()[0] <= Q.k * Q.length
    sizes = [search.durable_topk(attribute, Q.but(r=r)).count() for r in (0.3, 0.5, 0.6, 1.0)]
    assert sizes == sorted(sizes, reverse=True)


def test_counters(attribute):
    rows = {m: search.trace(attribute, Q, m).first() for m in ("adaptive", "adaptive_lattice", "band", "band_lattice", "region")}
    assert rows["adaptive"].accesses == rows["band"].accesses == rows["band_lattice"].accesses == rows["adaptive_lattice"].accesses
    assert all(0 < r.share_read <= 1 for r in rows.values())
    assert rows["band_lattice"].peak_entries < rows["adaptive"].peak_entries
    assert rows["region"].inserts < rows["band_lattice"].inserts


def test_layouts_scan_alike(attribute):
    want = show(layouts.scan(b := layouts.build(attribute, "flat"), layouts.boxes(b), Q))
    stops = workloads.stop_scores(attribute, Q)
    for layout in ("sliced", "segment", "endpoint"):
        built = layouts.build(attribute, layout)
        meta = layouts.boxes(built)
        assert show(layouts.scan(built, meta, Q)) == want
        popped = [(r.keyword, -r.s_max) for r in layouts.prioritised(meta, Q, stops).collect()]
        assert popped == sorted(popped)
        missed = meta.join(layouts.touched(meta, Q).select("keyword", "tile"), ["keyword", "tile"], "left_anti").where(F.col("keyword").isin(*Q.keywords)).select("keyword", "tile")
        assert layouts.scan(built.join(missed, ["keyword", "tile"]), meta, Q).count() == 0


def test_postings_on_disk(spark, attribute, tmp_path):
    path = str(tmp_path / "index")
    tables.write_postings(attribute, path, 8)
    back = tables.keyword_postings(spark, path, Q, 8)
    assert show(search.durable_topk(back, Q)) == show(search.durable_topk(attribute, Q))
    spark.conf.set("spark.sql.maxMetadataStringLength", "4000")
    plan = version_scores(back, Q)._jdf.queryExecution().executedPlan().toString()
    spark.conf.unset("spark.sql.maxMetadataStringLength")
    assert "kw_bucket" in plan.split("PartitionFilters")[1][:200]
    assert "PushedFilters: [" in plan and "LessThan(t_begin,790)" in plan and "GreaterThan(t_end,730)" in plan


def test_plans_have_no_nested_loop_and_limit_groups(attribute):
    for df in (exact_split(attribute, Q), exact_units(attribute, Q), regions.slab_regions(attribute, Q, 10)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "CartesianProduct" not in plan and "Python" not in plan
        assert plan.count("WindowGroupLimit") >= 2


def test_version_compression(spark):
    p = archive(spark, [("x", 1, 0, 3, 5), ("x", 1, 3, 6, 5), ("x", 1, 6, 9, 7), ("x", 1, 12, 15, 7), ("x", 2, 0, 9, 1)])
    assert [(r.object_id, r.t_begin, r.t_end, r.score) for r in index.coalesce_versions(p).orderBy("object_id", "t_begin").collect()] == [(1, 0, 6, 5), (1, 6, 9, 7), (1, 12, 15, 7), (2, 0, 9, 1)]
    assert index.coalesce_versions(p, eps=2).where("object_id = 1").count() == 2
    q = DurableQuery(("x",), 0, 15, 1, 0.2)
    assert show(search.durable_topk(index.coalesce_versions(p), q)) == show(search.durable_topk(p, q))


def test_rollup_sums_valid_children(spark):
    rng = random.Random(1)
    rows = [("x" if rng.random() < 0.6 else "y", i % 3, a := rng.randint(0, 20), a + rng.randint(1, 9), rng.randint(1, 9)) for i in range(30)]
    p = archive(spark, rows).withColumn("parent", F.col("object_id"))
    rolled = index.rollup_score(p, "parent").collect()
    for t in range(30):
        want, got = {}, {}
        for w, o, a, b, s in rows:
            if a <= t < b:
                want[(w, o)] = want.get((w, o), 0) + s
        for r in rolled:
            if r.t_begin <= t < r.t_end:
                assert (r.keyword, r.object_id) not in got
                got[(r.keyword, r.object_id)] = r.score
        assert got == want


def test_continuous_needs_one_stretch(spark):
    p, q = archive(spark, [("x", 1, 0, 3, 9), ("x", 1, 5, 10, 9), ("x", 2, 0, 10, 5), ("x", 3, 3, 5, 7)]), DurableQuery(("x",), 0, 10, 1, 0.6)
    assert show(search.durable_topk(p, q).select("object_id")) == [(1,)] and show(extensions.continuous(p, q)) == []
    assert show(extensions.continuous(p, q.but(r=0.5))) == [(1, 5)]


def test_growth_exponent(spark):
    df = spark.createDataFrame([(float(x), float(x) ** 2) for x in range(1, 9)], "x double, y double")
    assert measures.growth_exponent(df, "x", "y").first()[0] == pytest.approx(2)


def test_sql_surface(spark, attribute):
    register_all(spark, postings=attribute)
    assert show(durable_sql(spark, "postings", list(Q.keywords), Q.qb, Q.qe, Q.k, Q.r)) == show(search.durable_topk(attribute, Q))
    assert show(spark.sql("SELECT * FROM slab_split(3, 12, 0, 5)")) == [(0, 3, 5), (1, 5, 10), (2, 10, 12)]
    assert spark.sql("SELECT interval_region(1, 9, 4, 8) a, interval_region(8, 9, 4, 8) b, overlap_units(1, 5, 4, 8) c").first() == ("I", None, 1)
    df = spark.createDataFrame([([1.0, 0.0], [1.0, 1.0]), (None, [1.0])], "a array<double>, b array<double>")
    assert [round(r[0], 4) for r in df.select(cosine("a", "b")).collect()] == [0.7071, 0.0]
    assert [round(r[0], 4) for r in df.select(cosine_of(F.col("a"), F.col("b"))).collect()] == [0.7071, 0.0]


def test_query_table_round_trip(spark):
    some = [Q, Q.but(k=3, r=0.3)]
    assert [q for _, q in tables.queries_of(tables.query_table(spark, some))] == some


def test_versions_are_read(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"object_id": 1, "version_id": 2, "t_begin": 0, "t_end": null, "text": "a b"}\n')
    (tmp_path / "a.csv").write_text("object_id,version_id,t_begin,t_end,text\n1,2,0,5,a b\n")
    assert tables.read_versions(spark, str(tmp_path / "a.json")).first().text == "a b"
    assert tables.read_versions(spark, str(tmp_path / "a.csv"), "csv").first().t_end == 5
    assert tables.read_versions(spark, str(tmp_path / "a.csv"), "text").count() == 2


def test_stream_closes_what_the_batch_closes(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    parts = [events.where("event_id < 300"), events.where("event_id >= 300 and event_id < 700"), events.where("event_id >= 700")]
    for i, p in enumerate(parts):
        p.coalesce(1).write.parquet(str(tmp_path / f"in/events{i}.parquet"))
    import shutil

    (tmp_path / "all").mkdir()
    for i in range(3):
        for f in (tmp_path / f"in/events{i}.parquet").glob("part-*"):
            shutil.copy(f, tmp_path / f"all/events{i}.parquet")
    stream = streaming.closed_versions(streaming.replay(spark, str(tmp_path / "all")))
    streaming.run_into(stream, str(tmp_path / "out"), str(tmp_path / "ck"), str(tmp_path / "late"))
    got = spark.read.parquet(str(tmp_path / "out"))
    assert show(got) == show(streaming.closed_versions_batch(events).select(got.columns))


def test_windowed_streams(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    tumbling = streaming.windowed_activity(events)
    assert tumbling.agg(F.sum("events")).first()[0] == events.count()
    assert streaming.windowed_activity(events, "6 hours", "3 hours").agg(F.sum("events")).first()[0] == 2 * events.count()
    assert streaming.sessions(events).agg(F.sum("events")).first()[0] == events.count()


@pytest.mark.parametrize("name", ["share_read", "region_keywords", "keywords_classes"])
def test_workloads_run(spark, sf, name):
    assert workloads.WORKLOADS[name](spark, sf).count() >= 3


def test_flagship(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0


@pytest.mark.parametrize("method", ["band_lattice", "region", "adaptive_lattice"])
def test_large_queries_get_slabs(attribute, method):
    """Beyond the cap a query's postings meet in several tasks, none with many more end points than the others."""
    want = show(search.durable_topk(attribute, Q, "units"))
    bounds = search.search_slabs(attribute, Q, 200)
    assert len(bounds) > 4 and search.search_slabs(attribute, Q) == Q.length
    assert show(search.search(attribute, Q, method, cap=200)) == want
    rows = search.slab_postings(attribute, Q, bounds).groupBy("slab").count().collect()
    assert len(rows) == len(bounds) - 1


@pytest.mark.parametrize("method", ["exact", "sweep", "slab_regions"])
def test_any_bounds_give_the_same_answers(attribute, method):
    want = show(search.durable_topk(attribute, Q, "units"))
    width = {"width": [Q.qb, Q.qb + 1, Q.qb + 7, Q.qb + 40, Q.qe]} if method != "slab_regions" else {"width": 7}
    assert show(search.durable_topk(attribute, Q, method, **width)) == want


def test_auto_cuts_long_intervals_at_end_points(spark):
    rows = [("w", o, v, v * 100_000, (v + 1) * 100_000, 5 + (o * 7 + v * 3) % 11) for o in range(6) for v in range(8)]
    p = spark.createDataFrame(rows, "keyword string, object_id bigint, version_id bigint, t_begin bigint, t_end bigint, score bigint")
    q = DurableQuery(("w",), 0, 800_000, k=2, r=0.25)
    plan = search.durable_topk(p, q)._jdf.queryExecution().optimizedPlan().toString()
    assert "lead" in plan  # pieces
    assert show(search.durable_topk(p, q)) == show(search.durable_topk(p, q, "sweep"))


def test_mean_scores_keep_the_order(attribute):
    t = 750
    total, mean = (search.ranked_now(attribute, t, q).collect() for q in (Q, Q.but(combine="avg")))
    assert [r.object_id for r in total] == [r.object_id for r in mean]
    assert all(m.score == pytest.approx(s.score / 3) for s, m in zip(total, mean, strict=True))
    assert show(search.durable_topk(attribute, Q.but(combine="avg"))) == show(search.durable_topk(attribute, Q))


def test_rounds_read_what_is_new_only(attribute):
    from durable_rank.operators import rounds

    at = rounds.depth_thresholds(attribute, Q, [1 / 64, 1 / 4])
    one, two = ({w: t[i] for w, t in at.items()} for i in (0, 1))
    first, second, rest = (rounds._between(attribute, Q, low, high, 4, list(range(15))).count() for low, high in ((one, None), (two, one), (None, two)))
    assert 0 < first < second < rest and first + second + rest == version_postings(attribute)
    plan = rounds._ranked(rounds._seen(rounds._between(attribute, Q, one, None, 4, [0, 1]), None, Q), Q, 4, one, [0, 1])._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan


def version_postings(attribute):
    from durable_rank.operators.timeline import overlapping

    return overlapping(attribute, Q).count()


def test_bucketed_table_joins_without_shuffle(spark, attribute):
    from durable_rank.sources import tables

    saved = tables.save_bucketed(attribute, "bucketed_postings", 4)
    plan = saved.groupBy("keyword").agg(F.sum("score"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and saved.count() == attribute.count()
    spark.sql("DROP TABLE bucketed_postings")


@pytest.mark.parametrize("kind", ["parquet", "json", "csv"])
def test_results_on_disk(spark, attribute, tmp_path, kind):
    from durable_rank.sources import tables

    rows = search.durable_topk(attribute, Q)
    tables.write_results(rows, str(tmp_path / kind), kind)
    back = {"parquet": spark.read.parquet, "json": spark.read.json, "csv": lambda p: spark.read.option("header", True).csv(p)}[kind](str(tmp_path / kind))
    assert sorted(int(r.object_id) for r in back.collect()) == sorted(r.object_id for r in rows.collect())


@pytest.mark.parametrize("r", [0.3, 0.6, 0.9])
def test_pruning_reads_no_more(attribute, r):
    q = Q.but(r=r)
    assert sorted(x.object_id for x in search.search(attribute, q, "adaptive_pruned").collect()) == sorted(x.object_id for x in search.durable_topk(attribute, q, "units").collect())
    pruned, whole = (search.trace(attribute, q, m).first() for m in ("adaptive_pruned", "adaptive_lattice"))
    assert pruned.accesses <= whole.accesses and pruned.tests <= whole.tests
