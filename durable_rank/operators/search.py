"""Early-stopping searches on the cluster: postings are dealt to slabs of time, each slab is searched by a kernel, and units add up.

One slab (the default, as long as the query has at most CAP postings) is the search over the whole interval; narrower slabs run side by side, at the price of versions that
are read once in every slab they reach. A slab's postings must fit a Python worker, so a query with more gets slabs with about equally many end points.
"""

from __future__ import annotations

import gc
import time
import tracemalloc
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import reduce
from typing import Any

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from durable_rank.kernels.adaptive import adaptive_search
from durable_rank.kernels.band_search import BandSearch, RegionSearch
from durable_rank.kernels.bands import Bands, item
from durable_rank.kernels.bounded import Bounded, Stream
from durable_rank.kernels.boxes import REGIONS
from durable_rank.kernels.lists import TRACE, Feed, Prefix, Unread
from durable_rank.model import DurableQuery, answers
from durable_rank.operators.exact import exact_split, exact_sweep, exact_units
from durable_rank.operators.regions import region, slab_regions
from durable_rank.operators.timeline import clipped, overlapping, slab_bounds, to_slabs, version_scores
from durable_rank.sources.tables import written

Kernel = Callable[[list[list[tuple]], int, int, DurableQuery], tuple]


def _adaptive(options: dict) -> Kernel:
    return lambda lists, s, e, q: adaptive_search(lists, s, e, q.k, q.match == "all", **options)


def _pruned(options: dict) -> Kernel:
    """Ends as soon as the share r decides all objects; over one slab only, as units of others count too."""
    return lambda lists, s, e, q: adaptive_search(lists, s, e, q.k, q.match == "all", needed=q.needed if (s, e) == (q.qb, q.qe) else 0, **options)


def _bands(options: dict) -> Kernel:
    return lambda lists, s, e, q: BandSearch(lists, s, e, q.k, q.match == "all", **options).run()


def _regions(options: dict) -> Kernel:
    return lambda lists, s, e, q: RegionSearch(lists, s, e, q.k, match_all=q.match == "all", **options).run()


KERNELS: dict[str, tuple[Callable[[dict], Kernel], dict]] = {
    "adaptive": (_adaptive, {}),
    "adaptive_lattice": (_adaptive, {"aggregator": "lattice"}),
    "adaptive_pruned": (_pruned, {"aggregator": "lattice"}),
    "band": (_bands, {"lattice": False}),
    "band_read_all": (_bands, {"lattice": False, "stop": False}),
    "band_lattice": (_bands, {"lattice": True}),
    "band_lattice_cells": (_bands, {"lattice": True, "grid": "cells"}),
    "region": (_regions, {"regions": "I"}),
    "region_separate": (_regions, {"regions": "I", "mode": "separate"}),
    "region_three": (_regions, {"regions": "I,II,III"}),
}


def lists_of(rows: pd.DataFrame, n: int) -> list[list[tuple]]:
    lists: list[list[tuple]] = [[] for _ in range(n)]
    for i, *p in zip(rows.list.tolist(), rows.score.tolist(), rows.object_id.tolist(), rows.version_id.tolist(), rows.a.tolist(), rows.b.tolist(), strict=True):
        lists[i].append(tuple(p))
    return lists


def columns_of(rows: pd.DataFrame, n: int, s: int, e: int) -> list[Prefix]:
    """As lists_of, but sorted and in columns: postings become tuples as they are read."""
    by, empty, out = {i: x for i, x in rows.groupby("list")}, rows.iloc[:0], []
    for i in range(n):
        own = by.get(i, empty)
        early, late = own.a <= s, own.b >= e
        counts = {"I": int((early & late).sum()), "II": int((early & ~late).sum()), "III": int((~early & late).sum()), "IV": int((~early & ~late).sum())}
        out.append(Prefix.of(*(own[c].to_numpy("int64") for c in ("score", "object_id", "version_id", "a", "b")), counts))
    return out


CAP = 2_000_000  # postings of a slab
LONG = 2_000  # units of a mean posting from which on it is dear to look at every unit


def search_slabs(postings: DataFrame, q: DurableQuery, cap: int = CAP) -> int | list[int]:
    """One slab for the whole interval, or bounds of slabs where the query has more than `cap` postings."""
    n = overlapping(postings, q).count()
    return q.length if n <= cap else slab_bounds(overlapping(postings, q).select(*clipped(q)), q, cap, -(-n // cap) + 1)


def slab_postings(postings: DataFrame, q: DurableQuery, width: int | list[int]) -> DataFrame:
    """slab, s, e, list, object_id, version_id, a, b, score."""
    number = F.lit(0)
    for i, w in enumerate(q.keywords):
        number = F.when(F.col("keyword") == w, F.lit(i)).otherwise(number)
    p = overlapping(postings, q).select(number.cast("int").alias("list"), "object_id", "version_id", F.greatest("t_begin", F.lit(q.qb)).alias("a"), F.least("t_end", F.lit(q.qe)).alias("b"), "score")
    return to_slabs(p, q, width)


def searched(postings: DataFrame, q: DurableQuery, method: str, width: int | list[int] | None = None, cap: int = CAP, **options) -> DataFrame:
    """slab, object_id and units of every object that ranks, and one row a slab with object_id null and the trace."""
    make, own = KERNELS[method]
    kernel, n = make(own | options), len(q.keywords)
    schema = "slab bigint, object_id bigint, units bigint, " + ", ".join(f"{c} bigint" for c in TRACE)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        s, e = int(rows.s.iloc[0]), int(rows.e.iloc[0])
        units, trace = kernel(columns_of(rows, n, s, e), s, e, q)
        slab = int(rows.slab.iloc[0])
        out = [(slab, o, u, *[None] * len(TRACE)) for o, u in sorted(units.items())] + [(slab, None, None, *(getattr(trace, c) for c in TRACE))]
        return pd.DataFrame(out, columns=["slab", "object_id", "units", *TRACE]).astype("Int64")

    if width is None:  # counted first, so written once
        postings = written(overlapping(postings, q).select("keyword", "object_id", "version_id", "t_begin", "t_end", "score"), "own")
        width = search_slabs(postings, q, cap)
    return slab_postings(postings, q, width).groupBy("slab").applyInPandas(run, schema)


def search(postings: DataFrame, q: DurableQuery, method: str, width: int | None = None, threshold: bool = True, **options) -> DataFrame:
    return answers(searched(postings, q, method, width, **options).where("object_id is not null").select("object_id", "units"), q, threshold)


def trace(postings: DataFrame, q: DurableQuery, method: str, width: int | None = None, **options) -> DataFrame:
    """One row: method, sums of the counters over slabs, the largest peak, and the share of overlapping postings read."""
    rows = searched(postings, q, method, width, **options).where("object_id is null")
    summed = rows.agg(*(F.coalesce((F.max if c == "peak_entries" else F.sum)(c), F.lit(0)).alias(c) for c in TRACE))
    return summed.select(F.lit(method).alias("method"), *TRACE, F.when(F.col("overlapping") > 0, F.col("accesses") / F.col("overlapping")).alias("share_read"))


@contextmanager
def uncollected() -> Iterator[None]:
    """What a kernel keeps has no cycles until it ends, so looking for them while it grows is for nothing."""
    gc.disable()
    try:
        yield
    finally:
        gc.enable()


def numbers_in_order(spark: SparkSession, n: int) -> list[int]:
    """n numbers (int) of which repartition(n) deals each to a partition of its own, the first to the first: tasks start in that order."""
    place = F.pmod(F.hash(F.col("id").cast("int")), F.lit(n))
    first = {r.place: r.number for r in spark.range(64 * n).groupBy(place.alias("place")).agg(F.min("id").alias("number")).collect()}  # n rows
    spare = iter(sorted(set(range(2 * n)) - set(first.values())))
    return [first[i] if i in first else next(spare) for i in range(n)]


DEPTHS = (1 / 8, 1)  # shares of each list that the rounds of a search hold
MEASURED, STEPS = (1 / 16, 1 / 2, 1), 16  # those of measured ones, and the shares of whole lists in which they come to a search


def measured(postings: DataFrame, queries: list[tuple[int, DurableQuery]], methods: tuple[str, ...], memory: bool = True, depths: tuple[float, ...] | None = None) -> DataFrame:
    """query_id, method, the trace, share_read, micros (time of the kernel) and peak_bytes (of a second run that counts allocations) for a stated list of queries.

    One plan for all: postings meet the queries by keyword, and a query's lists are one group. A group has the best postings of its lists, with counts of the rest; a search
    that comes to their end is done again, whole, over a deeper share in the next round. The last round has whole lists. Queries over the same lists share a group.
    Spark orders a group's postings, step by step down its lists; its task takes them in as they are read, so it holds what the deepest search reads and not the lists.
    depths: the rounds' shares; if not given, whole lists at once where no search has more than a slab's postings.
    """
    spark, known = postings.sparkSession, dict(queries)
    groups: dict[tuple, list[int]] = {}
    for i, q in queries:
        groups.setdefault((q.keywords, q.qb, q.qe), []).append(i)
    lists = list(enumerate(groups.items()))
    words = [(g, j, w, qb, qe) for g, ((keywords, qb, qe), _) in lists for j, w in enumerate(keywords)]
    asked = spark.createDataFrame(words, "group_id int, list int, keyword string, qb bigint, qe bigint")
    own = {w for _, _, w, _, _ in words}
    # once, as an index would be: the lists of the queries' keywords over the time they are about
    base = postings.where(F.col("keyword").isin(*own) & (F.col("t_begin") < max(x[4] for x in words)) & (F.col("t_end") > min(x[3] for x in words)) & (F.col("score") > 0))
    base = written(base.select("keyword", "object_id", "version_id", "t_begin", "t_end", "score"), "lists")
    rows = base.join(F.broadcast(asked), "keyword").where("t_begin < qe and t_end > qb")  # as many rows as the stated queries have keywords
    early, late = F.col("t_begin") <= F.col("qb"), F.col("t_end") >= F.col("qe")
    counts = {"I": early & late, "II": early & ~late, "III": ~early & late, "IV": ~early & ~late}
    heads = rows.groupBy("group_id", "list").agg(*(F.count_if(c).alias(x) for x, c in counts.items())).collect()  # a row a list
    size = {(r.group_id, r["list"]): {x: r[x] for x in counts} for r in heads}
    if depths is None:
        most = max((sum(sum(size.get((g, j), {}).values()) for j in range(len(words))) for g, ((words, *_), _) in lists), default=0)
        depths = (1,) if most <= CAP else MEASURED
    # where a round or a step stops may be any score, as a search that needs more says so or takes more in
    rounds, steps = len(depths) - 1, [f"step{i}" for i in range(1, STEPS)] if len(depths) > 1 else []
    shares = [*(1 - d for d in depths[:-1]), *(1 - i / STEPS for i in range(1, len(steps) + 1))]
    cuts = {r.keyword: r.cuts for r in base.groupBy("keyword").agg(F.percentile_approx("score", shares, 1000).alias("cuts")).collect()} if shares else {}
    schema = "query_id bigint, method string, " + ", ".join(f"{c} bigint" for c in TRACE) + ", micros bigint, peak_bytes bigint"
    names = [c.split()[0] for c in schema.split(", ")]
    done: list[DataFrame] = []
    left = [(g, i, m) for g, (_, ids) in lists for i in ids for m in methods]
    for depth in range(len(depths)):
        last = depth == len(depths) - 1
        open_ = {g for g, _, _ in left}
        places = [(g, j, w, qb, qe, 0 if last or w not in cuts else int(cuts[w][depth]), *(map(int, cuts[w][rounds:]) if w in cuts else [0] * len(steps))) for g, j, w, qb, qe in words if g in open_]
        bounds = spark.createDataFrame(places, ", ".join(["group_id int, list int, keyword string, qb bigint, qe bigint, least bigint", *(f"{x} bigint" for x in steps)]))
        part = base.join(F.broadcast(bounds), "keyword").where("t_begin < qe and t_end > qb and score >= least")
        # times count from the query's begin, so that they and the number of the search are short, and a row has nothing else
        span = (F.col("qe") - F.col("qb")).cast("int")
        down = reduce(Column.__add__, [(F.col("score") < F.col(x)).cast("int") for x in steps], F.lit(0)).cast("tinyint").alias("step")
        part = part.select("group_id", down, F.col("list").cast("tinyint").alias("list"), "object_id", "version_id", F.greatest(F.col("t_begin") - F.col("qb"), F.lit(0)).cast("int").alias("a"), F.least((F.col("t_end") - F.col("qb")).cast("int"), span).alias("b"), "score")
        # a task for each group, which holds its lists once; for each search where a second run counts allocations, as that takes far longer than to send the lists
        tasks: dict[tuple, list[tuple]] = {}
        for x in left:
            tasks.setdefault(x if memory else x[:1], []).append(x)
        # the largest start first, so that none of them is left alone at the end
        ranked = sorted(tasks.values(), key=lambda own: -len(own) * sum(sum(c.values()) for (g, _), c in size.items() if g == own[0][0]))
        searches = dict(zip(numbers_in_order(spark, len(ranked)), ranked, strict=True))
        todo = spark.createDataFrame([(n, own[0][0]) for n, own in searches.items()], "search int, group_id int")
        # few and short columns, as whole lists are ordered: the list with its step, and a version's times as one number
        place, span = (F.col("step").cast("int") * 128 + F.col("list")).alias("place"), (F.col("a").cast("bigint") * 2**32 + F.col("b")).alias("span")
        part = part.join(F.broadcast(todo), "group_id").select("search", place, "score", "object_id", "version_id", span)
        part = part.repartition(len(searches), "search").sortWithinPartitions("search", "place", F.desc("score"), "object_id", "version_id", "span")

        def run(key: tuple[Any, ...], batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            out = []
            g, i, _ = searches[key[0]][0]
            begin, times = known[i].qb, "int32" if -(2**31) <= known[i].qb <= known[i].qe < 2**31 else "int64"
            taken = ((x.place.to_numpy() % 128, *(x[c].to_numpy() for c in ("score", "object_id", "version_id")), (x.span.to_numpy() >> 32) + begin, (x.span.to_numpy() & (2**32 - 1)) + begin) for x in batches)
            feed = Feed(taken, [size.get((g, j), dict.fromkeys(REGIONS, 0)) for j in range(len(known[i].keywords))], times)
            lists = feed.lists
            for _, i, method in searches[key[0]]:
                q = known[i]
                make, options = KERNELS[method]
                kernel = make(options)
                gc.collect()  # of the search before
                try:
                    with uncollected():
                        began, waited = time.perf_counter(), feed.took
                        trace = kernel(lists, q.qb, q.qe, q)[1]
                        took, peak = round((time.perf_counter() - began - feed.took + waited) * 1e6), None
                except Unread:
                    out.append((i, method, *[None] * (len(TRACE) + 2)))
                    continue
                if memory:
                    gc.collect()
                    with uncollected():
                        tracemalloc.start()
                        kernel(lists, q.qb, q.qe, q)
                        peak = tracemalloc.get_traced_memory()[1]
                        tracemalloc.stop()
                out.append((i, method, *(getattr(trace, c) for c in TRACE), took, peak))
            del lists, kernel
            feed.lists.clear()
            gc.collect()  # else the worker keeps all of it while it waits
            yield pd.DataFrame(out, columns=names).astype({c: "Int64" for c in names if c != "method"})

        found = written(part.groupBy("search").applyInPandas(run, schema), "measured")
        done.append(found.where("micros is not null"))
        short = {(r.query_id, r.method) for r in found.where("micros is null").select("query_id", "method").collect()}  # of the stated searches
        left = [x for x in left if x[1:] in short]
        if not left:
            break
    out = reduce(DataFrame.unionByName, done)
    return out.withColumn("share_read", F.when(F.col("overlapping") > 0, F.col("accesses") / F.col("overlapping")))


def in_rounds(rows: DataFrame, n: int, run: Callable[..., pd.DataFrame], schema: str, beside: DataFrame | None = None, depths: tuple[float, ...] = DEPTHS) -> DataFrame:
    """The rows of schema that run(lists, s, e, slab, own rows of beside) makes of every slab of slab_postings, or of beside if it has slabs of its own.

    A round holds a share of each list's best postings, with counts of the rest. Slabs that come to a share's end are done again over a deeper one; the last holds whole lists.
    """
    rows = written(rows, "lists")
    early, late = F.col("a") <= F.col("s"), F.col("b") >= F.col("e")
    counts = {"I": early & late, "II": early & ~late, "III": ~early & late, "IV": ~early & ~late}
    cuts = F.percentile_approx("score", [1 - d for d in depths[:-1]] or [0.0], 1000)
    heads = rows.groupBy("slab", "s", "e", "list").agg(*(F.count_if(c).alias(x) for x, c in counts.items()), cuts.alias("cuts")).collect()  # a row a list and slab
    size = {(r.slab, r["list"]): {x: r[x] for x in counts} for r in heads}
    slabs = rows.select("slab", "s", "e") if beside is None else beside.select("slab", "s", "e").unionByName(rows.select("slab", "s", "e"))
    span = {r.slab: (r.s, r.e) for r in slabs.distinct().collect()}  # a row a slab
    names, todo, done = [c.split()[0] for c in schema.split(", ")], sorted(span), []
    beside = rows.sparkSession.createDataFrame([], "slab bigint") if beside is None else beside

    def kernel(own: pd.DataFrame, other: pd.DataFrame) -> pd.DataFrame:
        slab = int((own if len(own) else other).slab.iloc[0])
        by, empty = {i: x for i, x in own.groupby("list")}, own.iloc[:0]
        lists = [Prefix.of(*(by.get(i, empty)[c].to_numpy("int64") for c in ("score", "object_id", "version_id", "a", "b")), size.get((slab, i), dict.fromkeys(REGIONS, 0))) for i in range(n)]
        try:
            return run(lists, *span[slab], slab, other).assign(unread=None)
        except Unread:
            return pd.DataFrame([(*[None] * len(names), slab)], columns=[*names, "unread"])

    for depth in range(len(depths)):
        last = depth == len(depths) - 1
        part = rows
        if not last:
            least = rows.sparkSession.createDataFrame([(r.slab, r["list"], int(r.cuts[depth])) for r in heads if r.slab in todo], "slab bigint, list int, least bigint")
            part = rows.join(F.broadcast(least), ["slab", "list"]).where("score >= least")
        own = part.where(F.col("slab").isin(*todo)).select("slab", "list", "object_id", "version_id", "a", "b", "score").groupBy("slab")
        found = own.cogroup(beside.where(F.col("slab").isin(*todo)).groupBy("slab")).applyInPandas(kernel, f"{schema}, unread bigint")
        found = found if last else written(found, "searched")
        done.append(found.where("unread is null").drop("unread"))
        todo = [] if last else [r.unread for r in found.where("unread is not null").select("unread").collect()]
        if not todo:
            break
    return reduce(DataFrame.unionByName, done)


def bounded_topk(postings: DataFrame, q: DurableQuery, lattice: bool = False, only: str | None = None, incremental: bool = False, depths: tuple[float, ...] = DEPTHS) -> DataFrame:
    """object_id, version_id, lower, upper of the k best versions over the interval, time ignored. only: a region to restrict to.

    The versions' lists meet in one task per query, which stops early. It gets a share of each list's best postings first, and whole lists if it comes to a share's end.
    """
    p = overlapping(postings, q)
    p = p.where(region(q) == only) if only else p
    rows = written(slab_postings(p, q, q.length), "lists")
    heads = {r["list"]: r for r in rows.groupBy("list").agg(F.count("*").alias("n"), F.percentile_approx("score", [1 - d for d in depths[:-1]] or [0.0], 1000).alias("cuts")).collect()}  # a row a list
    k, n, size = q.k, len(q.keywords), {i: r.n for i, r in heads.items()}

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        lists = [Prefix(x.columns, {"all": size.get(i, 0)}) for i, x in enumerate(columns_of(rows, n, q.qb, q.qe))]
        try:
            found = [(o, v, s, s) for s, (o, v), _ in Stream(lists, limit=k, lattice=lattice)] if incremental else Bounded(lists, lattice).topk(k)
        except Unread:
            found = [(None, None, None, None)]
        return pd.DataFrame(found, columns=["object_id", "version_id", "lower", "upper"]).astype("Int64")

    for depth in range(len(depths)):
        last = depth == len(depths) - 1
        enough = F.lit(last)
        for i, r in heads.items():
            enough = enough | ((F.col("list") == i) & (F.col("score") >= (0 if last else int(r.cuts[depth]))))
        found = rows.where(enough).groupBy("slab").applyInPandas(run, "object_id bigint, version_id bigint, lower bigint, upper bigint")
        if last:
            return found
        found = written(found, "bounded")
        if not found.where("object_id is null").limit(1).count():
            return found


BAND = "slab bigint, rank int, a bigint, b bigint, object_id bigint, version_id bigint, score bigint"


def merge_bands(segments: DataFrame, k: int) -> DataFrame:
    """Bands of fully scored segments (slab, a, b, object_id, version_id, score), or of bands: partial in every task, then by slab.

    Bands of a union are the bands of both parts' bands, so each task passes on at most k lines a slab.
    """

    def banded(rows: pd.DataFrame, slab: int) -> list[tuple]:
        bands = Bands(k)
        for a, b, o, v, s in zip(rows.a.tolist(), rows.b.tolist(), rows.object_id.tolist(), rows.version_id.tolist(), rows.score.tolist(), strict=True):
            bands.insert([(a, b, item(s, o, v))])
        return [(slab, i + 1, a, b, it[2], it[3], it[0]) for i, line in enumerate(bands.lines) for a, b, it in line.rows]

    names = [c.split()[0] for c in BAND.split(", ")]

    def partial(batches):
        for rows in batches:
            out = [x for slab, own in rows.groupby("slab") for x in banded(own, slab)]
            yield pd.DataFrame(out, columns=names)

    columns = ["slab", "a", "b", "object_id", "version_id", "score"]
    return segments.select(columns).mapInPandas(partial, BAND).groupBy("slab").applyInPandas(lambda rows: pd.DataFrame(banded(rows, int(rows.slab.iloc[0])), columns=names), BAND)


def band_table(postings: DataFrame, q: DurableQuery, width: int | None = None) -> DataFrame:
    return merge_bands(to_slabs(version_scores(postings, q), q, width or q.length), q.k)


def band_units(postings: DataFrame, q: DurableQuery, width: int | None = None, threshold: bool = True) -> DataFrame:
    return answers(band_table(postings, q, width).select("object_id", (F.col("b") - F.col("a")).alias("units")), q, threshold)


EXACT = {"exact": exact_split, "units": exact_units, "sweep": exact_sweep, "bands": band_units}


def durable_topk(postings: DataFrame, q: DurableQuery, method: str = "auto", width: int | None = None, **options) -> DataFrame:
    """Answers of a query; all methods agree.

    auto takes the slab-relative evaluation, which is columns only; where a unit would be ranked for many postings each of which covers much of the interval, so that
    exploding them to units is dearer than cutting the interval at their end points, it takes the exact split. One row of counts decides.
    """
    if method == "auto":
        held = overlapping(postings, q).select(*clipped(q)).agg(F.count("*").alias("n"), F.sum(F.col("b") - F.col("a")).alias("units")).first()
        if q.length > LONG and (held.units or 0) > LONG * (held.n or 0):
            return exact_split(postings, q)
        return slab_regions(postings, q, width or max(1, q.length // 16))
    if method in EXACT:
        return EXACT[method](postings, q, **options)
    if method == "slab_regions":
        return slab_regions(postings, q, width or max(1, q.length // 16), **options)
    if method == "rounds":
        from durable_rank.operators.rounds import round_search

        return round_search(postings, q, **options)
    return search(postings, q, method, width, **options)


def durability(postings: DataFrame, q: DurableQuery, width: int | None = None) -> DataFrame:
    """Time in the top k of every object that ranks at all."""
    return slab_regions(postings, q, width or max(1, q.length // 16), threshold=False)


def ranked_now(postings: DataFrame, t: int, q: DurableQuery) -> DataFrame:
    """The k best at one moment."""
    now = version_scores(postings, q.but(qb=t, qe=t + 1)).withColumn("score", q.combined(F.col("score")))
    return now.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("score"), "object_id"))).where(F.col("rank") <= q.k).select("rank", "object_id", "score")
