"""The experiments, re-expressed on the given tables: one row for each setting and method, with what the search did."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from durable_rank.kernels.band_search import BandSearch
from durable_rank.kernels.lists import Prefix
from durable_rank.model import DurableQuery
from durable_rank.operators import box_tree, extensions, layouts, measures, search
from durable_rank.operators.timeline import overlapping
from durable_rank.sources import fixtures, tables
from durable_rank.sources.tables import written

#: The parameter grid; defaults are w 3, k 10, 60 units, r 0.5.
GRID = {"keywords": (2, 3, 4, 5), "k": (2, 5, 10, 20, 40), "length": (15, 30, 60, 120, 240), "begin": (365, 730, 1095, 1460), "r": (1.0, 0.6, 0.5, 0.3)}
ATTRIBUTE_WORDS = ("price", "quantity", "discount", "tax", "line")
EVENT_WORDS = ("click", "purchase", "view", "error", "signup")
BASE = DurableQuery(ATTRIBUTE_WORDS[:3], 730, 790)
THREE = ("adaptive_lattice", "band", "band_lattice")
PAIR = ("band_lattice", "region")
PER_SETTING, APART = 5, 21  # queries of a setting, and the units between their begins


def settings(axis: str, base: DurableQuery = BASE, words=ATTRIBUTE_WORDS, values=None) -> list[tuple[float, DurableQuery]]:
    out = []
    for v in values or GRID[axis]:
        out.append((v, {"keywords": lambda: base.but(keywords=words[:v]), "k": lambda: base.but(k=v), "length": lambda: base.but(qe=base.qb + v), "begin": lambda: base.but(qb=v, qe=v + base.length), "r": lambda: base.but(r=v)}[axis]()))
    return out


def repeated(q: DurableQuery) -> list[DurableQuery]:
    """The queries that a setting's means are over: the same one at later begins."""
    return [q.but(qb=q.qb + i * APART, qe=q.qe + i * APART) for i in range(PER_SETTING)]


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def means(postings: DataFrame, named: list[tuple[tuple, DurableQuery]], schema: str, methods, memory: bool = False) -> DataFrame:
    """Of every setting (named by the columns of schema) and method, the number of queries and the means of what search.measured says of them."""
    spark = postings.sparkSession
    queries = [(i, q) for i, (_, q) in enumerate(named)]
    names = spark.createDataFrame([(i, *n) for i, (n, _) in enumerate(named)], f"query_id bigint, {schema}")
    columns = [c.split()[0] for c in schema.split(", ")]
    found = search.measured(postings, queries, methods, memory).join(F.broadcast(names), "query_id")  # one row a stated query
    counters = [*search.TRACE, "share_read", "micros", "peak_bytes"]
    return found.groupBy(*columns, "method").agg(F.count("*").alias("queries"), *(F.avg(c).alias(c) for c in counters if c not in ("pages", "repeated_pages", "false_hits")))


def vary(axis: str, methods=THREE, archive=fixtures.attribute_archive, base: DurableQuery = BASE, words=ATTRIBUTE_WORDS, values=None, **options):
    def run(s: SparkSession, d: str) -> DataFrame:
        named = [((axis, float(v)), x) for v, q in settings(axis, base, words, values) for x in repeated(q)]
        return means(archive(s, d, **options), named, "axis string, value double", methods)

    return run


def stop_scores(postings: DataFrame, q: DurableQuery) -> DataFrame:
    """keyword, stop: the last score each list has come down to when the lattice search ends."""
    n, words = len(q.keywords), q.keywords

    def run(lists: list[Prefix], s: int, e: int, *_) -> pd.DataFrame:
        found = BandSearch(lists, s, e, q.k, q.match == "all")
        found.run()
        return pd.DataFrame({"keyword": list(words), "stop": [x[i - 1][0] if i else 0 for i, x in zip(found.cursor.at, found.cursor.lists, strict=True)]})

    return search.in_rounds(search.slab_postings(postings, q, q.length), n, run, "keyword string, stop bigint")


LAYOUTS = ("flat", "sliced", "segment", "endpoint")


def layout_table(postings: DataFrame, layout: str) -> DataFrame:
    """A layout's postings; sliced lists get as many slices as fit the size of the tree of boxes."""
    return layouts.build(postings, layout, layouts.slices_for(postings)) if layout == "sliced" else layouts.build(postings, layout)


def layout_pages(postings: DataFrame, queries: list[DurableQuery], tables: dict[str, DataFrame] | None = None) -> DataFrame:
    """layout, queries, and means of pages, postings read and false hits of the lattice search: lists down to its stop scores, trees by the nodes it reads.

    tables: each layout's tiled profile.
    """
    tables = tables or layout_tables(postings)
    parts = []
    for q in queries:
        own = written(overlapping(postings, q), "asked")
        stops = written(stop_scores(own, q), "stops")
        for layout, built in tables.items():
            if layout in ("flat", "sliced"):
                parts.append(layouts.pages(built, layouts.boxes(built), q, stops, layout))
            else:
                parts.append(box_tree.tree_trace(built, q, postings=own).select(F.lit(layout).alias("layout"), "pages", (F.col("accesses") + F.col("false_hits")).alias("read"), "false_hits"))
    return union(parts).groupBy("layout").agg(F.count("*").alias("queries"), *(F.avg(c).alias(c) for c in ("pages", "read", "false_hits")))


def layout_tables(postings: DataFrame) -> dict[str, DataFrame]:
    """Each layout's tiles, as an index would hold them, with the number of postings alike in place of postings."""
    alike = layouts.profile(postings)
    return {x: written(layout_table(alike, x), x) for x in LAYOUTS}


def layout_sizes(postings: DataFrame) -> DataFrame:
    alike = layouts.profile(postings)
    return union([layouts.index_size(layouts.boxes(layout_table(alike, x)), x) for x in LAYOUTS])


def pages_by(axis: str, values=None, archive=fixtures.attribute_archive, base: DurableQuery = BASE, words=ATTRIBUTE_WORDS):
    def run(s: SparkSession, d: str) -> DataFrame:
        p = written(archive(s, d), "archive")
        tables = layout_tables(p)
        return union([layout_pages(p, [q], tables).select(F.lit(axis).alias("axis"), F.lit(float(v)).alias("value"), "*") for v, q in settings(axis, base, words, values)])

    return run


def tree_regions(axis: str, values=None):
    """Region search against the lattice search, both over the tree of boxes: pages, repeated pages and insertions."""

    def run(s: SparkSession, d: str) -> DataFrame:
        named = settings(axis, values=values)
        p = fixtures.attribute_archive(s, d)
        built = written(layouts.build(layouts.profile(p), "endpoint"), "endpoint")
        # once, as an index would be: the lists of the queries' keywords over the time they are about
        own = written(p.where(F.col("keyword").isin(*{w for _, q in named for w in q.keywords}) & (F.col("t_begin") < max(q.qe for _, q in named)) & (F.col("t_end") > min(q.qb for _, q in named))), "lists")
        return union([box_tree.tree_trace(built, q, m, postings=own).select(F.lit(axis).alias("axis"), F.lit(float(v)).alias("value"), "*") for v, q in named for m in PAIR])

    return run


def difference_queries() -> list[tuple[int, int, DurableQuery]]:
    return [(w, n, q) for w in GRID["keywords"] for n in (60, 120) for q in repeated(BASE.but(keywords=ATTRIBUTE_WORDS[:w], qe=BASE.qb + n))]


def differences(s: SparkSession, d: str) -> DataFrame:
    """w, length, other, queries, answers, missing, percent for the three interval rankings, over the queries of each cell."""
    p = fixtures.attribute_archive(s, d)
    queries = difference_queries()
    log = written(tables.query_table(s, [q for *_, q in queries]), "queries")
    cells = s.createDataFrame([(i, w, n) for i, (w, n, _) in enumerate(queries)], "query_id bigint, w int, length int")
    lists = extensions.batch_lists(p, log)
    own = extensions.batch(p, log, lists).select("query_id", "object_id")
    ranked = extensions.batch_baselines(p, log, lists)
    rows = own.withColumn("other", F.explode(F.array(*map(F.lit, ("min", "max", "avg"))))).join(ranked.select("query_id", "object_id", "other", F.lit(1).alias("there")), ["query_id", "object_id", "other"], "left")
    per = rows.join(F.broadcast(cells), "query_id").groupBy("w", "length", "other")  # one row a stated query
    return per.agg(F.count_distinct("query_id").alias("queries"), F.count("*").alias("answers"), F.count_if(F.col("there").isNull()).alias("missing")).withColumn("percent", F.col("missing") * 100.0 / F.col("answers"))


def class_queries(s: SparkSession, d: str) -> tuple[DataFrame, list]:
    """The archive of the query log's words, and the first five queries (class, keywords) of each measured class of volume and correlation."""
    pool = fixtures.query_pool(s, d)
    p = written(fixtures.counted_archive(s, d, sorted({w for r in pool.collect() for w in r.keywords})), "pool")  # a stated query log
    classes = measures.query_classes(measures.volume_correlation(p, pool))
    place = F.row_number().over(Window.partitionBy("class").orderBy("query_id"))
    return p, classes.withColumn("place", place).where(F.col("place") <= PER_SETTING).join(pool, "query_id").orderBy("class", "query_id").collect()  # twenty rows


def panels(s: SparkSession, d: str) -> DataFrame:
    """Number of keywords in two of the classes: queries of 2 to 5 neighbouring words among those of the class's first five queries."""
    p, chosen = class_queries(s, d)
    named = []
    for name in ("HH", "HL"):
        words = list(dict.fromkeys(w for r in chosen if r["class"] == name for w in r.keywords))
        for w in GRID["keywords"]:
            named += [((name, w), DurableQuery(tuple(words[i : i + w]), 120, 180)) for i in range(min(PER_SETTING, len(words) - w + 1))]
    return means(p, named, "class string, w int", (*THREE, "region"))


def by_class(s: SparkSession, d: str) -> DataFrame:
    """Means over the first five queries of each measured class of volume and correlation."""
    p, chosen = class_queries(s, d)
    return means(p, [((r["class"],), DurableQuery(tuple(r.keywords), 120, 180)) for r in chosen], "class string", (*THREE, "region"), memory=True)


def cube(s: SparkSession, d: str) -> DataFrame:
    """Mean share read over all combinations of keywords and lengths, with every margin."""
    named = [((w, n), BASE.but(keywords=ATTRIBUTE_WORDS[:w], qe=BASE.qb + n)) for w in GRID["keywords"] for n in GRID["length"]]
    rows = means(fixtures.attribute_archive(s, d), named, "w int, length int", ("band_lattice",))
    return rows.cube("w", "length").agg(F.avg("share_read").alias("share_read"), F.grouping_id().alias("level"))


def growth(s: SparkSession, d: str) -> DataFrame:
    """method, and how insertions, entries and time grow with postings read, as powers fitted over the keywords."""
    rows = written(vary("keywords", (*THREE, "region"), values=(2, 3, 4))(s, d), "growth")
    return union([measures.growth_exponent(rows.where(F.col("method") == m), "accesses", y).select(F.lit(m).alias("method"), F.lit(y).alias("cost"), "exponent") for m in (*THREE, "region") for y in ("inserts", "peak_entries", "micros")])


ACTIVITY = DurableQuery(EVENT_WORDS[:3], 180, 360)
WORKLOADS = {
    "keywords": vary("keywords"),
    "keywords_activity": vary("keywords", THREE, fixtures.activity_archive, ACTIVITY.but(qe=240), EVENT_WORDS),
    "length": vary("length"),
    "length_activity": vary("length", ("adaptive_lattice", "band_lattice"), fixtures.activity_archive, ACTIVITY, EVENT_WORDS),
    "k": vary("k"),
    "begin": vary("begin", growth=True),
    "classes": by_class,
    "keywords_classes": panels,
    "share_read": vary("length", ("band_lattice",), values=(60, 120, 240)),
    "pages_keywords": pages_by("keywords"),
    "pages_length": pages_by("length"),
    "pages_length_activity": pages_by("length", None, fixtures.activity_archive, ACTIVITY, EVENT_WORDS),
    "region_keywords": vary("keywords", PAIR),
    "region_length": vary("length", PAIR),
    "region_pages_keywords": tree_regions("keywords"),
    "region_pages_length": tree_regions("length"),
    "differences": differences,
    "grid_cube": cube,
    "growth": growth,
}
