"""Posting layouts and a page model: one flat list, lists by time slice, boxes over (time, score) segments, boxes over end points.

A page holds 256 postings of 16 bytes. A layout is the postings with a tile number per keyword, and a metadata table of boxes with
their best score. Tiles come from counts of values, so that building needs no ranking of a whole list.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery
from durable_rank.operators.timeline import overlapping
from durable_rank.sources.tables import written

PAGE, FANOUT, POSTING_BYTES, BOX_BYTES = 256, 128, 16, 44
BROADCAST = 1_000_000  # tiles of a list up to which their bounds go to every task


POINT = ["keyword", "t_begin", "t_end", "score"]


def profile(postings: DataFrame) -> DataFrame:
    """keyword, t_begin, t_end, score, n: how many postings are alike but for their object. Tiles and boxes depend on these alone, so a layout can be made of them in place of postings."""
    return written(postings.groupBy(*POINT).agg(F.count("*").alias("n")), "profile")


def number_of(rows: DataFrame, where: Column | None = None) -> Column:
    """The number of postings that rows stand for, each one or as many as its n."""
    n = F.col("n") if "n" in rows.columns else F.lit(1)
    return F.sum(n if where is None else F.when(where, n).otherwise(0)).cast("bigint")


def _quantiles(rows: DataFrame, shares: list[Fraction]) -> DataFrame:
    """keyword, cuts (of each share the first t_begin that so many postings don't lie beyond), lo and hi, the bounds of both ends. From counts of values, so that no sketch is off."""
    per = rows.groupBy("keyword", "t_begin").agg(number_of(rows).alias("n"), F.max("t_end").alias("hi"))
    group = Window.partitionBy("keyword")
    per = per.withColumns({"through": F.sum("n").over(group.orderBy("t_begin")), "total": F.sum("n").over(group)})
    cut = lambda x: F.min(F.when(F.col("through") * x.denominator >= F.col("total") * x.numerator, F.col("t_begin")))
    return per.groupBy("keyword").agg(F.array(*map(cut, shares)).alias("cuts"), F.min("t_begin").alias("lo"), F.max("hi").alias("hi"))


def _starts(values: DataFrame, by: list[str], x: str, name: str) -> DataFrame:
    """by, __cuts: of each group the first values of its ranges with their numbers, ascending. values: by, x, n (rows of that value) and __side, the ranges wanted.

    A value's range follows from the number of rows before it, so that equal values share one. Counts and not sketches: whoever reads the same rows gets the same tiles.
    """
    w, group = Window.partitionBy(*by).orderBy(x), Window.partitionBy(*by)
    before = F.sum("n").over(w) - F.col("n")
    per = values.groupBy(*by, x, "__side").agg(F.sum("n").alias("n"))
    numbered = per.withColumn(name, F.floor(before * F.col("__side") / F.sum("n").over(group)).cast("int"))
    return numbered.groupBy(*by, name).agg(F.min(x).alias("start")).groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("start", F.col(name).alias("number")))).alias("__cuts"))


def _numbered(rows: DataFrame, starts: DataFrame, by: list[str], x: Column, most: int, name: str) -> DataFrame:
    """Adds the number of the range that x lies in, by a binary search among at most `most` starts."""
    steps = F.array(*(F.lit(1 << i) for i in reversed(range(max(1, most).bit_length()))))
    at = F.aggregate(steps, F.lit(0), lambda i, step: F.when(F.get("__cuts", i + step - 1)["start"] <= x, i + step).otherwise(i))
    starts = F.broadcast(starts) if most * most <= BROADCAST else starts
    return rows.join(starts, by).withColumn(name, F.get("__cuts", at - 1)["number"]).drop("__cuts")


def build(postings: DataFrame, layout: str, slices: int = 8) -> DataFrame:
    """Postings, or a profile of them, with `tile`; layout: flat, sliced (postings that span slices are copied), segment or endpoint."""
    if layout == "flat":
        return postings.withColumn("tile", F.lit(0))
    if layout == "sliced" and slices == 1:
        ends = postings.groupBy("keyword").agg(F.min("t_begin").alias("s"), F.max("t_end").alias("e"))
        return postings.join(ends, "keyword").withColumn("tile", F.lit(0))
    if layout == "sliced":
        cuts = _quantiles(postings, [Fraction(i, slices) for i in range(1, slices)])
        cuts = cuts.select("keyword", F.array_distinct(F.concat(F.array("lo"), "cuts")).alias("from"), "hi")
        ranges = cuts.select("keyword", F.posexplode("from").alias("tile", "s"), F.element_at("from", -1).alias("last"), "from", "hi")
        ranges = ranges.select("keyword", "tile", "s", F.when(F.col("tile") + 1 < F.size("from"), F.col("from")[F.col("tile") + 1]).otherwise(F.col("hi")).alias("e"))
        return postings.join(F.broadcast(ranges), "keyword").where("t_begin < e and t_end > s")  # at most `slices` rows a keyword
    # as many tiles as the list has pages, a square of them; rows are counted by what decides their tile, and both kinds of bounds are written, a value a page
    by_ends = layout == "endpoint"
    x, y = ("t_begin", "t_end") if by_ends else ("middle", "score")
    ends = postings if by_ends else postings.withColumn("middle", F.col("t_begin") + F.col("t_end"))
    values = written(ends.groupBy("keyword", x, y).agg(number_of(ends).alias("n")), "values")
    sides = values.groupBy("keyword").agg(F.greatest(F.lit(1), F.round(F.sqrt(F.sum("n") / PAGE)).cast("int")).alias("__side"))
    most = sides.agg(F.max("__side")).first()[0] or 1
    values = values.join(F.broadcast(sides), "keyword")  # one row a keyword
    columns = written(_starts(values, ["keyword"], x, "__x"), "columns")
    values = _numbered(values, columns, ["keyword"], F.col(x), most, "__x")
    cells = written(_starts(values, ["keyword", "__x"], y, "__y"), "cells")
    rows = _numbered(ends.join(F.broadcast(sides), "keyword"), columns, ["keyword"], F.col(x), most, "__x")
    rows = _numbered(rows, cells, ["keyword", "__x"], F.col(y), most, "__y")
    return rows.withColumn("tile", F.col("__x") * F.col("__side") + F.col("__y")).drop("__x", "__y", "__side", "middle")


def boxes(built: DataFrame) -> DataFrame:
    """keyword, tile, n, bounds of both ends, s_max, s_min."""
    own = [c for c in ("s", "e") if c in built.columns]
    return built.groupBy("keyword", "tile", *own).agg(number_of(built).alias("n"), F.min("t_begin").alias("tb_lo"), F.max("t_begin").alias("tb_hi"), F.min("t_end").alias("te_lo"), F.max("t_end").alias("te_hi"), F.max("score").alias("s_max"), F.min("score").alias("s_min"))


def touched(meta: DataFrame, q: DurableQuery) -> DataFrame:
    """Boxes that may hold a posting that overlaps q: some begin before its end, some end after its begin."""
    hit = meta.where(F.col("keyword").isin(*q.keywords) & (F.col("tb_lo") < q.qe) & (F.col("te_hi") > q.qb))
    return hit.where((F.col("s") < q.qe) & (F.col("e") > q.qb)) if "s" in meta.columns else hit


def scan(built: DataFrame, meta: DataFrame, q: DurableQuery, postings: DataFrame | None = None) -> DataFrame:
    """The postings of q's keywords that overlap it, read from touched tiles only; copies of sliced lists count once. postings: those of which built is the profile."""
    tiles = touched(meta, q).select("keyword", "tile").distinct()
    rows = overlapping(built.join(tiles, ["keyword", "tile"], "left_semi"), q)
    columns = ["keyword", "object_id", "version_id", "t_begin", "t_end", "score"]
    if postings is not None:
        return overlapping(postings, q).join(rows.select(POINT), POINT, "left_semi").select(columns)
    return rows.select(columns).distinct() if "s" in built.columns else rows.select(columns)


def prioritised(meta: DataFrame, q: DurableQuery, stops: DataFrame) -> DataFrame:
    """The boxes a best-first scan pops until each list has come down to its stop score (keyword, stop), best first."""
    return touched(meta, q).join(stops, "keyword").where(F.col("s_max") >= F.col("stop")).orderBy("keyword", F.desc("s_max"))


def pages(built: DataFrame, meta: DataFrame, q: DurableQuery, stops: DataFrame, layout: str) -> DataFrame:
    """layout, pages, read, false_hits until every list has given its postings down to its stop score.

    Score-ordered layouts read full pages of what scores at least the stop; boxes read their pages whole, and one inner page
    for every FANOUT boxes popped.
    """
    own = built.where(F.col("keyword").isin(*q.keywords)).join(stops, "keyword")
    good = (F.col("t_begin") < q.qe) & (F.col("t_end") > q.qb)
    if layout in ("flat", "sliced"):
        own = own.where((F.col("s") < q.qe) & (F.col("e") > q.qb)) if layout == "sliced" else own
        per = own.where(F.col("score") >= F.col("stop")).groupBy("keyword", "tile").agg(number_of(own).alias("n"), number_of(own, ~good).alias("false"))
        out = per.agg(F.sum(F.ceil(F.col("n") / PAGE)).alias("pages"), F.sum("n").alias("read"), F.sum("false").alias("false_hits"))
    else:
        tiles = prioritised(meta, q, stops).groupBy("keyword").agg(F.sum(F.ceil(F.col("n") / PAGE)).alias("leaf"), F.count("*").alias("popped"), F.sum("n").alias("n"))
        hit = prioritised(meta, q, stops).select("keyword", "tile").distinct()
        false = built.join(hit, ["keyword", "tile"], "left_semi").agg(number_of(built, ~good).alias("false_hits"))
        out = tiles.agg(F.sum(F.col("leaf") + F.ceil(F.col("popped") / FANOUT)).alias("pages"), F.sum("n").alias("read")).join(false)  # one row each
    return out.select(F.lit(layout).alias("layout"), *(F.coalesce(F.col(c), F.lit(0)).cast("bigint").alias(c) for c in ("pages", "read", "false_hits")))


def index_size(meta: DataFrame, layout: str) -> DataFrame:
    """layout, postings, boxes, bytes."""
    m = meta.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("postings"), F.count("*").alias("boxes"))
    return m.select(F.lit(layout).alias("layout"), "postings", "boxes", (F.col("postings") * POSTING_BYTES + F.col("boxes") * BOX_BYTES).alias("bytes"))


def slices_for(postings: DataFrame, budget: float | None = None, options: tuple[int, ...] = (64, 32, 16, 8, 4, 2)) -> int:
    """The most slices whose copies stay within the budget, times the postings; one where none does. By default the budget is the size of the tree of boxes.

    Copies are counted from quantiles: a posting is in one slice more for each bound that lies inside it. One row reaches the driver, whatever the options.
    """
    shares = sorted({Fraction(i, n) for n in options for i in range(1, n)})
    cuts = _quantiles(postings, shares)  # one row a keyword
    own = lambda n: F.array("lo", *(F.col("cuts")[shares.index(Fraction(i, n))] for i in range(1, n)))
    cuts = cuts.select("keyword", *(F.array_distinct(own(n)).alias(f"cuts{n}") for n in options))
    spans = postings.groupBy("keyword", "t_begin", "t_end").agg(number_of(postings).alias("n"))
    inside = lambda n: 1 + F.size(F.filter(f"cuts{n}", lambda c: (c > F.col("t_begin")) & (c < F.col("t_end"))))
    row = spans.join(F.broadcast(cuts), "keyword").agg(F.sum("n").alias("n"), *(F.sum(F.col("n") * inside(n)).alias(f"n{n}") for n in options)).first()
    if not row.n:
        return 1
    if budget is None:
        budget = 1 + BOX_BYTES * (1 + 1 / FANOUT) / (PAGE * POSTING_BYTES)
    return max((n for n in options if row[f"n{n}"] <= budget * row.n), default=1)


def interval_tree_pages(postings: DataFrame, q: DurableQuery, layout: str = "interval_tree", depth: int = 12) -> DataFrame:
    """Page model of the two layouts left out as they scale poorly: nodes are halvings of the time range.

    interval_tree keeps each posting at the deepest node that holds it whole; segment_tree copies it to the highest nodes that it covers, and at the deepest level to those it meets.
    The query reads every node its interval meets.
    """
    p = postings.where(F.col("keyword").isin(*q.keywords)).where("t_end > t_begin")
    lo, hi = p.agg(F.min("t_begin"), F.max("t_end")).first()
    if lo is None:
        return p.sparkSession.createDataFrame([(layout, 0, 0)], "layout string, pages bigint, read bigint")
    span = float(max(1, hi - lo))
    levels = F.explode(F.sequence(F.lit(0), F.lit(depth)))
    rows = p.select("keyword", "object_id", "version_id", "t_begin", "t_end", levels.alias("level")).withColumn("w", F.lit(span) / F.pow(F.lit(2.0), "level"))
    first, last = F.floor((F.col("t_begin") - lo) / F.col("w")), F.floor((F.col("t_end") - 1 - lo) / F.col("w"))
    if layout == "interval_tree":
        key = ["keyword", "object_id", "version_id", "t_begin", "t_end"]
        rows = rows.withColumn("node", first).where((first == last) | (F.col("level") == 0)).groupBy(*key).agg(F.max(F.struct("level", "node", "w")).alias("x")).select("keyword", "x.*")
    else:
        # a level has at most two nodes of a posting, next to its ends: covered ones under a parent that isn't, and at the deepest level all that it meets there
        covers = lambda node, w: (node * w + lo >= F.col("t_begin")) & ((node + 1) * w + lo <= F.col("t_end"))
        near = F.array_distinct(F.array(first, F.least(first + 1, last), F.greatest(last - 1, first), last))
        rows = rows.withColumn("node", F.explode(near))
        parent = covers(F.floor(F.col("node") / 2), 2 * F.col("w")) & (F.col("level") > 0)
        rows = rows.where(~parent & ((F.col("level") == depth) | covers(F.col("node"), F.col("w"))))
    meets = (F.col("node") * F.col("w") + lo < q.qe) & ((F.col("node") + 1) * F.col("w") + lo > q.qb)
    per = rows.where(meets).groupBy("keyword", "level", "node").agg(F.count("*").alias("n"))
    return per.agg(F.sum(F.ceil(F.col("n") / PAGE)).alias("pages"), F.sum("n").alias("read")).select(F.lit(layout).alias("layout"), F.coalesce("pages", F.lit(0)).cast("bigint").alias("pages"), F.coalesce("read", F.lit(0)).alias("read"))
