"""Round-synchronous search: each round reads the next score range of every list, and slabs whose ranking is certain drop out.

Carried from round to round is a table of partly seen versions (lower bound and set of lists seen), to which a round adds the postings between its
thresholds and the former ones, of versions that reach an open slab only. The thresholds of a depth are quantiles of the list's scores; a posting not yet read
scores less than its list's threshold. A written index sorted by score prunes a round's range by row groups. Of every unit and set of
lists only the k + 1 best lower bounds can matter, and the window keeps no more before the shuffle.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery, answers
from durable_rank.operators.timeline import overlapping, to_slabs
from durable_rank.sources.tables import written


def depth_thresholds(postings: DataFrame, q: DurableQuery, depths: list[float]) -> dict[str, list[int]]:
    """Of each keyword, the score at each depth from the top: one row a keyword."""
    rows = overlapping(postings, q).groupBy("keyword").agg(F.percentile_approx("score", [1 - d for d in depths], 1000).alias("t")).collect()
    return {r.keyword: r.t for r in rows}


def _between(postings: DataFrame, q: DurableQuery, low: dict[str, int] | None, high: dict[str, int] | None, width: int, slabs: list[int]) -> DataFrame:
    """Postings below the former thresholds and down to the new ones that reach one of the open slabs; neighbouring slabs make one range."""
    p = overlapping(postings, q)
    wanted = F.lit(False)
    for w in q.keywords:
        one = F.col("keyword") == w
        if low is not None:
            one = one & (F.col("score") >= low.get(w, 0))
        if high is not None:
            one = one & (F.col("score") < high.get(w, 0))
        wanted = wanted | one
    runs: list[list[int]] = []
    for x in sorted(slabs):
        if runs and runs[-1][1] == x:
            runs[-1][1] = x + 1
        else:
            runs.append([x, x + 1])
    reach = reduce(lambda x, y: x | y, ((F.col("t_begin") < q.qb + b * width) & (F.col("t_end") > q.qb + a * width) for a, b in runs))
    return p.where(wanted & reach)


def _seen(new: DataFrame, before: DataFrame | None, q: DurableQuery) -> DataFrame:
    """object_id, version_id, t_begin, t_end, lb, mask of what has been read by now."""
    key = ["object_id", "version_id", "t_begin", "t_end"]
    summed = new.groupBy(*key).agg(F.sum("score").alias("lb"), F.bit_or(q.bit()).alias("mask"))
    return summed if before is None else before.unionByName(summed).groupBy(*key).agg(F.sum("lb").alias("lb"), F.bit_or("mask").alias("mask"))


def _ranked(seen: DataFrame, q: DurableQuery, width: int, at: dict[str, int] | None, open_slabs: list[int]) -> DataFrame:
    """slab, t, object_id, score and proven of the ranking of every unit of the open slabs by what has been read."""
    left = {w: 0 if at is None else max(0, at.get(w, 0) - 1) for w in q.keywords}
    psi = sum(left.values())
    missing = F.lit(0)
    for i, w in enumerate(q.keywords):
        missing = missing + F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) == 0, F.lit(left[w])).otherwise(F.lit(0))
    ranked = F.when((F.col("mask") == q.full_mask) | F.lit(q.match == "any"), F.col("lb")).otherwise(F.lit(0))
    cut = seen.select("object_id", F.greatest("t_begin", F.lit(q.qb)).alias("a"), F.least("t_end", F.lit(q.qe)).alias("b"), ranked.alias("score"), "mask", "lb", (F.col("lb") + missing).alias("ub"))
    units = to_slabs(cut, q, width).where(F.col("slab").isin(*open_slabs)).select("slab", F.explode(F.sequence("a", F.col("b") - 1)).alias("t"), "object_id", "score", "mask", "lb", "ub")
    # of each set of lists the k + 1 best lower bounds hold its part of the ranking and the best of the rest
    few = units.withColumn("place", F.row_number().over(Window.partitionBy("slab", "t", "mask").orderBy(F.desc("lb"), "object_id"))).where(F.col("place") <= q.k + 1)
    w = Window.partitionBy("slab", "t")
    few = few.withColumn("rank", F.row_number().over(w.orderBy(F.desc("score"), "object_id")))
    kth = F.max(F.when((F.col("rank") == q.k) & (F.col("score") > 0), F.struct("score", (-F.col("object_id")).alias("o")))).over(w)
    # what isn't ranked, and among the k best what has no score yet, may still come in
    other = F.max(F.when((F.col("rank") > q.k) | (F.col("score") == 0), F.struct(F.col("ub").alias("score"), (-F.col("object_id")).alias("o")))).over(w)
    few = few.withColumns({"kth": kth, "other": other}).where(F.col("rank") <= q.k)
    sure = F.lit(at is None) | F.coalesce((F.lit(psi) < F.col("kth.score")) & (F.col("other").isNull() | (F.col("other") < F.col("kth"))), F.lit(False))
    return few.select("slab", "t", "object_id", "score", sure.alias("proven"))


def round_search(postings: DataFrame, q: DurableQuery, width: int | None = None, first: float = 1 / 16, growth: int = 4, threshold: bool = True) -> DataFrame:
    """Answers; the driver sees one verdict a slab and round, and one threshold a keyword and round."""
    width = width or max(1, -(-q.length // 16))
    depths = []
    d = first
    while d < 1:
        depths.append(d)
        d *= growth
    at = depth_thresholds(postings, q, depths) if depths else {}
    slabs = list(range(-(-q.length // width)))
    done: list[DataFrame] = []
    seen, high = None, None
    for i in range(len(depths) + 1):
        low = {w: t[i] for w, t in at.items()} if i < len(depths) else None
        seen = _seen(_between(postings, q, low, high, width, slabs), seen, q)
        if low is not None:
            seen = written(seen, "seen")
        ranked, high = written(_ranked(seen, q, width, low, slabs), "round"), low
        size = F.least(F.lit(width), F.lit(q.length) - F.col("slab") * width)
        verdict = ranked.groupBy("slab").agg(F.count_distinct(F.when(F.col("proven"), F.col("t"))).alias("n")).where(F.col("n") == size)
        sure = [r.slab for r in verdict.collect()] if low is not None else slabs
        done.append(ranked.where(F.col("slab").isin(*sure) & (F.col("score") > 0)).select("object_id", F.lit(1).alias("units")))
        slabs = [s for s in slabs if s not in set(sure)]
        if not slabs:
            break
    units = done[0]
    for d in done[1:]:
        units = units.unionByName(d)
    return answers(units, q, threshold)


def rounds_trace(postings: DataFrame, q: DurableQuery, width: int | None = None, first: float = 1 / 64, growth: int = 4) -> DataFrame:
    """round, depth, read: postings within each round's thresholds."""
    depths = [first * growth**i for i in range(64) if first * growth**i < 1]
    at = depth_thresholds(postings, q, depths)
    p = overlapping(postings, q)
    floors = F.create_map(*(x for w, t in at.items() for x in (F.lit(w), F.array(*map(F.lit, t))))) if at else None
    if floors is None:
        return postings.sparkSession.createDataFrame([], "round int, depth double, read bigint")
    within = p.select(F.posexplode(F.transform(floors[F.col("keyword")], lambda x: F.col("score") >= x)).alias("round", "hit"))
    return within.groupBy("round").agg(F.count_if("hit").alias("read")).select("round", F.element_at(F.array(*map(F.lit, depths)), F.col("round") + 1).alias("depth"), "read")
