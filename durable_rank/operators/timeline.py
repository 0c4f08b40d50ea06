"""Postings to version scores, elementary pieces of the query interval, and slabs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery

ORDER = (F.desc, "score", "object_id")


def best_first() -> list[Column]:
    """Total order of a ranking: higher score, then smaller object."""
    return [F.desc("score"), F.asc("object_id")]


def overlapping(postings: DataFrame, q: DurableQuery, horizon: int | None = None) -> DataFrame:
    """Postings of the query's keywords that overlap its interval; keyword and interval filters reach the scan."""
    end = F.col("t_end") if horizon is None else F.coalesce("t_end", F.lit(horizon))
    open_ok = (F.col("t_end") > q.qb) | F.col("t_end").isNull() if horizon is not None else F.col("t_end") > q.qb
    return postings.where(F.col("keyword").isin(*q.keywords) & (F.col("t_begin") < q.qe) & open_ok & (F.col("score") > 0)).withColumn("t_end", end)


def clipped(q: DurableQuery) -> list[Column]:
    return [F.greatest("t_begin", F.lit(q.qb)).alias("a"), F.least("t_end", F.lit(q.qe)).alias("b")]


def version_scores(postings: DataFrame, q: DurableQuery, horizon: int | None = None) -> DataFrame:
    """object_id, version_id, a, b, score, mask of every version that overlaps q. One shuffle, partial sums before it."""
    summed = overlapping(postings, q, horizon).groupBy("object_id", "version_id", "t_begin", "t_end").agg(F.sum("score").alias("score"), F.bit_or(q.bit()).alias("mask"))
    if q.match == "all":
        summed = summed.where(F.col("mask") == q.full_mask)
    return summed.select("object_id", "version_id", *clipped(q), "score", "mask")


def slab_of(t: Column, q: DurableQuery, width: int) -> Column:
    return F.floor((t - q.qb) / F.lit(width)).cast("bigint")


def to_slabs(versions: DataFrame, q: DurableQuery, width: int | list[int]) -> DataFrame:
    """One row for each slab that a version touches, cut to it: slab, s, e (the slab) and a, b. width: units of a slab, or the bounds of all slabs."""
    if isinstance(width, list):
        bounds = F.array(*map(F.lit, width)).cast("array<bigint>")
        first, last = F.size(F.filter(bounds, lambda x: x <= F.col("a"))) - 1, F.size(F.filter(bounds, lambda x: x < F.col("b"))) - 1
        rows = versions.withColumn("slab", F.explode(F.sequence(first.cast("bigint"), last.cast("bigint"))))
        rows = rows.withColumns({"s": F.element_at(bounds, F.col("slab").cast("int") + 1), "e": F.element_at(bounds, F.col("slab").cast("int") + 2)})
    else:
        rows = versions.withColumn("slab", F.explode(F.sequence(slab_of(F.col("a"), q, width), slab_of(F.col("b") - 1, q, width))))
        s = F.lit(q.qb) + F.col("slab") * width
        rows = rows.withColumns({"s": s, "e": F.least(s + width, F.lit(q.qe))})
    return rows.withColumns({"a": F.greatest("a", "s"), "b": F.least("b", "e")})


FINEST = 1024


def slab_bounds(rows: DataFrame, q: DurableQuery, per_slab: int = 100_000, least: int = 16) -> list[int]:
    """Bounds of slabs that about `per_slab` of the rows (a, b) begin or end in, but of `least` slabs at least where the interval has so many units.

    One row with the count and FINEST quantiles of the end points reaches the driver.
    """
    got = rows.select(F.explode(F.array("a", "b")).alias("t")).agg(F.count("*").alias("n"), F.percentile_approx("t", [i / FINEST for i in range(1, FINEST)], 10_000).alias("cuts")).first()
    slabs = min(FINEST, q.length, max(least, -(-got.n // (2 * per_slab))))
    cuts = [got.cuts[i * FINEST // slabs - 1] for i in range(1, slabs)] if got.n else []
    return sorted({q.qb, q.qe, *(t for t in cuts if q.qb < t < q.qe)})


def query_slabs(postings: DataFrame, q: DurableQuery, per_slab: int = 100_000, least: int = 16) -> int | list[int]:
    """slab_bounds by the query's postings, without summing them up; equal widths where all of them together are few."""
    rows = overlapping(postings, q).select(*clipped(q))
    if rows.count() <= least * per_slab:
        return max(1, -(-q.length // least))
    return slab_bounds(rows, q, per_slab, least)


def pieces(versions: DataFrame, q: DurableQuery, width: int | list[int]) -> DataFrame:
    """Elementary pieces slab, a, b: between neighbouring end points, cut at slabs. No window spans more than a slab."""
    cut = to_slabs(versions, q, width)
    points = cut.select("slab", "s", "e", F.explode(F.array("a", "b", "s")).alias("t")).where("t < e").distinct()
    w = Window.partitionBy("slab").orderBy("t")
    return points.select("slab", F.col("t").alias("a"), F.coalesce(F.lead("t").over(w), "e").alias("b"))


def split_points(postings: DataFrame, q: DurableQuery) -> DataFrame:
    """The interval set of a query: pieces between the end points of all its postings."""
    return pieces(version_scores(postings, q), q, q.length).select("a", "b")
