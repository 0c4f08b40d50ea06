"""Exact evaluation that reads every overlapping posting: by elementary pieces, by time units, and by a sweep."""

from __future__ import annotations

import bisect

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery, answers
from durable_rank.operators.timeline import best_first, pieces, query_slabs, to_slabs, version_scores


def top_per_piece(postings: DataFrame, q: DurableQuery, width: int | list[int] | None = None) -> DataFrame:
    """a, b, rank, object_id, score of the k best in each elementary piece."""
    width = width or query_slabs(postings, q)
    versions = version_scores(postings, q)
    cut = to_slabs(versions, q, width).select("slab", F.col("a").alias("va"), F.col("b").alias("vb"), "object_id", "score")
    found = pieces(versions, q, width).join(cut, "slab").where("va <= a and vb >= b")
    w = Window.partitionBy("slab", "a", "b").orderBy(*best_first())
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= q.k).select("a", "b", "rank", "object_id", "score")


def exact_split(postings: DataFrame, q: DurableQuery, width: int | list[int] | None = None, threshold: bool = True) -> DataFrame:
    """Top k of every piece, lengths added up by object. Pieces meet versions by equality on the slab."""
    return answers(top_per_piece(postings, q, width).select("object_id", (F.col("b") - F.col("a")).alias("units")), q, threshold)


def top_units(cut: DataFrame, q: DurableQuery) -> DataFrame:
    """t, rank, object_id, score of the k best in each unit of rows a, b, object_id, score."""
    units = cut.select(F.explode(F.sequence("a", F.col("b") - 1)).alias("t"), "object_id", "score")
    return units.withColumn("rank", F.row_number().over(Window.partitionBy("t").orderBy(*best_first()))).where(F.col("rank") <= q.k)


def exact_units(postings: DataFrame, q: DurableQuery, threshold: bool = True) -> DataFrame:
    """Ranks every unit; the window's group limit keeps k rows of a unit and task before the shuffle."""
    return answers(top_units(version_scores(postings, q), q).select("object_id", F.lit(1).alias("units")), q, threshold)


def sweep_slab(rows: pd.DataFrame, k: int) -> pd.DataFrame:
    """Units in the top k of each object over one slab: one pass over end points with an ordered active set."""
    events = sorted([(a, 1, -s, o) for a, s, o in zip(rows.a, rows.score, rows.object_id, strict=True)] + [(b, 0, -s, o) for b, s, o in zip(rows.b, rows.score, rows.object_id, strict=True)])
    active: list[tuple[int, int]] = []
    units: dict[int, int] = {}
    before = None
    for t, starts, s, o in events:
        if before is not None and t > before:
            for _, top in active[:k]:
                units[top] = units.get(top, 0) + t - before
        if starts:
            bisect.insort(active, (s, o))
        else:
            del active[bisect.bisect_left(active, (s, o))]
        before = t
    return pd.DataFrame({"object_id": list(units), "units": list(units.values())}, dtype="int64")


def exact_sweep(postings: DataFrame, q: DurableQuery, width: int | list[int] | None = None, threshold: bool = True) -> DataFrame:
    """A sweep in each slab; durability adds up over slabs."""
    cut = to_slabs(version_scores(postings, q), q, width or query_slabs(postings, q)).select("slab", "a", "b", "object_id", "score")
    k = q.k
    return answers(cut.groupBy("slab").applyInPandas(lambda rows: sweep_slab(rows, k), "object_id bigint, units bigint"), q, threshold)
