"""Regions of end-point space and the slab-relative evaluation that uses them without early stopping."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery, answers
from durable_rank.operators.exact import top_units
from durable_rank.operators.timeline import best_first, overlapping, to_slabs, version_scores


def region(q: DurableQuery) -> Column:
    """I covers the interval, II ends inside it, III begins inside it, IV lies inside."""
    early, late = F.col("t_begin") <= q.qb, F.col("t_end") >= q.qe
    return F.when(early & late, "I").when(early, "II").when(late, "III").otherwise("IV")


def label_regions(postings: DataFrame, q: DurableQuery) -> DataFrame:
    return overlapping(postings, q).withColumn("region", region(q))


def slab_survivors(postings: DataFrame, q: DurableQuery, width: int) -> DataFrame:
    """slab, a, b, object_id, score of what can rank in some unit of its slab.

    Of the versions that cover a slab only its k best can; if there are k, the last of them is a floor for the others. The
    floor joins the slab's other rows on the slab's number.
    """
    cut = to_slabs(version_scores(postings, q), q, width).withColumn("covers", (F.col("a") == F.col("s")) & (F.col("b") == F.col("e")))
    w = Window.partitionBy("slab").orderBy(*best_first())
    covering = cut.where("covers").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= q.k)
    floor = covering.where(F.col("rank") == q.k).select("slab", F.col("score").alias("floor"), F.col("object_id").alias("floor_object"))
    partial = cut.where("not covers").join(floor, "slab", "left").where("floor is null or score > floor or (score = floor and object_id < floor_object)")
    columns = ["slab", "a", "b", "object_id", "score"]
    return covering.select(columns).unionByName(partial.select(columns))


def slab_regions(postings: DataFrame, q: DurableQuery, width: int, threshold: bool = True) -> DataFrame:
    """Exact answers from the survivors of every slab. Columns only: no iteration and no Python."""
    return answers(top_units(slab_survivors(postings, q, width), q).select("object_id", F.lit(1).alias("units")), q, threshold)
