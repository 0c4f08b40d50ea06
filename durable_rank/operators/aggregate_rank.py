"""Baselines: top k by one aggregate of an object's score over the interval."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery
from durable_rank.operators.timeline import version_scores


def interval_topk(postings: DataFrame, q: DurableQuery, how: str = "max", gaps: str = "zero") -> DataFrame:
    """rank, object_id, value. how: max, min, avg (weighted by time), or version_avg (mean over versions).

    gaps: 'zero' counts units without version as score 0; 'skip' leaves them out. Values are millionths for averages.
    """
    v = version_scores(postings, q).withColumn("len", F.col("b") - F.col("a"))
    grouped = v.groupBy("object_id").agg(F.max("score").alias("hi"), F.min("score").alias("lo"), F.sum("len").alias("held"), F.sum(F.col("score") * F.col("len")).alias("area"), F.avg("score").alias("mean"))
    span = F.lit(q.length) if gaps == "zero" else F.col("held")
    value = {
        "max": F.col("hi"),
        "min": F.when(F.col("held") < q.length, F.lit(0)).otherwise(F.col("lo")) if gaps == "zero" else F.col("lo"),
        "avg": F.floor(F.col("area") / span),
        "version_avg": F.floor("mean"),
    }[how].cast("bigint")
    w = Window.orderBy(F.desc("value"), "object_id")
    kept = grouped.select("object_id", value.alias("value")).where("value > 0").orderBy(F.desc("value"), "object_id").limit(q.k)
    return kept.select(F.row_number().over(w).alias("rank"), "object_id", "value")  # at most k rows


def missing_share(durable: DataFrame, other: DataFrame) -> DataFrame:
    """answers, missing, percent: durable answers that the other ranking lacks."""
    own = durable.select("object_id").distinct()
    lacking = own.join(other.select("object_id").distinct().withColumn("there", F.lit(1)), "object_id", "left")
    counted = lacking.agg(F.count("*").alias("answers"), F.count(F.when(F.col("there").isNull(), 1)).alias("missing"))
    return counted.select("answers", "missing", F.when(F.col("answers") > 0, F.col("missing") * 100.0 / F.col("answers")).alias("percent"))


def one_sided(durable: DataFrame, other: DataFrame) -> DataFrame:
    """object_id, side: what only one of two results holds."""
    a, b = durable.select("object_id"), other.select("object_id")
    return a.exceptAll(b).withColumn("side", F.lit("durable")).unionByName(b.exceptAll(a).withColumn("side", F.lit("other")))


def tune_r(durability: DataFrame, size: int) -> DataFrame:
    """The size most durable objects (ties to the smaller id): the r that gives so many answers is their least share."""
    return durability.orderBy(F.desc("durable_units"), "object_id").limit(size)
