"""Measures of queries, archives and results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery


def volume_correlation(postings: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, volume, correlation: postings of the query's keywords, and objects in all lists over objects in any.

    Queries (query_id, keywords) are exploded and meet postings by keyword; each object's keywords of a query are one mask.
    """
    words = queries.select("query_id", F.size("keywords").alias("w"), F.posexplode("keywords").alias("i", "keyword"))
    per = postings.join(words, "keyword").groupBy("query_id", "w", "object_id").agg(F.count("*").alias("n"), F.bit_or(F.expr("shiftleft(1, i)")).alias("mask"))
    return per.groupBy("query_id").agg(F.sum("n").alias("volume"), (F.count_if(F.col("mask") == F.expr("shiftleft(1, w) - 1")) / F.count("*")).alias("correlation"))


def query_classes(measured: DataFrame) -> DataFrame:
    """Adds class: H or L by volume, then H or L by correlation, against the medians of the pool."""
    mid = measured.agg(F.expr("percentile(volume, 0.5)").alias("mv"), F.expr("percentile(correlation, 0.5)").alias("mr"))
    letter = lambda x, m: F.when(F.col(x) >= F.col(m), "H").otherwise("L")
    return measured.join(F.broadcast(mid)).select("query_id", "volume", "correlation", F.concat(letter("volume", "mv"), letter("correlation", "mr")).alias("class"))  # mid is one row


def class_statistics(postings: DataFrame, queries: DataFrame, classes: DataFrame) -> DataFrame:
    """class, queries, and means per keyword of postings, interval length and distinct objects."""
    per = postings.groupBy("keyword").agg(F.count("*").alias("n"), F.avg(F.col("t_end") - F.col("t_begin")).alias("len"), F.count_distinct("object_id").alias("objects"))
    words = queries.join(classes.select("query_id", "class"), "query_id").select("class", "query_id", F.explode("keywords").alias("keyword"))
    return words.join(per, "keyword").groupBy("class").agg(F.count_distinct("query_id").alias("queries"), F.avg("n").alias("mean_postings"), F.avg("len").alias("mean_length"), F.avg("objects").alias("mean_objects"))


def archive_statistics(versions: DataFrame) -> DataFrame:
    """objects, versions, mean and deviation of versions per object."""
    per = versions.select("object_id", "version_id").distinct().groupBy("object_id").agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("objects"), F.sum("n").alias("versions"), F.avg("n").alias("mean"), F.stddev_pop("n").alias("deviation"))


def postings_per_period(postings: DataFrame, period: Column) -> DataFrame:
    return postings.groupBy(period.alias("period")).agg(F.count("*").alias("postings"))


def false_hits(read: DataFrame, q: DurableQuery) -> DataFrame:
    """Postings read that don't overlap the query."""
    return read.agg(F.count_if((F.col("t_begin") >= q.qe) | (F.col("t_end") <= q.qb)).alias("false_hits"))


def growth_exponent(points: DataFrame, x: str, y: str) -> DataFrame:
    """Least-squares slope of log y on log x: how a cost grows."""
    return points.where((F.col(x) > 0) & (F.col(y) > 0)).agg(F.regr_slope(F.ln(y), F.ln(x)).alias("exponent"))
