"""Continuous durability, and evaluation that stops once the share r decides all objects."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.model import DurableQuery
from durable_rank.operators.exact import top_units
from durable_rank.operators.regions import slab_survivors
from durable_rank.operators.timeline import version_scores
from durable_rank.sources.tables import written


def continuous(postings: DataFrame, q: DurableQuery, width: int | None = None) -> DataFrame:
    """object_id, run: objects whose longest unbroken stretch in the top k is long enough."""
    units = top_units(slab_survivors(postings, q, width or max(1, q.length // 16)), q).select("object_id", "t")
    w = Window.partitionBy("object_id").orderBy("t")
    runs = units.withColumn("island", F.col("t") - F.row_number().over(w)).groupBy("object_id", "island").agg(F.count("*").alias("n"))
    return runs.groupBy("object_id").agg(F.max("n").alias("run")).where(F.col("run") >= q.needed)


def pruned_by_r(postings: DataFrame, q: DurableQuery, chunks: int = 4) -> DataFrame:
    """object_id of the answers. Chunks of the interval are ranked in turn; it ends once no object can change sides:

    one with enough units is an answer, one whose units and what is left don't suffice is out, and so is what hasn't ranked once
    too little is left. The driver sees one count a chunk.
    """
    step = -(-q.length // chunks)
    total: DataFrame | None = None
    for a in range(q.qb, q.qe, step):
        part = q.but(qb=a, qe=min(a + step, q.qe))
        units = top_units(version_scores(postings, part), part).groupBy("object_id").agg(F.count("*").alias("units"))
        total = units if total is None else total.unionByName(units).groupBy("object_id").agg(F.sum("units").alias("units"))
        total = written(total, "chunk")
        left = q.qe - part.qe
        undecided = total.where((F.col("units") < q.needed) & (F.col("units") + left >= q.needed)).limit(1).count()
        if left < q.needed and not undecided:
            break
    return total.where(F.col("units") >= q.needed).select("object_id")


def batch_lists(postings: DataFrame, queries: DataFrame) -> DataFrame:
    """The postings that some query of the batch (query_id, keywords, qb, qe, k, r) asks for, written once and dealt out by object, so that no step by query and object shuffles them again."""
    asked = queries.select(F.explode("keywords").alias("keyword"), "qb", "qe").groupBy("keyword").agg(F.min("qb").alias("from"), F.max("qe").alias("to"))
    own = postings.join(F.broadcast(asked), "keyword").where("t_begin < to and t_end > from and score > 0")  # a row a keyword asked for
    return written(own.select("keyword", "object_id", "version_id", "t_begin", "t_end", "score"), "lists").repartition("object_id")


def _batch_versions(own: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, qb, qe, object_id, version_id, t_begin, t_end, score of the versions of every query."""
    words = F.broadcast(queries.select("query_id", "qb", "qe", F.explode("keywords").alias("keyword")))  # a stated log
    p = own.join(words, "keyword").where("t_begin < qe and t_end > qb")
    return p.groupBy("query_id", "qb", "qe", "object_id", "version_id", "t_begin", "t_end").agg(F.sum("score").alias("score"))


def batch(postings: DataFrame, queries: DataFrame, lists: DataFrame | None = None) -> DataFrame:
    """query_id, object_id, durable_units of many queries (query_id, keywords, qb, qe, k, r) in one plan: every key carries the query.

    Of the versions that cover a query's interval, and then a part of it, only the k best can rank; the k-th is a floor for all others there, which aren't taken apart to units.
    The greatest k is a constant of the plan, so that windows keep so many rows of a group and task before the shuffle.
    """
    most = queries.agg(F.max("k")).first()[0] or 0
    own = batch_lists(postings, queries) if lists is None else lists
    few = F.broadcast(queries.select("query_id", "k", "r"))
    parts = _batch_versions(own, queries).select("query_id", "qb", "qe", F.col("qb").alias("s"), F.col("qe").alias("e"), "object_id", F.greatest("t_begin", "qb").alias("a"), F.least("t_end", "qe").alias("b"), "score")

    def above_floor(rows: DataFrame) -> DataFrame:
        w = Window.partitionBy("query_id", "s").orderBy(F.desc("score"), "object_id")
        ranked = rows.where("a = s and b = e").select("query_id", "s", "score", "object_id").withColumn("place", F.row_number().over(w)).where(F.col("place") <= most)
        floor = written(ranked.join(few, "query_id").where("place = k").select("query_id", "s", F.col("score").alias("floor"), F.col("object_id").alias("floor_object")), "floor")  # a row a part
        return rows.join(F.broadcast(floor), ["query_id", "s"], "left").where("floor is null or score > floor or (score = floor and object_id <= floor_object)").drop("floor", "floor_object")

    kept = written(above_floor(parts), "above")
    width = F.greatest(F.lit(1), F.floor((F.col("qe") - F.col("qb")) / 16)).cast("bigint")
    slab = F.explode(F.sequence(F.floor((F.col("a") - F.col("qb")) / width), F.floor((F.col("b") - 1 - F.col("qb")) / width)))
    cut = kept.withColumn("slab", slab).withColumn("s", F.col("qb") + F.col("slab") * width).withColumn("e", F.least(F.col("s") + width, "qe"))
    cut = above_floor(cut.withColumns({"a": F.greatest("a", "s"), "b": F.least("b", "e")}))
    units = cut.select("query_id", "qb", "qe", "object_id", "score", F.explode(F.sequence("a", F.col("b") - 1)).alias("t"))
    w = Window.partitionBy("query_id", "t").orderBy(F.desc("score"), "object_id")
    top = units.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= most).join(few, "query_id").where("rank <= k")
    n = top.groupBy("query_id", "qb", "qe", "r", "object_id").agg(F.count("*").alias("durable_units"))
    return n.where("durable_units * 1000000 >= round(r * 1000000) * (qe - qb)").select("query_id", "object_id", "durable_units")


def batch_baselines(postings: DataFrame, queries: DataFrame, lists: DataFrame | None = None) -> DataFrame:
    """query_id, other, object_id: the k best of every query by least, greatest and mean score over its interval; units without version count as zero."""
    most = queries.agg(F.max("k")).first()[0] or 0
    v = _batch_versions(batch_lists(postings, queries) if lists is None else lists, queries)
    held = F.least("t_end", "qe") - F.greatest("t_begin", "qb")
    per = v.groupBy("query_id", "qb", "qe", "object_id").agg(F.max("score").alias("max"), F.min("score").alias("lo"), F.sum(held).alias("held"), F.sum(F.col("score") * held).alias("area"))
    span = F.col("qe") - F.col("qb")
    per = per.withColumns({"min": F.when(F.col("held") < span, F.lit(0)).otherwise(F.col("lo")), "avg": F.floor(F.col("area") / span)})
    long = per.select("query_id", "object_id", F.explode(F.array(*(F.struct(F.lit(h).alias("other"), F.col(h).cast("bigint").alias("value")) for h in ("min", "max", "avg")))).alias("x")).select("query_id", "object_id", "x.*")
    long, w = long.where("value > 0"), Window.partitionBy("query_id", "other").orderBy(F.desc("value"), "object_id")
    # the k-th best of any objects is a bound that the k-th best of all can't be below: what lies under it needs no sorting
    some = long.where(F.pmod(F.xxhash64("object_id"), F.lit(64)) == 0).withColumn("place", F.row_number().over(w)).where(F.col("place") <= most)
    floor = written(some.join(F.broadcast(queries.select("query_id", "k")), "query_id").where("place = k").select("query_id", "other", F.col("value").alias("floor")), "floor")  # a row a query and ranking
    long = long.join(F.broadcast(floor), ["query_id", "other"], "left").where("floor is null or value >= floor").drop("floor")
    ranked = long.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= most)
    return ranked.join(F.broadcast(queries.select("query_id", "k")), "query_id").where("rank <= k").select("query_id", "other", "object_id")
