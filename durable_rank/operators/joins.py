"""Joins over time that Spark has no operator for: intervals that overlap, and the latest value as of a moment."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.sources import tables


def interval_join(left: DataFrame, right: DataFrame, width: int, a: str = "a", b: str = "b", c: str = "c", d: str = "d") -> DataFrame:
    """Pairs whose half-open intervals [a, b) of left and [c, d) of right overlap, each once.

    Both sides are cut into slabs of `width` and meet by equality on the slab; a pair counts in the slab where its
    overlap begins. Take a width near the usual length: rows are copied once for every slab they reach.
    """

    def cut(df: DataFrame, x: str, y: str) -> DataFrame:
        slab = lambda t: F.floor(t / F.lit(width)).cast("bigint")
        return df.where(F.col(x) < F.col(y)).withColumn("__slab", F.explode(F.sequence(slab(F.col(x)), slab(F.col(y) - 1))))

    met = cut(left, a, b).join(cut(right, c, d), "__slab").where((F.col(a) < F.col(d)) & (F.col(c) < F.col(b)))
    return met.where(F.floor(F.greatest(a, c) / F.lit(width)) == F.col("__slab")).drop("__slab")


def overlap_totals(left: DataFrame, right: DataFrame, key: str, a: str = "a", b: str = "b", c: str = "c", d: str = "d") -> DataFrame:
    """key, pairs, units: of every key of left, how many pairs interval_join has and how much time they share in all, without a row a pair.

    Of the right intervals, those that begin before b, less those that end by a, overlap [a, b). The time they share with it is what all of them cover before b, less
    what they cover before a; that is a running sum over the moments at which a right interval begins or ends. Left and right meet by moment: only distinct moments
    are in a window.
    """
    r, whole = right.where(F.col(c) < F.col(d)), left.where(F.col(a) < F.col(b))
    none = F.lit(0).cast("bigint")
    changes = r.select(F.col(c).cast("bigint").alias("__t"), F.lit(1).cast("bigint").alias("begun"), none.alias("ended")).unionByName(r.select(F.col(d).cast("bigint").alias("__t"), none.alias("begun"), F.lit(1).cast("bigint").alias("ended")))
    asked = whole.select(F.explode(F.array(F.col(a).cast("bigint"), F.col(b).cast("bigint"))).alias("__t"), none.alias("begun"), none.alias("ended"))
    at = changes.unionByName(asked.distinct()).groupBy("__t").agg(F.sum("begun").alias("begun"), F.sum("ended").alias("ended"))
    before = Window.orderBy("__t").rowsBetween(Window.unboundedPreceding, -1)
    # strictly before a moment t: begun; up to t: ended, as an interval that ends at a doesn't reach into [a, b)
    held = lambda x, w: F.coalesce(F.sum(x).over(w), F.lit(0))
    runs = at.select("__t", held("begun", before).alias("begun"), held("ended", before.rowsBetween(Window.unboundedPreceding, 0)).alias("ended"),
        held(F.col("begun") * F.col("__t"), before).alias("from"), held(F.col("ended") * F.col("__t"), before).alias("to"), held("ended", before).alias("gone"))
    # covered before t: t for each interval begun before it, its end instead once it has ended, less all begins
    runs = tables.written(runs.select("__t", "begun", "ended", (F.col("__t") * (F.col("begun") - F.col("gone")) + F.col("to") - F.col("from")).alias("covered")), "moments")
    first, last = runs.select(F.col("__t").alias(a), F.col("ended").alias("__ended"), F.col("covered").alias("__low")), runs.select(F.col("__t").alias(b), F.col("begun").alias("__begun"), F.col("covered").alias("__high"))
    per = whole.select(key, F.col(a).cast("bigint").alias(a), F.col(b).cast("bigint").alias(b)).join(first, a).join(last, b)
    met = per.select(key, (F.col("__begun") - F.col("__ended")).alias("n"), (F.col("__high") - F.col("__low")).alias("u")).where("n > 0")
    return met.groupBy(key).agg(F.sum("n").alias("pairs"), F.sum("u").alias("units"))


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, when: str, value: str) -> DataFrame:
    """left with right's value of the same key, latest at or before left's moment; null where there is none.

    right holds one row a key and moment. Both sides go through one shuffle and one running window, so no pair of rows is formed.
    """
    own = [c for c in left.columns if c not in (key, at)]
    l_rows = left.select(F.col(key), F.col(at).alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias("__v"), *own)
    r_rows = right.select(F.col(key), F.col(when).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v"), *(F.lit(None).cast(left.schema[c].dataType).alias(c) for c in own))
    w = Window.partitionBy(key).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    return l_rows.unionByName(r_rows).withColumn(value, F.last("__v", ignorenulls=True).over(w)).where("__side = 1").select(key, F.col("__t").alias(at), *own, value)


def theta_overlap(left: DataFrame, right: DataFrame, most: int = 2_000) -> DataFrame:
    """Overlap of (a, b) and (c, d) as a plain condition: the truth that interval_join is held against, for small tables only."""
    if right.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} rows: use interval_join")
    return left.join(F.broadcast(right), (F.col("a") < F.col("d")) & (F.col("c") < F.col("b")))
