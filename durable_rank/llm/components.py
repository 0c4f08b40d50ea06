"""Connected components of a link table by repeated contraction, in joins and minimum aggregates only.

Each round, every vertex points at its smallest neighbour if that is smaller than itself; pointers are followed to their
roots by doubling, links are renamed to roots, and loops and repeats go. A vertex that isn't the smallest around it is merged, so the
vertices with links at least halve. Nothing but counts reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from durable_rank.llm.common import written


def roots(parents: DataFrame) -> DataFrame:
    """v, p with p <= v: follow p to the end."""
    while True:
        up = parents.select(F.col("v").alias("p"), F.col("p").alias("pp"))
        jumped = written(parents.join(up, "p", "left").select("v", F.coalesce("pp", "p").alias("q"), F.coalesce(F.col("pp") != F.col("p"), F.lit(False)).alias("moved")), "roots")
        moved = jumped.where("moved").limit(1).count()
        parents = jumped.select("v", F.col("q").alias("p"))
        if not moved:
            return parents


def components(links: DataFrame) -> DataFrame:
    """links (a, b) of one orderable type -> v, root for every vertex of a link."""
    links = written(links.where("a <> b").selectExpr("least(a, b) a", "greatest(a, b) b").distinct(), "links")
    levels = []
    while links.limit(1).count():
        both = links.union(links.select("b", "a").toDF("a", "b"))
        parents = roots(written(both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m")).select("v", F.least("v", "m").alias("p")), "parents"))
        levels.append(parents)
        named = links.join(parents.toDF("a", "ra"), "a").join(parents.toDF("b", "rb"), "b")
        links = written(named.where("ra <> rb").select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct(), "links")
    if not levels:
        return links.select(F.col("a").alias("v"), F.col("b").alias("root"))
    found = levels.pop().toDF("v", "root")
    while levels:
        found = levels.pop().toDF("v", "p").join(found.toDF("p", "root"), "p", "left").select("v", F.coalesce("root", "p").alias("root"))
    return found
