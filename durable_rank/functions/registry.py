"""SQL surface: functions that the optimizer inlines, a table function, and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from durable_rank.functions.scoring import cosine

FUNCTIONS = {
    "overlap_units": "(a bigint, b bigint, c bigint, d bigint) RETURNS bigint RETURN greatest(0, least(b, d) - greatest(a, c))",
    "interval_region": "(tb bigint, te bigint, qb bigint, qe bigint) RETURNS string RETURN CASE WHEN tb >= qe OR te <= qb THEN NULL WHEN tb <= qb AND te >= qe THEN 'I' WHEN tb <= qb THEN 'II' WHEN te >= qe THEN 'III' ELSE 'IV' END",
    "is_durable": "(units bigint, r double, len bigint) RETURNS boolean RETURN units * 1000000 >= round(r * 1000000) * len",
    "bm25_score": "(tf double, dl double, avgdl double, df double, n double) RETURNS double RETURN ln(1 + (n - df + 0.5) / (df + 0.5)) * (tf * 2.2) / (tf + 1.2 * (0.25 + 0.75 * dl / avgdl))",
}


@udtf(returnType="slab bigint, a bigint, b bigint")
class SlabSplit:
    """A segment cut at multiples of width from qb on."""

    def eval(self, a: int, b: int, qb: int, width: int):
        while a < b:
            slab = (a - qb) // width
            end = min(b, qb + (slab + 1) * width)
            yield slab, a, end
            a = end


def register_all(spark: SparkSession, **views: DataFrame) -> None:
    """Temporary functions, the table function slab_split, cosine_similarity, and the given views."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("slab_split", SlabSplit)
    spark.udf.register("cosine_similarity", cosine)
    for name, df in views.items():
        df.createOrReplaceTempView(name)


def durable_sql(spark: SparkSession, view: str, keywords: list[str], qb: int, qe: int, k: int, r: float) -> DataFrame:
    """A durable top-k in SQL over a view of postings, with parameters."""
    return spark.sql(
        f"""
        WITH v AS (SELECT object_id, version_id, greatest(t_begin, :qb) a, least(t_end, :qe) b, sum(score) score FROM {view}
                   WHERE array_contains(:words, keyword) AND overlap_units(t_begin, t_end, :qb, :qe) > 0 GROUP BY object_id, version_id, t_begin, t_end),
        u AS (SELECT object_id, score, explode(sequence(a, b - 1)) t FROM v),
        top AS (SELECT *, row_number() OVER (PARTITION BY t ORDER BY score DESC, object_id) AS place FROM u)
        SELECT object_id, count(*) durable_units, count(*) / double(:qe - :qb) share FROM top WHERE place <= :k GROUP BY object_id HAVING is_durable(count(*), double(:r), :qe - :qb)
        """,
        args={"words": keywords, "qb": qb, "qe": qe, "k": k, "r": r},
    )
