"""Operators around the searches, each as a registered query with its SQL: grids, ties, frames, margins, set operations, JSON, streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from durable_rank.operators import aggregate_rank, regions, search
from durable_rank.plans import oracles as sql
from durable_rank.plans.workloads import ATTRIBUTE_WORDS as WORDS
from durable_rank.plans.workloads import BASE
from durable_rank.sources import fixtures, tables
from durable_rank.streaming import versions as streaming

NOW = 750


def keyword_grid(s: SparkSession, d: str) -> DataFrame:
    """Of every keyword, the versions that the archive has at one moment and how many lack it: every version meets every keyword of a short stated list."""
    now = fixtures.attribute_archive(s, d).where((F.col("t_begin") <= NOW) & (F.col("t_end") > NOW))
    versions = now.select("object_id", "version_id").distinct().withColumn("keyword", F.explode(F.array(*map(F.lit, WORDS))))
    grid = versions.join(now.select("object_id", "version_id", "keyword", "score"), ["object_id", "version_id", "keyword"], "left")
    return grid.groupBy("keyword").agg(F.count("*").alias("versions"), F.count_if(F.col("score").isNull()).alias("lacking"), F.sum(F.coalesce("score", F.lit(0))).alias("total"))


def tied_ranks(s: SparkSession, d: str) -> DataFrame:
    """Ranks with ties of objects at one moment, by score in thousands: rank leaves gaps, dense_rank doesn't. Up to ten dense ranks."""
    now = fixtures.attribute_archive(s, d).where((F.col("keyword") == "price") & (F.col("t_begin") <= NOW) & (F.col("t_end") > NOW))
    w = Window.partitionBy("keyword").orderBy(F.desc("level"))
    ranked = now.withColumn("level", F.floor(F.col("score") / 100_000).cast("bigint")).select("keyword", "object_id", "level", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"))
    return ranked.where("dense <= 10").select("object_id", "level", "rank", "dense")


def trailing_sums(s: SparkSession, d: str) -> DataFrame:
    """Of every click, the summed score of its user's clicks in the 24 hours up to it: a frame over units of time, not rows."""
    w = Window.partitionBy("object_id").orderBy("t_begin").rangeBetween(-24, Window.currentRow)
    clicks = fixtures.activity_archive(s, d).where("keyword = 'click'")
    return clicks.select("object_id", "version_id", "t_begin", F.sum("score").over(w).alias("day"), F.count("*").over(w).alias("clicks"))


def region_margins(s: SparkSession, d: str) -> DataFrame:
    """Postings by keyword and region, by keyword, and in all: three grouping sets in one pass."""
    p = regions.label_regions(fixtures.attribute_archive(s, d), BASE).select("keyword", "region", "score")
    return p.groupingSets([("keyword", "region"), ("keyword",), ()], "keyword", "region").agg(F.grouping_id().cast("bigint").alias("level"), F.count("*").alias("postings"), F.sum("score").alias("total"))


def distinct_sketch(s: SparkSession, d: str) -> DataFrame:
    """Objects of every keyword, counted, and whether the sketch of 2% is within 8% of it."""
    p = fixtures.attribute_archive(s, d).groupBy("keyword").agg(F.count_distinct("object_id").alias("objects"), F.approx_count_distinct("object_id", 0.02).alias("about"))
    return p.select("keyword", "objects", (F.abs(F.col("about") - F.col("objects")) <= 0.08 * F.col("objects")).alias("close"))


def common_answers(s: SparkSession, d: str) -> DataFrame:
    """Objects that are answers of the durable query and among the best by their mean score."""
    p = fixtures.attribute_archive(s, d)
    return search.durable_topk(p, BASE).select("object_id").intersect(aggregate_rank.interval_topk(p, BASE, "avg").select("object_id"))


def json_scores(s: SparkSession, d: str) -> DataFrame:
    """Events by type with the number in their JSON properties as score; other texts have none."""
    e = fixtures.table(s, d, "events").select("event_type", F.from_json("props", "k bigint").getField("k").alias("k"), F.get_json_object("props", "$.k").alias("raw"))
    return e.groupBy("event_type").agg(F.count("*").alias("events"), F.count("raw").alias("scored"), F.sum("k").alias("total"), F.max("k").alias("most"))


def mean_scores_now(s: SparkSession, d: str) -> DataFrame:
    """The best at one moment by the mean of their keywords' scores, in thousandths."""
    now = search.ranked_now(fixtures.attribute_archive(s, d), NOW, BASE.but(combine="avg"))
    return now.select("rank", "object_id", F.round(F.col("score"), 3).alias("score"))


def windowed(slide: str | None) -> Callable:
    def run(s: SparkSession, d: str) -> DataFrame:
        rows = streaming.windowed_activity(fixtures.table(s, d, "events").where("ts is not null"), "6 hours", slide)
        return rows.select(F.unix_timestamp("start").alias("start"), "object_id", "events", F.round("value", 2).alias("value"))

    return run


def session_rows(s: SparkSession, d: str) -> DataFrame:
    rows = streaming.sessions(fixtures.table(s, d, "events").where("ts is not null"))
    return rows.select(F.unix_timestamp("start").alias("start"), F.unix_timestamp("end").alias("end"), "object_id", "events")


def streamed_versions(s: SparkSession, d: str) -> DataFrame:
    """Versions that a replay of the events as a stream has closed by its end: state by object, one micro-batch a file."""
    base = f"{tables.shared_dir(s)}/stream-{tables.uuid.uuid4().hex}"
    streaming.run_into(streaming.closed_versions(streaming.replay(s, d)), f"{base}/out", f"{base}/state")
    tables.gone_at_exit(s, base)
    return s.read.schema(streaming.CLOSED).parquet(f"{base}/out")


_A, _E = sql.attributes(), sql.activity()
_LIVE = f"t_begin <= {NOW} AND t_end > {NOW}"
_WORDS = ", ".join(f"('{w}')" for w in WORDS)
_EPOCH = "CAST(floor(epoch(ts)) AS BIGINT)"

QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "keyword_grid_attribute": (keyword_grid, f"""WITH {_A}, n AS (SELECT * FROM postings WHERE {_LIVE}), v AS (SELECT DISTINCT object_id, version_id FROM n), w(keyword) AS (VALUES {_WORDS})
        SELECT keyword, count(*) AS versions, count(*) FILTER (WHERE score IS NULL) AS lacking, CAST(sum(coalesce(score, 0)) AS BIGINT) AS total FROM (SELECT * FROM v, w) LEFT JOIN n USING (object_id, version_id, keyword) GROUP BY 1"""),
    "tied_ranks_attribute": (tied_ranks, f"""WITH {_A}, n AS (SELECT object_id, CAST(floor(score / 100000) AS BIGINT) AS level FROM postings WHERE keyword = 'price' AND {_LIVE})
        SELECT object_id, level, CAST(rank() OVER (ORDER BY level DESC) AS INTEGER) AS "rank", CAST(dense_rank() OVER (ORDER BY level DESC) AS INTEGER) AS dense FROM n QUALIFY dense <= 10"""),
    "trailing_sums_activity": (trailing_sums, f"""WITH {_E} SELECT object_id, version_id, t_begin, CAST(sum(score) OVER w AS BIGINT) AS day, count(*) OVER w AS clicks FROM postings WHERE keyword = 'click'
        WINDOW w AS (PARTITION BY object_id ORDER BY t_begin RANGE BETWEEN 24 PRECEDING AND CURRENT ROW)"""),
    "region_margins_attribute": (region_margins, f"""WITH {_A}, r AS (SELECT keyword, score, CASE WHEN t_begin <= {BASE.qb} AND t_end >= {BASE.qe} THEN 'I' WHEN t_begin <= {BASE.qb} THEN 'II' WHEN t_end >= {BASE.qe} THEN 'III' ELSE 'IV' END AS region
        FROM postings WHERE keyword IN ({sql.listed(BASE.keywords)}) AND t_begin < {BASE.qe} AND t_end > {BASE.qb} AND score > 0)
        SELECT keyword, region, CAST(grouping(keyword, region) AS BIGINT) AS level, count(*) AS postings, CAST(sum(score) AS BIGINT) AS total FROM r GROUP BY GROUPING SETS ((keyword, region), (keyword), ())"""),
    "distinct_sketch_attribute": (distinct_sketch, f"WITH {_A} SELECT keyword, count(DISTINCT object_id) AS objects, true AS close FROM postings GROUP BY 1"),
    "common_answers_attribute": (common_answers, f"SELECT object_id FROM ({sql.durable(_A, BASE)}) INTERSECT SELECT object_id FROM ({sql.baseline(_A, BASE, 'avg')})"),
    "json_scores_events": (json_scores, "SELECT event_type, count(*) AS events, count(k) AS scored, CAST(sum(k) AS BIGINT) AS total, max(k) AS most FROM (SELECT event_type, CAST(props->>'$.k' AS BIGINT) AS k FROM events) GROUP BY 1"),
    "mean_scores_now_attribute": (mean_scores_now, f'WITH {_A}, {sql.ranked(BASE.but(qb=NOW, qe=NOW + 1))} SELECT CAST(place AS INTEGER) AS "rank", object_id, round(score / 3.0, 3) AS score FROM top'),
    "tumbling_windows_events": (windowed(None), f"SELECT {_EPOCH} // 21600 * 21600 AS start, user_id AS object_id, count(*) AS events, round(sum(value), 2) AS value FROM events WHERE ts IS NOT NULL GROUP BY 1, 2"),
    "sliding_windows_events": (windowed("3 hours"), f"""SELECT ({_EPOCH} // 10800 - i) * 10800 AS start, user_id AS object_id, count(*) AS events, round(sum(value), 2) AS value
        FROM events, (SELECT unnest([0, 1]) AS i) WHERE ts IS NOT NULL GROUP BY 1, 2"""),
    "sessions_events": (session_rows, """WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 3 HOUR THEN 0 ELSE 1 END AS fresh FROM events WHERE ts IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        i AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS island FROM e)
        SELECT CAST(floor(epoch(min(ts))) AS BIGINT) AS start, CAST(floor(epoch(max(ts))) AS BIGINT) + 10800 AS "end", user_id AS object_id, count(*) AS events FROM i GROUP BY user_id, island"""),
}
STREAMED = streamed_versions
