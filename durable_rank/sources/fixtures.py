"""Versioned archives made of the given tables. Times are whole units since an epoch; scores are whole numbers.

text: documents with an imposed timeline of 360 days. attribute: line items by part, day units from 1995. activity: events by user, hour
units. conversation: turns. expert: text scores rolled up to the documents' source. host: pages by host. customer: orders by customer.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from durable_rank.functions.scoring import cosine_of
from durable_rank.operators.index import POSTING_COLUMNS, counted_words, rollup_score, text_postings, tokens
from durable_rank.sources.tables import written

TEXT_DAYS, ATTRIBUTE_DAYS, HOURS, TURNS = 360, 2500, 720, 8


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_versions(spark: SparkSession, sf_dir: str, lang: str | None = None) -> DataFrame:
    docs = table(spark, sf_dir, "documents").where("doc_id is not null")
    docs = docs.where(F.col("lang") == lang) if lang else docs
    return timeline(docs, "text", "source")


def timeline(docs: DataFrame, *kept: str) -> DataFrame:
    v = docs.select(F.expr("doc_id div 8").alias("object_id"), F.col("doc_id").alias("version_id"), F.expr("(doc_id % 8) * 45 + (doc_id * 17) % 45").alias("t_begin"), *kept)
    after = F.coalesce(F.lead("t_begin").over(Window.partitionBy("object_id").orderBy("t_begin")), F.lit(TEXT_DAYS))
    end = F.when(F.col("version_id") % 11 == 0, F.least(after, F.col("t_begin") + 20)).otherwise(after)
    return v.withColumn("t_end", end.cast("bigint"))


def text_archive(spark: SparkSession, sf_dir: str, model: str = "bm25", keywords: list[str] | None = None, **options) -> DataFrame:
    return text_postings(text_versions(spark, sf_dir), model, keywords=keywords, **options)


def counted_archive(spark: SparkSession, sf_dir: str, keywords: list[str]) -> DataFrame:
    """text_archive where the text is read once and its words are counted before anything moves; for archives of many keywords over much text."""
    docs = table(spark, sf_dir, "documents").where("doc_id is not null")
    bags = written(counted_words(docs, "doc_id", "text", keywords), "bags")
    return text_postings(timeline(bags, "dl", "words"), keywords=keywords)


def unpivot_scores(rows: DataFrame, scores: dict) -> DataFrame:
    """Postings of rows (object_id, version_id, t_begin, t_end) for keyword -> score column."""
    made = F.array(*(F.struct(F.lit(w).alias("keyword"), s.cast("bigint").alias("score")) for w, s in scores.items()))
    return rows.select("object_id", "version_id", "t_begin", "t_end", F.explode(made).alias("x")).where("x.score > 0").select("x.keyword", "object_id", "version_id", "t_begin", "t_end", "x.score")


def attribute_archive(spark: SparkSession, sf_dir: str, growth: bool = False) -> DataFrame:
    items = table(spark, sf_dir, "lineitem").withColumn("t_begin", F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("bigint")).where(F.col("t_begin") < ATTRIBUTE_DAYS)
    if growth:  # early years thinned, as an archive that grows
        items = items.where("l_orderkey % 4 <= greatest(year(l_shipdate) - 1996, 0)")
    # dealt out by object once: days of an object and their successors then meet without another shuffle
    items = items.withColumnRenamed("l_partkey", "object_id").select("object_id", "t_begin", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_linenumber").repartition("object_id")
    v = items.groupBy("object_id", "t_begin").agg(*(F.max(c).alias(c) for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_linenumber")))
    end = F.coalesce(F.lead("t_begin").over(Window.partitionBy("object_id").orderBy("t_begin")), F.lit(ATTRIBUTE_DAYS)).cast("bigint")
    v = v.withColumns({"version_id": F.col("object_id") * 10000 + F.col("t_begin"), "t_end": end})
    return unpivot_scores(v, {
        "quantity": 2 * F.round(F.col("l_quantity") * 100), "price": F.floor(F.round("l_extendedprice") / 10),
        "discount": 10 * F.round(F.col("l_discount") * 10000), "tax": 12 * F.round(F.col("l_tax") * 10000), "line": 1400 * F.col("l_linenumber"),
    })


EVENTS = ("click", "error", "purchase", "signup", "view")


def activity_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The latest value of each event type, carried forward over a user's later versions."""
    hour = F.floor((F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / 3600).cast("bigint")
    rows = table(spark, sf_dir, "events").where("user_id is not null").select(F.col("user_id").alias("object_id"), hour.alias("t_begin"), "event_type", "event_id", F.round(F.col("value") * 100).cast("bigint").alias("s"))
    v = rows.groupBy("object_id", "t_begin").agg(*(F.max_by(F.when(F.col("event_type") == e, F.col("s")), F.when(F.col("event_type") == e, F.col("event_id"))).alias(e) for e in EVENTS))
    w = Window.partitionBy("object_id").orderBy("t_begin")
    end = F.coalesce(F.lead("t_begin").over(w), F.lit(HOURS)).cast("bigint")
    v = v.select("object_id", (F.col("object_id") * 1000 + F.col("t_begin")).alias("version_id"), "t_begin", end.alias("t_end"), *(F.last(e, ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias(e) for e in EVENTS))
    return unpivot_scores(v, {e: F.coalesce(F.col(e), F.lit(0)) for e in EVENTS})


def conversation_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("object_id"), (F.col("conv_id") * TURNS * 4 + F.col("turn")).alias("version_id"), F.col("turn").alias("t_begin"), (F.col("turn") + 1).alias("t_end"), "text")
    return text_postings(v)


def expert_archive(spark: SparkSession, sf_dir: str, keywords: list[str]) -> DataFrame:
    """Sources ranked by the sum of their valid documents' scores."""
    v = text_versions(spark, sf_dir)
    number = F.regexp_extract("source", "([0-9]+)$", 1).cast("bigint")
    named = text_postings(v, keywords=keywords).join(v.select("version_id", number.alias("author")), "version_id")
    return rollup_score(named, "author")


def host_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts as objects, pages in order as versions; hosts are numbered by a hash of their name (kept positive)."""
    bare = F.regexp_replace(F.regexp_replace("html", "(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>", " "), "<[^>]*>", " ")
    pages = table(spark, sf_dir, "pages").select(F.conv(F.substring(F.md5(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)), 1, 12), 16, 10).cast("bigint").alias("object_id"), F.col("page_id").alias("t_begin"), bare.alias("text"))
    end = F.lead("t_begin").over(Window.partitionBy("object_id").orderBy("t_begin"))
    horizon = pages.agg((F.max("t_begin") + 1).alias("horizon"))
    v = pages.withColumn("after", end).join(F.broadcast(horizon)).select("object_id", F.col("t_begin").alias("version_id"), "t_begin", F.coalesce("after", "horizon").alias("t_end"), "text")
    return text_postings(v)


PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")


def customer_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("bigint")
    rows = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("object_id"), day.alias("t_begin"), "o_orderpriority", "o_orderkey", F.round("o_totalprice").cast("bigint").alias("s"))
    pick = lambda p: F.col("o_orderpriority") == p
    v = rows.groupBy("object_id", "t_begin").agg(*(F.max_by(F.when(pick(p), F.col("s")), F.when(pick(p), F.col("o_orderkey"))).alias(p[:1]) for p in PRIORITIES))
    w = Window.partitionBy("object_id").orderBy("t_begin")
    end = F.coalesce(F.lead("t_begin").over(w), F.lit(ATTRIBUTE_DAYS)).cast("bigint")
    v = v.select("object_id", (F.col("object_id") * 10000 + F.col("t_begin")).alias("version_id"), "t_begin", end.alias("t_end"), *(F.last(p[:1], ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias(p[:1]) for p in PRIORITIES)).where("t_end > t_begin")
    return unpivot_scores(v, {p: F.coalesce(F.col(p[:1]), F.lit(0)) for p in PRIORITIES})


def similarity_archive(spark: SparkSession, sf_dir: str, like: int = 0) -> DataFrame:
    """One keyword whose score is the cosine to vector `like`; objects are labels, time is the order of vec_id within a label."""
    e = table(spark, sf_dir, "embeddings").where("vec_id is not null")
    q = e.where(F.col("vec_id") == like).select(F.col("embedding").alias("q")).limit(1)  # one row
    s = e.join(F.broadcast(q)).select(F.col("label").cast("bigint").alias("object_id"), F.col("vec_id").alias("version_id"), F.col("vec_id").alias("t_begin"), F.round(F.greatest(cosine_of(F.col("embedding"), F.col("q")), F.lit(0.0)) * 1_000_000).cast("bigint").alias("score"))
    end = F.coalesce(F.lead("t_begin").over(Window.partitionBy("object_id").orderBy("t_begin")), F.col("t_begin") + 1)
    return s.withColumns({"t_end": end, "keyword": F.lit("similar")}).where("score > 0").select(POSTING_COLUMNS)


def query_pool(s: SparkSession, d: str) -> DataFrame:
    """Pairs of neighbouring words of benchmark items, numbered by item: query_id, keywords."""
    words = table(s, d, "benchmark").where("item_id is not null").select("item_id", F.array_sort(F.array_distinct(tokens(F.col("text")))).alias("w")).where(F.size("w") >= 2)
    return words.select(F.col("item_id").alias("query_id"), F.slice("w", 1, 2).alias("keywords"))
