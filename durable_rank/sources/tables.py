"""Reading archives and query logs with stated schemas; writing indexes, results and traces; the shared folder for written steps."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.model import POSTING, DurableQuery

QUERIES = "query_id bigint, keywords array<string>, qb bigint, qe bigint, k int, r double"
VERSION = "object_id bigint, version_id bigint, t_begin bigint, t_end bigint, text string"


def shared_dir(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; a fresh one where it is unset, as in tests."""
    sc = spark.sparkContext
    place = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not place:
        place = "file://" + tempfile.mkdtemp(prefix="durable_rank_")
        sc.setCheckpointDir(place)
    return place.rstrip("/")


def gone_at_exit(spark: SparkSession, path: str) -> None:
    """Lets the file system remove a written step when the driver ends."""
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)


def written(df: DataFrame, name: str) -> DataFrame:
    """A step's rows as a table in the shared folder: lineage ends there, and lost executors don't repeat it."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    gone_at_exit(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_versions(spark: SparkSession, path: str, kind: str = "json", schema: str = VERSION) -> DataFrame:
    """Versions from json, csv (with header) or parquet files; 'text' takes one version a line, numbered by nothing but its place in time."""
    if kind == "text":
        lines = spark.read.text(path)
        return lines.select(F.xxhash64("value").alias("object_id"), F.xxhash64("value").alias("version_id"), F.lit(0).cast("bigint").alias("t_begin"), F.lit(None).cast("bigint").alias("t_end"), F.col("value").alias("text"))
    reader = spark.read.schema(schema)
    return {"json": reader.json, "csv": lambda p: reader.option("header", True).csv(p), "parquet": reader.parquet}[kind](path)


def read_postings(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(POSTING + ", kw_bucket int").parquet(path)


def write_postings(postings: DataFrame, path: str, buckets: int = 64) -> None:
    """Partitioned by hash of the keyword; inside, sorted by keyword and score so that row groups prune on both."""
    p = postings.withColumn("kw_bucket", F.pmod(F.xxhash64("keyword"), F.lit(buckets)).cast("int"))
    p.repartition("kw_bucket", F.floor(F.log2(F.col("score") + 1))).sortWithinPartitions("kw_bucket", "keyword", F.desc("score")).write.partitionBy("kw_bucket").mode("overwrite").parquet(path)


def save_bucketed(postings: DataFrame, name: str, buckets: int = 64) -> DataFrame:
    """The postings as a table of the warehouse, bucketed and sorted by keyword: joins and sums by keyword on it need no shuffle."""
    postings.write.bucketBy(buckets, "keyword").sortBy("keyword", "score").mode("overwrite").format("parquet").saveAsTable(name)
    return postings.sparkSession.table(name)


def write_results(rows: DataFrame, path: str, kind: str = "parquet") -> None:
    """Answers or traces as parquet, json, or csv with a header."""
    writer = rows.write.mode("overwrite")
    {"parquet": writer.parquet, "json": writer.json, "csv": writer.option("header", True).csv}[kind](path)


def keyword_postings(spark: SparkSession, path: str, q: DurableQuery, buckets: int = 64) -> DataFrame:
    """Only the partitions that the query's keywords hash to."""
    marks = [r[0] for r in spark.createDataFrame([(w,) for w in q.keywords], "w string").select(F.pmod(F.xxhash64("w"), F.lit(buckets)).cast("int")).distinct().collect()]
    return read_postings(spark, path).where(F.col("kw_bucket").isin(*marks) & F.col("keyword").isin(*q.keywords)).drop("kw_bucket")


def query_table(spark: SparkSession, queries: list[DurableQuery]) -> DataFrame:
    return spark.createDataFrame([(i, list(q.keywords), q.qb, q.qe, q.k, q.r) for i, q in enumerate(queries)], QUERIES)


def queries_of(table: DataFrame) -> list[tuple[int, DurableQuery]]:
    """A stated log of queries; it is read to the driver, so keep it to what one session runs."""
    return [(r.query_id, DurableQuery(tuple(r.keywords), r.qb, r.qe, r.k, r.r)) for r in table.orderBy("query_id").toLocalIterator()]
