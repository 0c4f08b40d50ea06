"""Posting tables: tokens to scores, version compression, roll-up to parents, and blocks by score."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from durable_rank.functions import scoring

STRIP = 256  # texts whose words are held at once
POSTING_COLUMNS = ["keyword", "object_id", "version_id", "t_begin", "t_end", "score"]


def tokens(text: Column, pattern: str = "[a-z]+") -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(pattern), F.lit(0))


def counted_words(texts: DataFrame, key: str, text: str, keywords: list[str]) -> DataFrame:
    """key; dl, the number of a text's words; and words, those of the keywords with how often they occur (tf), in place of the text. As tokens finds them, but counted in the pass that does."""
    wanted = sorted(set(keywords))
    letters = bytes(c if 97 <= c <= 122 else 32 for c in range(256))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, STRIP):
                rows = batch.slice(at, STRIP)
                texts = pa.array([(x or b"").translate(letters) for x in rows.column(1).to_pylist()], pa.large_binary()).cast(pa.large_string())
                lists = pc.ascii_split_whitespace(texts)
                words, row = lists.flatten(), pc.list_parent_indices(lists).to_numpy()
                real = pc.binary_length(words).to_numpy() > 0  # a text's ends leave empty ones
                code = pc.fill_null(pc.index_in(words, pa.array(wanted, pa.large_string())), -1).to_numpy()
                held = code >= 0
                pairs, tf = np.unique(row[held] * len(wanted) + code[held], return_counts=True)
                ends = np.searchsorted(pairs, np.arange(rows.num_rows + 1) * len(wanted))
                found = pa.StructArray.from_arrays([pa.array(wanted, pa.string()).take(pa.array(pairs % max(1, len(wanted)))), pa.array(tf, pa.int64())], ["keyword", "tf"])
                dl = np.bincount(row[real], minlength=rows.num_rows)
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(dl, pa.int32()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), found)], [key, "dl", "words"])

    return texts.select(key, F.lower(text).cast("binary").alias("text")).mapInArrow(counted, f"{key} {texts.schema[key].dataType.simpleString()}, dl int, words array<struct<keyword: string, tf: bigint>>")


def text_postings(versions: DataFrame, model: str = "bm25", text: str = "text", keywords: list[str] | None = None, **options) -> DataFrame:
    """versions (object_id, version_id, t_begin, t_end, text, or dl and words as counted) -> postings.

    Lengths and frequencies are counted in one pass; document frequencies join back on the keyword. With keywords, only those get
    postings, while lengths and the number of versions still cover all text.
    """
    own = ["object_id", "version_id", "t_begin", "t_end"]
    if counted := "words" in versions.columns:
        v = versions.select(*own, "dl", "words").where("dl > 0")
    else:
        v = versions.select(*own, tokens(F.col(text)).alias("words")).withColumn("dl", F.size("words")).where("dl > 0")
    totals = v.agg(F.count("*").alias("n"), F.sum("dl").alias("total"))
    if counted:
        tf = v.select(*own, "dl", F.inline("words")).groupBy(*own, "dl", "keyword").agg(F.sum("tf").alias("tf"))
    else:
        words = F.col("words") if keywords is None else F.filter("words", lambda w: w.isin(*keywords))
        tf = v.select(*own, "dl", F.explode(words).alias("keyword")).groupBy(*own, "dl", "keyword").agg(F.count("*").alias("tf"))
    df = tf.groupBy("keyword").agg(F.count("*").alias("df"), F.sum("tf").alias("cf"))
    rows = tf.join(df, "keyword").join(F.broadcast(totals))  # totals is one row
    c = F.col
    avgdl = c("total") / c("n")
    score = {
        "bm25": lambda: scoring.bm25(c("tf"), c("dl"), avgdl, c("df"), c("n"), **options),
        "pivoted": lambda: scoring.pivoted(c("tf"), c("dl"), avgdl, c("df"), c("n"), **options),
        "tfidf": lambda: scoring.tfidf(c("tf"), c("df"), c("n"), **options),
        "lm": lambda: scoring.lm_dirichlet(c("tf"), c("cf"), c("total"), **options),
    }[model]()
    return rows.withColumn("score", scoring.fixed(score)).where("score > 0").select(POSTING_COLUMNS)


def coalesce_versions(postings: DataFrame, eps: int = 0) -> DataFrame:
    """Merges an object's consecutive touching postings of a keyword whose scores differ by at most eps from the previous; the first's score and id stay."""
    w = Window.partitionBy("keyword", "object_id").orderBy("t_begin")
    near = (F.lag("t_end").over(w) == F.col("t_begin")) & (F.abs(F.lag("score").over(w) - F.col("score")) <= eps)
    marked = postings.withColumn("new", F.when(near, 0).otherwise(1)).withColumn("run", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return marked.groupBy("keyword", "object_id", "run").agg(F.min("version_id").alias("version_id"), F.min("t_begin").alias("t_begin"), F.max("t_end").alias("t_end"), F.min_by("score", "t_begin").alias("score")).select(POSTING_COLUMNS)


def rollup_score(children: DataFrame, parent: str) -> DataFrame:
    """Postings of children (with a parent column) to disjoint postings of parents: the sum of the children valid at each moment.

    Each end point changes a parent's score by a child's; the running sum between end points is the score.
    """
    p = F.col(parent).alias("object_id")
    changes = children.select("keyword", p, F.col("t_begin").alias("t"), F.col("score").alias("d")).unionByName(children.select("keyword", p, F.col("t_end").alias("t"), (-F.col("score")).alias("d")))
    steps = changes.groupBy("keyword", "object_id", "t").agg(F.sum("d").alias("d"))
    w = Window.partitionBy("keyword", "object_id").orderBy("t")
    runs = steps.select("keyword", "object_id", F.col("t").alias("t_begin"), F.lead("t").over(w).alias("t_end"), F.sum("d").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("score"))
    # a parent's pieces must be alike for all keywords: cut every keyword's runs at all of its end points
    grid = steps.select("object_id", "t").distinct().withColumn("e", F.lead("t").over(Window.partitionBy("object_id").orderBy("t"))).where("e is not null")
    cut = runs.where("t_end is not null and score > 0").join(grid, "object_id").where("t >= t_begin and e <= t_end")
    return cut.select("keyword", "object_id", F.col("t").alias("version_id"), F.col("t").alias("t_begin"), F.col("e").alias("t_end"), "score")


def with_blocks(postings: DataFrame, size: int = 256, ranges: int = 64) -> DataFrame:
    """Adds the block (score rank div size) of every posting within its keyword.

    Ranks are made of the number of postings in all higher ranges of scores, quantiles of the keyword, and the place within the own one, so that no window spans a
    whole keyword unless all its scores are equal.
    """
    cuts = postings.groupBy("keyword").agg(F.array_distinct(F.percentile_approx("score", [i / ranges for i in range(1, ranges)], 10_000)).alias("cuts"))
    ranged = postings.join(cuts, "keyword").withColumn("range", F.size(F.filter("cuts", lambda c: c > F.col("score")))).drop("cuts")
    before = ranged.groupBy("keyword", "range").agg(F.count("*").alias("n")).withColumn("before", F.sum("n").over(Window.partitionBy("keyword").orderBy("range")) - F.col("n")).drop("n")
    place = F.row_number().over(Window.partitionBy("keyword", "range").orderBy(F.desc("score"), "object_id", "version_id"))
    rows = ranged.withColumn("place", place).join(before, ["keyword", "range"])
    return rows.withColumn("block", F.floor((F.col("before") + F.col("place") - 1) / size).cast("int")).drop("range", "place", "before")


def block_metadata(blocked: DataFrame) -> DataFrame:
    return blocked.groupBy("keyword", "block").agg(F.count("*").alias("n"), F.max("score").alias("s_max"), F.min("score").alias("s_min"), F.min("t_begin").alias("tb_min"), F.max("t_begin").alias("tb_max"), F.min("t_end").alias("te_min"), F.max("t_end").alias("te_max"))
