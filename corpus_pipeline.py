"""Cleaning and packing of a document table in stages; each stage works on what its predecessor kept.

Toxic documents go; of each group of near copies the document with the smallest id stays; documents that hold a benchmark window
go; secrets are replaced in the text; what is left is packed into sequences. Null texts are clean, have no words, and pack as
their closing id; an empty table stays empty.
"""

from __future__ import annotations

from durable_rank import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm import decontaminate, packing, secrets, simhash, toxicity

MARK = "[secret]"


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    return toxicity.score(docs, toxicity.fit(docs, labels), docs.columns).where("__predicted = 0").select(docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without id stay unless they are copies of a row with one; rows repeated under one id stay once.

    The kept ids grow with the table, so they are never broadcast, whatever their size.
    """
    found = simhash.near_duplicates(docs.select("doc_id", "text"))
    first = simhash.written(found.where("doc_id <=> component_id").groupBy("doc_id").count(), "first")
    kept = docs.join(first.select("doc_id").withColumnRenamed("doc_id", "__id").hint("merge"), F.col("doc_id").eqNullSafe(F.col("__id")), "left_semi")
    if first.where("doc_id is not null and count > 1").limit(1).count():
        named, bare = kept.where("doc_id is not null"), kept.where("doc_id is null")
        kept = named.dropDuplicates(["doc_id"]).union(bare)
    return kept.select(docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return decontaminate.decontaminate(docs, items, keep=docs.columns).where("not __contaminated").select(docs.columns)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.scan(docs, redact=MARK)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("toxicity", drop_toxic), ("near copies", drop_near_copies), ("benchmark decontamination", drop_contaminated), ("secret scan", mask_secrets), ("packing", pack)]

#: The stages hold trained models and tokenizers, which SQL can't express; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = simhash.written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
