"""Queries of the corpus operators and the SQL that DuckDB can check them with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from durable_rank.llm import oracles, topk
from durable_rank.llm.decontaminate import op3_decontamination
from durable_rank.llm.language_model import op2_language_model
from durable_rank.llm.licenses import op7_licenses
from durable_rank.llm.packing import op6_packing
from durable_rank.llm.secrets import op5_secrets
from durable_rank.llm.simhash import op8_simhash
from durable_rank.llm.suffix_dedup import op9_suffix_dedup
from durable_rank.llm.token_counts import op4_token_counts
from durable_rank.llm.toxicity import op1_toxicity

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_toxicity": op1_toxicity,
    "op2_language_model": op2_language_model,
    "op3_decontamination": op3_decontamination,
    "op4_token_counts": op4_token_counts,
    "op5_secrets": op5_secrets,
    "op6_packing": op6_packing,
    "op7_licenses": op7_licenses,
    "op8_simhash": op8_simhash,
    "op9_suffix_dedup": op9_suffix_dedup,
    "op10_topk": topk.op10_topk,
}
SQL: dict[str, str] = {"op3_decontamination": oracles.DECONTAMINATION, "op9_suffix_dedup": oracles.REPEATS, "op10_topk": topk.SQL}
