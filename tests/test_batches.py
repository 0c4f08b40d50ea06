"""Batches of queries: floors drop no version that ranks, and windows keep few rows of a group before they are dealt out."""

import random

import pytest
from pyspark.sql import functions as F

from durable_rank.model import POSTING, DurableQuery
from durable_rank.operators import aggregate_rank, extensions, search
from durable_rank.sources import tables

QUERIES = [DurableQuery(("a", "b"), 10, 70), DurableQuery(("a",), 0, 100, k=3, r=0.2), DurableQuery(("b", "c"), 33, 38, k=1, r=1.0), DurableQuery(("c",), 90, 140, k=40, r=0.1), DurableQuery(("none",), 0, 9)]


@pytest.fixture(scope="module")
def postings(spark):
    rng, rows = random.Random(3), []
    for o in range(300):
        t = rng.randrange(40)
        while t < 120:
            e = t + rng.choice((1, 7, 40, 150))
            rows += [(w, o, o * 1000 + t, t, e, rng.randint(1, 30)) for w in "abc" if rng.random() < 0.7]
            t = e
    return spark.createDataFrame(rows, POSTING).persist()


def test_batch_is_the_single_queries(spark, postings):
    got = sorted(map(tuple, extensions.batch(postings, tables.query_table(spark, QUERIES)).collect()))
    want = [(i, r.object_id, r.durable_units) for i, q in enumerate(QUERIES) for r in search.durable_topk(postings, q, "units").collect()]
    assert got == sorted(want) and want


def test_baselines_are_the_single_rankings(spark, postings):
    got = sorted(map(tuple, extensions.batch_baselines(postings, tables.query_table(spark, QUERIES)).collect()))
    want = [(i, how, r.object_id) for i, q in enumerate(QUERIES) for how in ("min", "max", "avg") for r in aggregate_rank.interval_topk(postings, q, how).collect()]
    assert got == sorted(want) and want


def test_windows_of_a_batch_are_limited(spark, postings):
    log = tables.query_table(spark, QUERIES)
    for made in (extensions.batch(postings, log), extensions.batch_baselines(postings, log)):
        assert "WindowGroupLimit" in made.select(F.count("*")).withColumn("x", F.lit(1))._jdf.queryExecution().executedPlan().toString()
