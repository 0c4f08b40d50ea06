"""The interval join over whole tables against all pairs."""

import numpy as np

from durable_rank.plans.catalogue import QUERIES
from durable_rank.sources import fixtures


def test_all_versions_of_all_parts_and_customers(spark, sf):
    read = lambda df, word: np.array([tuple(r) for r in df.where(f"keyword = '{word}'").select("object_id", "t_begin", "t_end").collect()])
    parts, customers = read(fixtures.attribute_archive(spark, sf), "price"), read(fixtures.customer_archive(spark, sf), "1-URGENT")
    want: dict = {}
    for part, a, b in parts.tolist():
        shared = np.minimum(b, customers[:, 2]) - np.maximum(a, customers[:, 1])
        shared = shared[(shared > 0) & (a < b)]
        n, units = want.get(part, (0, 0))
        want[part] = (n + len(shared), units + int(shared.sum()))
    got = {r.part: (r.pairs, r.units) for r in QUERIES["interval_join_versions"](spark, sf).collect()}
    assert got == {k: v for k, v in want.items() if v[0]}
    assert any(p % 50 for p in got)


def test_interval_join_is_the_theta_join(spark):
    import random

    import pytest
    from pyspark.sql import functions as F

    from durable_rank.operators import joins

    rng = random.Random(4)
    spans = lambda n: [(i, (a := rng.randint(-50, 300)), a + rng.randint(1, 90)) for i in range(n)]
    left, right = spark.createDataFrame(spans(120), "part long, a long, b long"), spark.createDataFrame(spans(80), "customer long, c long, d long")
    want = sorted((r.part, r.customer) for r in joins.theta_overlap(left, right).collect())
    assert sorted((r.part, r.customer) for r in joins.interval_join(left, right, 40).collect()) == want
    with pytest.raises(ValueError):
        joins.theta_overlap(left, right, 10)
    assert left.agg(F.count("*")).first()[0] == 120


def test_totals_of_overlaps_without_pairs(spark):
    """Counts and shared time are those of the pairs; no plan of them has a join whose rows are pairs."""
    import random

    from pyspark.sql import functions as F

    from durable_rank.operators import joins

    rng = random.Random(9)
    spans = lambda n: [(i % 17, (a := rng.randint(-50, 60)), a + rng.randint(-3, 30)) for i in range(n)]
    left, right = spark.createDataFrame(spans(200), "part long, a long, b long"), spark.createDataFrame(spans(150), "customer long, c long, d long")
    pairs = joins.interval_join(left, right, 20).groupBy("part").agg(F.count("*").alias("pairs"), F.sum(F.least("b", "d") - F.greatest("a", "c")).alias("units"))
    got = joins.overlap_totals(left, right, "part")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, pairs.collect())) and got.columns == pairs.columns
    assert joins.overlap_totals(left, right.limit(0), "part").count() == 0
    plan = QUERIES["interval_join_versions"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "customer" not in plan
