import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from durable_rank.llm.topk import QUERY_LEAF, Search, cover_tree, exact_products, merge_points, op10_topk, top_k, whole_components


def brute(rows, is_query, k):
    """rows: (id, vector of whole numbers)."""
    out = []
    for q, x in rows:
        if is_query(q):
            all_ = sorted((-sum(int(a) * int(b) for a, b in zip(x, y, strict=True)), v) for v, y in rows if v != q and len(y) == len(x))
            out += [(q, i + 1, v, -s) for i, (s, v) in enumerate(all_[:k])]
    return sorted(out)


def clustered(seed, n=6000, d=16, k=60, width=0.02):
    rng = np.random.default_rng(seed)
    return np.floor(1024 * (rng.normal(size=(k, d))[rng.integers(0, k, n)] + rng.normal(scale=width, size=(n, d))))


@pytest.mark.parametrize("x", [np.random.default_rng(1).normal(size=(900, 5)), clustered(4), np.zeros((200, 3)), np.arange(700.0)[:, None] ** 3])
def test_tree_covers_and_separates(x):
    stack, leaves, inner = [cover_tree(x, 10)], [], 0
    while stack:
        n = stack.pop()
        assert np.sqrt(((x[n.rows] - n.centre) ** 2).sum(1)).max() <= n.radius * (1 + 1e-12)
        if n.children:
            inner += 1
            assert sorted(i for c in n.children for i in c.rows) == sorted(n.rows) and (n.children[0].centre == n.centre).all()
            assert all(c.radius <= n.radius / 2 for c in n.children)
            centres = np.array([c.centre for c in n.children])
            gaps = np.sqrt(((centres[:, None] - centres[None]) ** 2).sum(-1))[~np.eye(len(centres), dtype=bool)]
            assert gaps.min() > n.radius / 2
        stack += n.children
        leaves += [] if n.children else n.rows.tolist()
    assert sorted(leaves) == list(range(len(x))) and (inner > 3 or not x.any())


def searched(x, ids):
    points, names = merge_points(ids, x, 10)
    q = ids[::50]
    s = Search(x[::50], q, cover_tree(x[::50], QUERY_LEAF), points, names, cover_tree(points), 10)
    return s, {i: sorted((-a, -v) for a, v in b) for i, b in zip(q.tolist(), s.run(), strict=True)}


@pytest.mark.parametrize("seed", range(4))
def test_bounds_prune_clustered_vectors(seed):
    """Most products are never made, and what is found is the whole truth."""
    x = clustered(seed)
    ids = np.arange(len(x)) * 3
    s, got = searched(x, ids)
    for i, q in enumerate(range(0, len(x), 50)):
        score = x @ x[q]
        want = sorted((-int(score[j]), int(ids[j])) for j in range(len(x)) if j != q)[:10]
        assert got[int(ids[q])] == want, i
    assert s.products < 0.2 * len(x) * len(s.q), s.products / (len(x) * len(s.q))


@pytest.mark.parametrize("block", [3, 4096])
def test_against_brute_force(spark, block):
    rng = np.random.default_rng(2)
    rows = [(i, rng.normal(size=6).round(3).tolist()) for i in range(400)]
    rows += [(1000 + i, rows[7][1]) for i in range(60)] + [(2000 + i, [0.0] * 6) for i in range(30)] + [(3000 + i, [0.5, 0.25 * i]) for i in range(20)]
    rows += [(4000, None), (4001, []), (4010, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (4020, [math.nan] * 6), (4030, [math.inf] * 6), (None, [0.1] * 6)]
    df = spark.createDataFrame([(i, v, "x") for i, v in rows], "vec_id long, embedding array<double>, score string").repartition(3)
    table = df.select("vec_id", whole_components().alias("whole")).where("vec_id is not null and whole is not null")
    got = sorted(tuple(r) for r in top_k(table, table.where("vec_id % 50 = 0"), 10, block=block).select("query_id", "rank", "vec_id", "score").collect())
    good = [(i, [math.floor(1024 * x) for x in v]) for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)]
    assert got == brute(good, lambda i: i % 50 == 0, 10)
    assert top_k(table.limit(0), table.limit(0)).count() == 0


def test_repeated_rows_and_ids(spark):
    rows = [(1, [1.0, 2.0])] * 5 + [(1, [0.0, 9.0])] + [(i, [float(i), 1.0]) for i in range(2, 9)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").select("vec_id", whole_components().alias("whole"))
    got = [(r.query_id, r.vec_id, r.score) for r in top_k(df, df.where("vec_id in (1, 4)"), 3, per_shard=4).orderBy("query_id", "rank").collect()]
    one = 1024 * 1024
    assert [g[:2] for g in got if g[0] == 4] == [(4, 8), (4, 7), (4, 6)]
    assert [g for g in got if g[0] == 1] == [(1, 2, 9 * one), (1, 3, 9 * one), (1, 4, 9 * one)]


def test_large_components():
    a = np.array([[2.0**40, 1.0], [3.0, -(2.0**45)]])
    assert exact_products(a, a)[0, 0] == 2**80 + 1


def test_huge_components_do_not_crash(spark):
    df = spark.createDataFrame([(0, [1e30, 2.0]), (1, [1e30, 1.0]), (2, [-1e30, 0.0]), (3, [1e308, 1.0])], "vec_id long, embedding array<double>")
    table = df.select("vec_id", whole_components().alias("whole")).where("whole is not null")
    rows = top_k(table, table.where("vec_id = 0"), 3).orderBy("rank").collect()
    assert [(r.vec_id, r.score) for r in rows] == [(1, 2**63 - 1), (2, -(2**63))]


def test_table(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", F.col("embedding").cast("array<double>")).collect()
    good = [(r[0], [math.floor(1024 * x) for x in r[1]]) for r in rows]
    got = sorted(tuple(r) for r in op10_topk(spark, sf).select("query_id", "rank", "vec_id", "score").collect())
    assert got == brute(good, lambda i: i % 100 == 0, 10)
