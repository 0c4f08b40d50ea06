"""Exact top-k inner-product search with two cover trees.

Candidates are dealt to shards by hash, queries to blocks; each shard and each block gets one cover tree, built once and written. A node's children are a net
of its points: each is within half the node's radius of a child, and children are more than that apart. Where that would take too many children, as it
does for vectors with no structure at that scale, the points stay in one leaf, which is scored in blocks.

Blocks meet shards by an equality join on the shard's number. Pairs of nodes are visited best bound first; for centres q and p and covering radii s and t, no
pair below has a larger product than q.p + s|p| + t|q| + st. A pair is pruned when that is below the worst kth score of the query group; in a query leaf,
each query goes on only where its own bound reaches its own kth score. Leaves are scored exactly. Each meeting returns at most k rows for each query, which one ranking by
query merges. Equal vectors are one point with its smallest ids.

Cases: vectors that are null, empty or hold null or non-finite components take no part; only vectors of the query's own length are
its candidates; vectors without id take no part; equal scores go to the smaller id; a row repeated whole counts once, rows of one id with different vectors
each count as candidates, and each query id is searched once, with the least of its vectors, compared component by component. Scores stay exact: products use doubles while
every sum stays below 2^53, and whole numbers of any size else; a score beyond a long's range is returned as its end.
"""

from __future__ import annotations

import heapq
import pickle
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from durable_rank.llm.common import written

SCALE = 1024
LEAF = 64
QUERY_LEAF = 32
MOST_CHILDREN = 512
AT_ONCE = 1 << 20  # products made in one go
PAIRS = "query_id long, vec_id long, score long"


def whole_components(vector: Column | str = "embedding") -> Column:
    """floor(1024 x) of each component, x as double; null where the vector takes no part."""
    v = F.col(vector) if isinstance(vector, str) else vector
    scaled = lambda x: x.cast("double") * SCALE
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(scaled(x)) < float("inf"))) & (F.size(v) > 0)
    # beyond 2^52 doubles are whole, and floor() would not fit a long
    return F.when(good, F.transform(v, lambda x: F.when(F.abs(scaled(x)) < 2.0**52, F.floor(scaled(x)).cast("double")).otherwise(scaled(x))))


@dataclass
class Node:
    """centre, covering radius of all points below, numbers of the points of a leaf, or children; largest norm below."""

    centre: np.ndarray
    radius: float
    rows: np.ndarray
    children: list[Node] = field(default_factory=list)


def net(own: np.ndarray, away: np.ndarray, apart: float, most: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray] | None:
    """Centres more than `apart` from each other, farthest first, until all points are within that of one: centres, each point's nearest and its distance.

    away: distances from the first centre. None where more than `most` would be needed.
    """
    near, owner, centres = away.copy(), np.zeros(len(own), np.int64), [None]
    while near.max() > apart:
        if len(centres) == most:
            return None
        c = own[int(np.argmax(near))]
        d = np.sqrt(((own - c) ** 2).sum(1))
        closer = d < near
        near[closer], owner[closer] = d[closer], len(centres)
        centres.append(c)
    return centres, owner, near


def cover_tree(points: np.ndarray, leaf: int = LEAF, most: int = MOST_CHILDREN) -> Node:
    """Every node's children cover its points within half its radius and are more than that apart; the first has the node's own centre."""

    def grow(rows: np.ndarray, centre: np.ndarray, away: np.ndarray) -> Node:
        node = Node(centre, float(away.max()), rows)
        if len(rows) <= leaf or node.radius == 0 or not np.isfinite(node.radius):
            return node
        own, half = points[rows], node.radius / 2
        some = slice(None, None, max(1, len(rows) // (4 * most)))  # a part of the points that needs too many centres says so at less cost
        if len(rows) > 8 * most and net(own[some], away[some], half, most) is None or (found := net(own, away, half, most)) is None:
            return node
        centres, owner, near = found
        for i, c in enumerate(centres):
            mine = owner == i
            if mine.any():
                node.children.append(grow(rows[mine], centre if i == 0 else c, near[mine]))
        return node

    with np.errstate(over="ignore", invalid="ignore"):
        away = np.sqrt(((points - points[0]) ** 2).sum(1))
        return grow(np.arange(len(points)), points[0], np.nan_to_num(away, nan=np.inf))


def exact_products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Inner products of whole-numbered vectors, exact."""
    top = float(np.abs(a).max(initial=0)) * float(np.abs(b).max(initial=0)) * a.shape[1]
    if top < 2**53:
        return (a @ b.T).astype(np.int64)
    return np.array([[sum(int(x) * int(y) for x, y in zip(u, v, strict=True)) for v in b] for u in a], object).reshape(len(a), len(b))


class Search:
    """k best of one candidate tree for each query of a query tree."""

    def __init__(self, queries: np.ndarray, query_ids: np.ndarray, query_tree: Node, points: np.ndarray, ids: list[list[int]], tree: Node, k: int):
        self.q, self.qid, self.p, self.ids, self.k = queries, query_ids, points, ids, k
        self.query_tree, self.tree = query_tree, tree
        self.norm = np.linalg.norm(queries, axis=1)
        self.best: list[list[tuple[int, int]]] = [[] for _ in range(len(queries))]  # heaps of (score, -vec_id)
        self.kth = np.full(len(queries), -np.inf)
        self.products = 0

    def run(self) -> list[list[tuple[int, int]]]:
        heap: list = []
        turn = 0

        def push(bound: float, a: Node, rows: np.ndarray, b: Node) -> None:
            nonlocal turn
            turn += 1
            heapq.heappush(heap, (-bound, turn, a, rows, b))

        with np.errstate(over="ignore", invalid="ignore"):
            push(np.inf, self.query_tree, self.query_tree.rows, self.tree)
            while heap:
                bound, _, a, rows, b = heapq.heappop(heap)
                rows = rows if a.children else rows[-bound >= self.kth[rows]]
                if not len(rows) or -bound < self.kth[rows].min():
                    continue
                if a.children and (not b.children or a.radius > b.radius):
                    for x in a.children:
                        if (ub := self.upper(x, b)) >= self.kth[x.rows].min():
                            push(ub, x, x.rows, b)
                elif a.children:
                    for y in b.children:
                        if (ub := self.upper(a, y)) >= self.kth[rows].min():
                            push(ub, a, rows, y)
                elif b.children:
                    ub = self.q[rows] @ np.array([y.centre for y in b.children]).T + self.norm[rows][:, None] * np.array([y.radius for y in b.children])
                    ub = roomy(ub)
                    for j, y in enumerate(b.children):
                        if (reach := ub[:, j] >= self.kth[rows]).any():
                            push(float(ub[reach, j].max()), a, rows[reach], y)
                else:
                    for at in range(0, len(rows), step := max(1, AT_ONCE // len(b.rows))):
                        self.leaf(rows[at : at + step], b.rows)
        return self.best

    def upper(self, a: Node, b: Node) -> float:
        return float(roomy(np.float64(a.centre @ b.centre) + a.radius * np.linalg.norm(b.centre) + b.radius * np.linalg.norm(a.centre) + a.radius * b.radius))

    def leaf(self, qs: np.ndarray, ps: np.ndarray) -> None:
        made = exact_products(self.q[qs], self.p[ps])
        self.products += made.size
        ids, k = self.ids, self.k
        # only what reaches a query's kth score, and the kth of this leaf, can be among its best; k + 1, as one may be its own
        least = self.kth[qs]
        if made.shape[1] > k + 1:
            least = np.maximum(least, np.partition(made, made.shape[1] - k - 1, axis=1)[:, made.shape[1] - k - 1])
        rows, cols = np.nonzero(made >= least[:, None])
        for i, j, s in zip(qs[rows].tolist(), ps[cols].tolist(), made[rows, cols].tolist(), strict=True):
            best, own = self.best[i], self.qid[i]
            for v in ids[j]:
                if v == own:
                    continue
                item = (s, -v)
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)
                else:
                    break  # ids of a point are in order
        for i in qs.tolist():
            if len(self.best[i]) == k:
                self.kth[i] = self.best[i][0][0]


def roomy(bound: np.ndarray) -> np.ndarray:
    """A bound that rounding can't make prune; what isn't a number bounds nothing."""
    return np.nan_to_num(bound + 1e-9 * np.abs(bound) + 1.0, nan=np.inf, posinf=np.inf)


def merge_points(ids: np.ndarray, vectors: np.ndarray, k: int) -> tuple[np.ndarray, list[list[int]]]:
    """Distinct vectors, and of each the k + 1 smallest ids (one may be the query's own)."""
    order = np.lexsort((ids, *vectors.T[::-1])) if len(ids) else np.arange(0)
    ids, vectors = ids[order], vectors[order]
    new = np.ones(len(ids), bool)
    new[1:] = (vectors[1:] != vectors[:-1]).any(1)
    starts = [*np.flatnonzero(new).tolist(), len(ids)]
    return vectors[new], [ids[a : min(b, a + k + 1)].tolist() for a, b in zip(starts, starts[1:], strict=False)]


def by_length(table: pa.Table) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Ids and vectors of each length, in order of id."""
    table = table.sort_by("vec_id")
    ids, rows = table.column("vec_id").to_pylist(), table.column("whole").to_pylist()
    groups: dict[int, list[int]] = {}
    for i, r in enumerate(rows):
        groups.setdefault(len(r), []).append(i)
    return {n: (np.array([ids[i] for i in at], np.int64), np.array([rows[i] for i in at], float)) for n, at in groups.items()}


def candidate_trees(table: pa.Table, k: int) -> bytes:
    made = {}
    for n, (ids, vectors) in by_length(table).items():
        points, names = merge_points(ids, vectors, k)
        made[n] = points, names, cover_tree(points)
    return pickle.dumps(made)


def query_trees(table: pa.Table) -> bytes:
    return pickle.dumps({n: (ids, vectors, cover_tree(vectors, QUERY_LEAF)) for n, (ids, vectors) in by_length(table).items()})


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, block: int = 2048, per_shard: int = 20_000) -> DataFrame:
    """query_id, rank, vec_id, score of the k best for each query. vectors, queries: (vec_id, whole array<double>). Nothing but counts reaches the driver."""
    asked = queries.groupBy("vec_id").agg(F.min("whole").alias("whole"))
    n, m = vectors.count(), asked.count()
    shards, blocks = max(-(-n // per_shard), vectors.sparkSession.sparkContext.defaultParallelism), max(1, -(-m // block))

    def planted(rows: DataFrame, name: str, parts: int, key: list[str], build) -> DataFrame:
        def grow(table: pa.Table) -> pa.Table:
            return pa.table({name: table.column(name).slice(0, 1), f"{name}_tree": pa.array([build(table)], pa.binary())})

        dealt = rows.withColumn(name, F.pmod(F.xxhash64(*key), F.lit(parts)).cast("long"))
        return written(dealt.groupBy(name).applyInArrow(grow, f"{name} long, {name}_tree binary"), name)

    trees = planted(vectors.select("vec_id", "whole").distinct(), "shard", shards, ["vec_id", "whole"], lambda t: candidate_trees(t, k))
    asked = planted(asked.select("vec_id", "whole"), "block", blocks, ["vec_id"], query_trees)
    pairs = asked.withColumn("shard", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long")))).join(trees.hint("merge"), "shard").select("block_tree", "shard_tree")

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for own, other in zip(batch.column("block_tree"), batch.column("shard_tree"), strict=True):
                out: list[tuple[int, int, int]] = []
                there = pickle.loads(other.as_py())
                for n, (qid, q, tree) in pickle.loads(own.as_py()).items():
                    if n in there:
                        for i, best in zip(qid.tolist(), Search(q, qid, tree, *there[n], k).run(), strict=True):
                            out += [(i, -v, max(-(2**63), min(2**63 - 1, s))) for s, v in best]
                columns = list(zip(*out, strict=True)) or [(), (), ()]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["query_id", "vec_id", "score"])

    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return pairs.mapInArrow(meet, PAIRS).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    table = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").cast("long").alias("vec_id"), whole_components().alias("whole")).where("vec_id is not null and whole is not null")
    return top_k(table, table.where("vec_id % 100 = 0"))


SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 1024) AS BIGINT)) AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(embedding) > 0 AND vec_id IS NOT NULL
             AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
p AS (SELECT vec_id, i, e[i] AS x FROM (SELECT vec_id, e, unnest(range(1, len(e) + 1)) AS i FROM v)),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(sum(q.x * c.x) AS BIGINT) AS score FROM p q JOIN p c ON q.i = c.i AND q.vec_id <> c.vec_id
      WHERE q.vec_id % 100 = 0 GROUP BY 1, 2),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS "rank", vec_id, score FROM s)
SELECT query_id, "rank", vec_id, score FROM r WHERE "rank" <= 10
"""
