"""Query type, table shapes and the exact threshold test."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SHARE = 1_000_000  # scores and r are kept in millionths
POSTING = "keyword string, object_id bigint, version_id bigint, t_begin bigint, t_end bigint, score bigint"
RESULT = "object_id bigint, durable_units bigint, share double"


@dataclass(frozen=True)
class DurableQuery:
    """Keywords, half-open interval, k and the share r of the interval an answer must be in the top k.

    match: 'any' sums over the keywords a version has, 'all' ranks only versions that have every keyword.
    combine: 'sum', or 'avg' over the keywords (same order, scores divided on output only).
    """

    keywords: tuple[str, ...]
    qb: int
    qe: int
    k: int = 10
    r: float = 0.5
    match: str = "any"
    combine: str = "sum"

    def __post_init__(self):
        if not self.keywords or len(set(self.keywords)) != len(self.keywords):
            raise ValueError("keywords must be given once each")
        if not (self.k > 0 and 0 < self.r <= 1 and self.qb < self.qe):
            raise ValueError("needs k > 0, 0 < r <= 1 and qb < qe")
        if self.match not in ("any", "all") or self.combine not in ("sum", "avg"):
            raise ValueError("unknown match or combine")

    @property
    def length(self) -> int:
        return self.qe - self.qb

    @property
    def full_mask(self) -> int:
        return (1 << len(self.keywords)) - 1

    @property
    def needed(self) -> int:
        """Fewest units an answer is in the top k."""
        return -(-round(self.r * SHARE) * self.length // SHARE)

    def but(self, **changes) -> DurableQuery:
        return replace(self, **changes)

    def combined(self, score: Column) -> Column:
        """A summed score as it is shown: the mean over the keywords for 'avg', which keeps the order."""
        return score / F.lit(float(len(self.keywords))) if self.combine == "avg" else score

    def bit(self) -> Column:
        """Bit of the row's keyword in this query."""
        out = F.lit(0)
        for i, w in enumerate(self.keywords):
            out = F.when(F.col("keyword") == w, F.lit(1 << i)).otherwise(out)
        return out.cast("int")


def answers(units: DataFrame, q: DurableQuery, threshold: bool = True) -> DataFrame:
    """object_id, units (several rows an object) -> result rows; threshold=False keeps every durability."""
    total = units.groupBy("object_id").agg(F.sum("units").cast("bigint").alias("durable_units"))
    if threshold:
        total = total.where(F.col("durable_units") >= q.needed)
    return total.select("object_id", "durable_units", (F.col("durable_units") / F.lit(float(q.length))).alias("share"))
