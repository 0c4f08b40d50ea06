"""Relevance of a keyword to a version as Column expressions; scores are rounded to millionths once, so sums are exact."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

#: The usual constants, and the pair as the experiments print it.
BM25 = {"usual": (1.2, 0.75), "as_printed": (0.75, 1.2)}


def fixed(x: Column) -> Column:
    """A score in millionths."""
    return F.round(x * 1_000_000).cast("bigint")


def bm25(tf: Column, dl: Column, avgdl: Column, df: Column, n: Column, params: str = "usual") -> Column:
    k1, b = BM25[params]
    idf = F.ln(1 + (n - df + 0.5) / (df + 0.5))
    return idf * (tf * (k1 + 1)) / (tf + k1 * (1 - b + b * dl / avgdl))


def pivoted(tf: Column, dl: Column, avgdl: Column, df: Column, n: Column, slope: float = 0.2) -> Column:
    return (1 + F.ln(1 + F.ln(tf))) / (1 - slope + slope * dl / avgdl) * F.ln((n + 1) / df)


def tfidf(tf: Column, df: Column, n: Column, variant: str = "log", max_tf: Column | None = None) -> Column:
    """variant: raw, log or augmented (needs the version's largest frequency)."""
    weight = {"raw": tf, "log": 1 + F.ln(tf), "augmented": 0.5 + 0.5 * tf / (max_tf if max_tf is not None else tf)}[variant]
    return weight * F.ln(1 + n / df)


def lm_dirichlet(tf: Column, cf: Column, total: Column, mu: float = 2000.0) -> Column:
    """The matched-term part of query likelihood, which alone is a sum over keywords; the length part is left out."""
    return F.ln(1 + tf * total / (mu * cf))


def attribute_score(value: Column, scale: float = 1.0) -> Column:
    """A numeric attribute as a keyword's score."""
    return F.greatest(F.round(value * scale).cast("bigint"), F.lit(0).cast("bigint"))


def cosine_of(a: Column, b: Column) -> Column:
    """Cosine of two vectors in column functions; 0 where either is null, zero or of another length."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda u, v: u.cast("double") * v.cast("double")), F.lit(0.0), lambda s, u: s + u)
    n = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when((F.size(a) == F.size(b)) & (n > 0), dot(a, b) / n).otherwise(F.lit(0.0))


@F.pandas_udf(DoubleType())
def cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """The same for SQL users, a batch at a time: vectors of one length are one matrix."""
    import numpy as np

    out = np.zeros(len(a))
    size = [len(x) if x is not None and y is not None and len(x) == len(y) else 0 for x, y in zip(a, b, strict=True)]
    for n in {*size} - {0}:
        at = [i for i, m in enumerate(size) if m == n]
        x, y = (np.array([v.iloc[i] for i in at], float) for v in (a, b))
        norm = np.linalg.norm(x, axis=1) * np.linalg.norm(y, axis=1)
        out[at] = np.divide((x * y).sum(1), norm, out=np.zeros(len(at)), where=norm > 0)
    return pd.Series(out)
