"""Laws of coalition sizes, as probabilities and as integer cuts of 2^32 that SQL and numpy share."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SPAN = 2**32


def harmonic(n: int) -> float:
    return float(sum(1.0 / k for k in range(1, n + 1)))


def probabilities(n: int, kind: str = "pair", weights: dict[int, float] | None = None) -> dict[int, float]:
    """Size to probability. ``pair``: as 1/(k(n-k)), k = 1..n-1; ``pair_inner``: the same on 2..n-2; ``pair_plus``: on n+1 players,
    k = 1..n; ``uniform``: 1..n-1; ``weights``: in proportion to those given, or the pair law if all are 0."""
    if kind == "weights":
        raw = {k: max(0.0, w) for k, w in (weights or {}).items()}
        if not sum(raw.values()):
            return probabilities(n, "pair")
    elif kind == "pair":
        raw = {k: 1.0 / (k * (n - k)) for k in range(1, n)}
    elif kind == "pair_inner":
        raw = {k: 1.0 / (k * (n - k)) for k in range(2, n - 1)}
    elif kind == "pair_plus":
        raw = {k: 1.0 / (k * (n + 1 - k)) for k in range(1, n + 1)}
    elif kind == "uniform":
        raw = {k: 1.0 for k in range(1, n)}
    else:
        raise ValueError(f"no such law of sizes: {kind}")
    total = sum(raw.values())
    return {k: p / total for k, p in sorted(raw.items()) if p > 0}


def cuts(law: dict[int, float]) -> list[tuple[int, int, int]]:
    """(k, lo, hi) with lo <= h < hi for a 32-bit hash h; the intervals fill 2^32."""
    ends = np.cumsum(list(law.values()))
    his = [round(float(e) * SPAN) for e in ends[:-1]] + [SPAN]
    return [(k, lo, hi) for k, lo, hi in zip(law, [0, *his[:-1]], his, strict=True)]


def size_law(spark: SparkSession, n: int, kind: str = "pair", weights: dict[int, float] | None = None) -> DataFrame:
    law = probabilities(n, kind, weights)
    return spark.createDataFrame([(k, law[k], lo, hi) for k, lo, hi in cuts(law)], "k int, p double, lo long, hi long")


def size_of(h: Column, law: dict[int, float]) -> Column:
    """The size that a 32-bit hash falls on: a search in an array of literals, with no join."""
    parts = cuts(law)
    below = F.size(F.filter(F.array(*[F.lit(hi) for _, _, hi in parts]), lambda c: c <= h))
    return F.element_at(F.array(*[F.lit(k) for k, _, _ in parts]), below + 1)
