"""The start of the stratified method: coalitions of every size such that each ordered pair of players is split in each size.

Seed: a random order is cut into blocks of k players (the last wraps round), and each block and its complement are used. Fill: while
a pair is unsplit in size k, a coalition is grown one player at a time by the largest net gain of unsplit pairs; ties go by a random
order, so that the rule does not look at labels. The complements of size k's family cover size n - k.
"""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.plans.model import BudgetError


def seed_blocks(order: np.ndarray, k: int) -> list[np.ndarray]:
    n = len(order)
    return [np.take(order, range(a, a + k), mode="wrap") for a in range(0, n, k)]


def family(n: int, k: int, seed: int, fill: str = "greedy") -> tuple[list[np.ndarray], list[np.ndarray]]:
    """(seed blocks, fill) of size k <= n/2, without their complements."""
    rng = np.random.default_rng([seed, n, k])
    order = rng.permutation(n)
    blocks = seed_blocks(order, k)
    if fill == "none":
        return blocks, []
    need = ~np.eye(n, dtype=bool)  # need[i, j]: i inside, j outside not seen yet, in size k or (mirrored) in size n - k
    both = 2 * k == n

    def use(members: np.ndarray) -> None:
        inside = np.zeros(n, bool)
        inside[members] = True
        need[np.ix_(inside, ~inside)] = False
        if both:
            need[np.ix_(~inside, inside)] = False

    for b in blocks:
        use(b)
    extra: list[np.ndarray] = []
    while need.any():
        luck = rng.permutation(n)
        inside = np.zeros(n, bool)
        gain = need.sum(1).astype(float)  # as if everyone else stays outside
        if both:
            gain += need.sum(0)
        for _ in range(k):
            net = gain.copy()
            net[inside] = -np.inf
            best = np.flatnonzero(net == net.max())
            pick = best[np.argmin(luck[best])]
            inside[pick] = True
            gain -= need[:, pick] + need[pick, :]  # pairs with the new member: from outside to it no longer split, and it to members neither
            if both:
                gain -= need[pick, :] + need[:, pick]
        chosen = np.flatnonzero(inside)
        if not need[np.ix_(inside, ~inside)].any() and not (both and need[np.ix_(~inside, inside)].any()):
            i, j = np.argwhere(need)[0]  # no net gain anywhere: split one open pair by force
            rest = np.array([x for x in np.argsort(luck) if x not in (i, j)])[: k - 1]
            chosen = np.sort(np.concatenate([[i], rest]))
        use(chosen)
        extra.append(chosen)
    return blocks, extra


@lru_cache(maxsize=64)
def cover(n: int, seed: int, fill: str = "greedy") -> tuple[tuple[int, str, tuple[int, ...]], ...]:
    """All coalitions of the start: (size, origin, members), complements included. A function of (n, seed) only."""
    out = []
    everyone = set(range(n))
    for k in range(1, n // 2 + 1):
        for origin, found in zip(("seed", "fill"), family(n, k, seed, fill), strict=True):
            for members in found:
                inside = tuple(sorted(int(x) for x in members))
                out.append((k, origin, inside))
                out.append((n - k, origin, tuple(sorted(everyone - set(inside)))))
    return tuple(out)


def cover_cost(n: int, seed: int = 7, fill: str = "greedy") -> int:
    """Evaluations that the start takes, counted here; :func:`cover_counts` counts in tasks."""
    return len(cover(n, seed, fill)) if n > 1 else 0


def least_budget(n: int) -> int:
    """The budget from which the stratified method is to run: 4 n ln n."""
    return math.ceil(4 * n * math.log(n)) if n > 1 else 1


def cover_counts(spark: SparkSession, n: int, seed: int, fill: str = "greedy") -> dict[int, tuple[int, int]]:
    """Seed blocks and fill of each size k <= n/2 (as many again have size n - k), planned in tasks; n/2 rows reach the driver."""

    def count(batches):
        import pyarrow as pa

        for batch in batches:
            found = [[len(x) for x in family(n, int(k), seed, fill)] for k in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["k", "seeds", "fills"])

    sizes = spark.range(1, n // 2 + 1, numPartitions=max(1, min(n // 2, 2 * spark.sparkContext.defaultParallelism)))
    return {r["k"]: (r["seeds"], r["fills"]) for r in sizes.mapInArrow(count, "k long, seeds long, fills long").collect()}


def affordable(counts: dict[int, tuple[int, int]], n: int, m: int) -> dict[int, int]:
    """Coalitions of the start to take by size. All of them if ``m`` allows; from 4 n ln n on at least the seed blocks, and of the fill an
    equal share of each size as far as ``m`` goes; raises below."""
    whole = {size: [x * (2 if 2 * k == n else 1) for x in c] for k, c in counts.items() for size in (k, n - k)}
    cost, seeds = sum(a + b for a, b in whole.values()), sum(a for a, _ in whole.values())
    if m >= cost:
        return {k: a + b for k, (a, b) in whole.items()}
    if m < min(cost, least_budget(n)) or m < seeds:
        raise BudgetError(f"{m} evaluations; the start alone takes {cost}")
    share = (m - seeds) / max(1, cost - seeds)
    return {k: a + int(b * share) for k, (a, b) in whole.items()}


def anchor_cost(n: int) -> int:
    return 2 + 4 * sum(math.ceil((n - 1) / k) for k in range(1, (n - 1) // 2 + 1))


def cover_plan(spark: SparkSession, n: int, seed: int, fill: str = "greedy", start: int = 0) -> DataFrame:
    """(draw_id, k, members, origin); sizes are planned in tasks."""
    import pandas as pd

    def plan(frames):
        for pdf in frames:
            for k in pdf["id"]:
                rows = []
                for origin, found in zip(("seed", "fill"), family(n, int(k), seed, fill), strict=True):
                    for members in found:
                        inside = sorted(int(x) for x in members)
                        rows.append((int(k), origin, inside, len(rows)))
                        rows.append((n - int(k), origin, sorted(set(range(n)) - set(inside)), len(rows)))
                yield pd.DataFrame(rows, columns=["k", "origin", "members", "nth"]).assign(base=int(k))

    sizes = spark.range(1, n // 2 + 1, numPartitions=max(1, min(n // 2, 2 * spark.sparkContext.defaultParallelism)))
    found = sizes.mapInPandas(plan, "k int, origin string, members array<int>, nth long, base int")
    number = F.lit(start) + F.col("base").cast("long") * 1_000_000 + F.col("nth")
    return found.select(number.alias("draw_id"), "k", "members", "origin")
