"""Random coalitions as rows: every draw is a function of (seed, tag, draw_id), so any partitioning and any retry gives the same.

The portable form uses md5, which SQL engines share; it is a projection of ``range``, so it needs no shuffle, and its order of
players is sorted inside the row. The fast form is numpy in Arrow batches (``fairshare.operators.blocks``).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.plans.sizes import probabilities, size_of


def hash32(*parts: Column | str | int) -> Column:
    """The first 32 bits of the md5 of the parts, joined by colons."""
    text = F.concat_ws(":", *[p if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def order_of(players: Column, *parts: Column | str | int) -> Column:
    """Players in the order of their hashes (hex text, then number)."""
    key = [p if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    ranked = F.sort_array(F.transform(players, lambda i: F.struct(F.md5(F.concat_ws(":", *key, i.cast("string"))).alias("h"), i.alias("i"))))
    return F.transform(ranked, lambda x: x["i"])


def everyone(n: int, first: int = 0) -> Column:
    return F.sequence(F.lit(first), F.lit(first + n - 1))


def draw_ids(spark: SparkSession, m: int, start: int = 0) -> DataFrame:
    return spark.range(start, start + max(0, m)).withColumnRenamed("id", "draw_id")


def draw_coalitions(spark: SparkSession, n: int, m: int, seed: int, law: str | dict[int, float] = "pair", start: int = 0, first: int = 0, without: int | None = None) -> DataFrame:
    """(draw_id, k, members): ``m`` random coalitions of players first .. first+n-1, one player left out if asked for."""
    sizes = probabilities(n, law) if isinstance(law, str) else law
    if not sizes:
        return draw_ids(spark, 0).select("draw_id", F.lit(0).alias("k"), F.array().cast("array<int>").alias("members"))
    ids = draw_ids(spark, m, start)
    text = F.col("draw_id").cast("string")
    pool = everyone(n, first) if without is None else F.array_remove(everyone(n, first), without)
    return ids.select("draw_id", size_of(hash32(seed, "k", text), sizes).alias("k"), order_of(pool, F.lit(str(seed)), F.lit("p"), text).alias("_o")).select("draw_id", "k", F.array_sort(F.slice("_o", F.lit(1), F.col("k"))).alias("members"))


def mirrored(draws: DataFrame, n: int) -> DataFrame:
    """The complements of the draws."""
    return draws.select("draw_id", (F.lit(n) - F.col("k")).alias("k"), F.array_except(everyone(n), F.col("members")).alias("members"))


def fixed_draws(spark: SparkSession, n: int, allocation: dict[int, int], seed: int, start: int = 0) -> DataFrame:
    """Exactly ``allocation[k]`` draws of each size k."""
    table = spark.createDataFrame([(k, c, start + sum(c2 for k2, c2 in allocation.items() if k2 < k)) for k, c in sorted(allocation.items()) if c > 0], "k int, c long, first long")
    rows = table.select("k", F.explode(F.sequence(F.col("first"), F.col("first") + F.col("c") - 1)).alias("draw_id"))
    return rows.select("draw_id", "k", order_of(everyone(n), F.lit(str(seed)), F.lit("p"), F.col("draw_id").cast("string")).alias("_o")).select("draw_id", "k", F.array_sort(F.slice("_o", F.lit(1), F.col("k"))).alias("members"))


def members_view(draws: DataFrame, n: int) -> DataFrame:
    """Long form (draw_id, k, player_id, b), for SQL over memberships."""
    return draws.select("draw_id", "k", F.explode(everyone(n)).alias("player_id"), "members").select("draw_id", "k", "player_id", F.array_contains("members", F.col("player_id")).cast("int").alias("b"))
