"""Pair statistics: over draws with i inside and j outside, the count, sum and sum of squares of the utility.

Members are exploded by the outer form: the inner one lets the optimizer infer a filter on the array's size, which would sort every
draw's players a second time below the projection. Rows of empty sides are dropped after it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.plans.draws import everyone


def pairs_sql(evals: DataFrame, n: int, by_size: bool = False) -> DataFrame:
    """The relational form: members and others of a draw are exploded in the row, and aggregated in part before the shuffle."""
    sides = evals.select("k", "u", "members", F.explode_outer("members").alias("i"))
    rows = sides.select("k", "u", "i", F.explode_outer(F.array_except(everyone(n), F.col("members"))).alias("j")).where("i is not null and j is not null")
    return rows.groupBy(*["k"] * by_size, "i", "j").agg(F.count(F.lit(1)).alias("cnt"), F.sum("u").alias("sum"), F.sum(F.col("u") * F.col("u")).alias("sumsq"))


def anchor_stats(evals: DataFrame, n: int, anchor: int, by_size: bool = False) -> DataFrame:
    """Only pairs with the anchor: per player, by whether the anchor is inside. O(n) state."""
    with_anchor = F.array_contains("members", anchor)
    others = F.when(with_anchor, F.array_except(everyone(n), F.col("members"))).otherwise(F.col("members"))
    rows = evals.select("k", "u", with_anchor.alias("has"), F.explode_outer(others).alias("j")).where("j is not null")
    return rows.groupBy(*["k"] * by_size, "j", "has").agg(F.count(F.lit(1)).alias("cnt"), F.sum("u").alias("sum"))


def gram_rows(evals: DataFrame, n: int) -> DataFrame:
    """(i, j, both, u_both): draws with both inside, and their utilities' sum; i = j included."""
    rows = evals.select("u", "members", F.explode_outer("members").alias("i")).select("u", "i", F.explode_outer("members").alias("j")).where("i is not null and j is not null")
    return rows.groupBy("i", "j").agg(F.count(F.lit(1)).alias("both"), F.sum("u").alias("u_both"))
