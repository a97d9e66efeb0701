"""From pair statistics to gaps, from gaps to values, and what a gap matrix must satisfy. All on the driver's n, never on draws."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.functions import kernels

#: Players up to which a dense solve on the driver is allowed.
MOST_DENSE = 5_000


def gaps_plain(stats: DataFrame) -> DataFrame:
    """(i, j, gap) for all ordered pairs seen on either side; a side never seen counts 0."""
    return _both_ways(stats, F.col("sum") / F.col("cnt"))


def _both_ways(stats: DataFrame, mean: Column) -> DataFrame:
    """Each directed mean counts for its pair, and with the sign turned for the pair the other way round; statistics are read once."""
    x = F.explode(F.array(F.struct("i", "j", mean.alias("g")), F.struct(F.col("j").alias("i"), F.col("i").alias("j"), (-mean).alias("g"))))
    return stats.select(x.alias("x")).groupBy("x.i", "x.j").agg(F.sum("x.g").alias("gap"))


def gaps_strat(stats: DataFrame, n: int) -> DataFrame:
    """The same with sizes of equal weight; ``stats`` has k."""
    return _both_ways(stats, F.col("sum") / F.col("cnt") / (n - 1))


def unseen_pairs(spark: SparkSession, stats: DataFrame, n: int) -> DataFrame:
    """Ordered pairs that no draw split."""
    every = spark.range(n).select(F.col("id").cast("int").alias("i"), F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("j")).where("i != j")
    return every.join(stats.select("i", "j"), ["i", "j"], "left_anti")


def recover_full(gaps: DataFrame, n: int, total: float) -> DataFrame:
    """Row mean of the gaps plus an equal share of the total."""
    return gaps.groupBy(F.col("i").alias("player_id")).agg(((F.sum("gap") + F.lit(total)) / n).alias("phi"))


def recover_anchor(row: DataFrame, n: int, total: float, anchor: int) -> DataFrame:
    """``row`` (j, gap): the anchor's value less j's. One aggregation gives the anchor's value; the others are that less their gap."""
    row = row.persist()  # n rows, read twice
    own = row.agg((F.coalesce(F.sum("gap"), F.lit(0.0)) + F.lit(total)) / n).first()[0]  # one number
    others = row.select(F.col("j").alias("player_id"), (F.lit(own) - F.col("gap")).alias("phi"))
    return others.unionByName(row.sparkSession.createDataFrame([(anchor, float(own))], "player_id int, phi double"))


def dense(gaps: DataFrame, n: int) -> np.ndarray:
    if n > MOST_DENSE:
        raise ValueError(f"a dense matrix of {n} players; at most {MOST_DENSE} are solved on the driver")
    out = np.zeros((n, n))
    for r in gaps.collect():
        out[r["i"], r["j"]] = r["gap"]
    return out


def _values(spark: SparkSession, phi: np.ndarray) -> DataFrame:
    return spark.createDataFrame([(i, float(x)) for i, x in enumerate(phi)], "player_id int, phi double")


def recover_linear(gaps: DataFrame, n: int, total: float) -> DataFrame:
    """By solving the n equations; equal to :func:`recover_full`."""
    return _values(gaps.sparkSession, kernels.recover_linear(dense(gaps, n), total))


def recover_lsq(gaps: DataFrame, n: int, total: float, weights: np.ndarray | None = None) -> DataFrame:
    """By constrained least squares, with weights or missing pairs if wanted."""
    return _values(gaps.sparkSession, kernels.recover_lsq(dense(gaps, n), total, weights))


def check(gaps: DataFrame) -> DataFrame:
    """Largest violations: skew symmetry, diagonal, triangle identity (estimates need not satisfy the last)."""
    a, b = gaps.alias("a"), gaps.alias("b")
    skew = a.join(b, (F.col("a.i") == F.col("b.j")) & (F.col("a.j") == F.col("b.i"))).agg(F.max(F.abs(F.col("a.gap") + F.col("b.gap"))).alias("skew"))
    triangle = a.join(b, F.col("a.i") == F.col("b.i")).where("a.j < b.j").select(F.col("a.j").alias("j"), F.col("b.j").alias("l"), (F.col("b.gap") - F.col("a.gap")).alias("d"))
    left = triangle.join(gaps.select(F.col("i").alias("j"), F.col("j").alias("l"), "gap"), ["j", "l"]).agg(F.max(F.abs(F.col("d") - F.col("gap"))).alias("triangle"))
    diagonal = gaps.where("i = j").agg(F.coalesce(F.max(F.abs("gap")), F.lit(0.0)).alias("diagonal"))
    out = None
    for name, one in (("skew", skew), ("diagonal", diagonal), ("triangle", left)):
        row = one.select(F.lit(name).alias("property"), F.col(name).alias("violation"))
        out = row if out is None else out.unionByName(row)
    return out
