"""The statements behind the methods, as things to run: the constraint's gain, allocation variances, sample sizes."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def constraint_demo(spark: SparkSession, n: int, sigma: float, reps: int, seed: int = 7, dependent: bool = False) -> DataFrame:
    """(form, variance): n normals of known total, estimated directly and through gaps, which are drawn anew per pair or shared."""
    rows = spark.range(reps)
    x = rows.select("id", F.array(*[F.randn(seed + i) * sigma + 1.0 / n for i in range(n)]).alias("x"))
    if dependent:
        first = F.lit(1.0 / n) + F.aggregate(F.transform("x", lambda v: (F.get("x", F.lit(0)) - v) / n), F.lit(0.0), lambda a, b: a + b)
        through = x.select(first.alias("v"))
    else:
        gaps = [F.randn(seed + 1000 + j) * sigma - F.randn(seed + 2000 + j) * sigma for j in range(1, n)]
        through = rows.select((F.lit(1.0 / n) + sum(gaps[1:], gaps[0]) / n).alias("v"))
    direct = x.select(F.get("x", F.lit(0)).alias("v"))
    both = direct.select(F.lit("direct").alias("form"), "v").unionByName(through.select(F.lit("gaps").alias("form"), "v"))
    return both.groupBy("form").agg(F.var_samp("v").alias("variance"))


def constraint_of_values(rows: DataFrame, n: int, sigma: float, buckets: int) -> DataFrame:
    """The same as :func:`constraint_demo` with a table's numbers as noise: ``rows`` (key, v), keys unique, v brought to mean 0 and deviation ``sigma``.

    In the order of a hash of the key, inside each of ``buckets``, every n + 2 (n - 1) rows are a run: the first n the estimates, the others
    the two sides of the gaps. All rows set the scale; what is left over in a bucket makes no run.
    """
    length = n + 2 * (n - 1)
    scale = rows.agg(F.avg("v").alias("_mean"), F.stddev_samp("v").alias("_sd"))
    hashed = rows.crossJoin(F.broadcast(scale)).select("key", ((F.col("v") - F.col("_mean")) / F.col("_sd") * sigma).alias("z"), F.md5(F.col("key").cast("string")).alias("h"))
    place = F.row_number().over(Window.partitionBy("bucket").orderBy("h", "key")) - 1
    placed = hashed.withColumn("bucket", F.pmod(F.conv(F.substring("h", 1, 8), 16, 10).cast("long"), F.lit(buckets))).withColumn("at", place)
    slot = F.col("at") % length
    through = F.sum(F.when(slot >= n + n - 1, -F.col("z")).when(slot >= n, F.col("z")).otherwise(0.0)) / n
    runs = placed.groupBy("bucket", F.floor(F.col("at") / length).alias("run")).agg(F.count(F.lit(1)).alias("held"), F.max(F.when(slot == 0, F.col("z"))).alias("direct"), through.alias("gaps")).where(F.col("held") == length)
    both = runs.select(F.explode(F.create_map(F.lit("direct"), F.col("direct") + 1.0 / n, F.lit("gaps"), F.col("gaps") + 1.0 / n)).alias("form", "v"))
    return both.groupBy("form").agg(F.var_samp("v").alias("variance"))


def gap_variance(n: int, sigma: float, dependent: bool = False) -> float:
    """What the demo's second form must show: independent gaps, or gaps of shared variables."""
    return sigma**2 * ((n - 1) / n if dependent else 2 * (n - 1) / n**2)


def allocation_variance(variances: dict[int, float], allocation: dict[int, float], n: int, as_printed: bool = False) -> float:
    """Expected variances of the pairs' gaps, added up over pairs, to first order, for fixed numbers of draws per size.

    ``variances[k]``: size k's cells' variances, added up over ordered pairs. The printed constant lacks the square of n - 1.
    """
    out = sum(v * n * (n - 1) / (max(allocation.get(k, 0), 1e-12) * k * (n - k)) for k, v in variances.items() if v)
    return out if as_printed else out / (n - 1) ** 2


def best_allocation(variances: dict[int, float], m: int, n: int) -> dict[int, float]:
    """The real-valued optimum: draws in proportion to the root of the variances over k(n-k)."""
    w = {k: math.sqrt(v / (k * (n - k))) for k, v in variances.items()}
    total = sum(w.values()) or 1.0
    return {k: m * x / total for k, x in w.items()}


def sample_bound(n: int, epsilon: float, delta: float, constant: float = 1.0) -> int:
    """Draws that suffice for an RMSE of ``epsilon`` with probability 1 - ``delta``, up to a constant."""
    return math.ceil(constant * n / epsilon**2 * math.log(n / delta))


def plain_ratio_bound(n: int) -> float:
    """The large-sample bound on the plain method's variance over that of reused utilities."""
    return 1.0 - 1.0 / n
