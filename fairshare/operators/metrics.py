"""Measures: errors against true values, variances over replicates, costs in evaluations, updates and state."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.functions import kernels
from fairshare.operators import matrix
from fairshare.operators.accumulate import pairs_sql
from fairshare.plans import cover
from fairshare.plans.model import BudgetError, Game
from fairshare.plans.sizes import harmonic
from fairshare.shipping import ship


def _joined(est: DataFrame, truth: DataFrame) -> DataFrame:
    return truth.select("player_id", F.col("phi").alias("_true")).join(est, "player_id", "full_outer").select("player_id", (F.coalesce("phi", F.lit(0.0)) - F.coalesce("_true", F.lit(0.0))).alias("e"))


def errors(est: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: mean_error, rmse, max_error; a player that one side lacks counts 0 there."""
    e = F.col("e")
    return _joined(est, truth).agg(F.avg(F.abs(e)).alias("mean_error"), F.sqrt(F.avg(e * e)).alias("rmse"), F.max(F.abs(e)).alias("max_error"))


def mean_error(est: DataFrame, truth: DataFrame) -> float:
    return errors(est, truth).first()["mean_error"]


def rmse(est: DataFrame, truth: DataFrame) -> float:
    return errors(est, truth).first()["rmse"]


def max_error(est: DataFrame, truth: DataFrame) -> float:
    return errors(est, truth).first()["max_error"]


def efficiency_gap(est: DataFrame, total: float) -> DataFrame:
    """How far the values' sum is from the total."""
    return est.agg((F.sum("phi") - F.lit(total)).alias("residual"))


def replicates(spark: SparkSession, game: Game, methods: list[str], budgets: list[int], reps: int, seed: int = 1, options: dict[str, dict] | None = None) -> DataFrame:
    """(method, m, rep, player_id, phi): independent runs, spread over tasks; each run's seed is its own. Budgets below a method's start give no rows."""
    ship(spark)
    options = options or {}
    plan = [(name, m) for name in methods for m in budgets]
    runs = spark.range(len(plan) * reps, numPartitions=max(1, min(len(plan) * reps, 4 * spark.sparkContext.defaultParallelism)))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in frames:
            for at in pdf["id"]:
                name, m = plan[at // reps]
                try:
                    phi = kernels.METHODS[name](game, m, seed * 1_000_003 + int(at % reps), **options.get(name, {}))
                except BudgetError:
                    continue
                yield pd.DataFrame({"method": name, "m": m, "rep": int(at % reps), "player_id": np.arange(game.n), "phi": phi})

    return runs.mapInPandas(run, "method string, m long, rep int, player_id int, phi double")


def variance_sum(runs: DataFrame) -> DataFrame:
    """(method, m, variance): the players' variances over replicates, added up."""
    return runs.groupBy("method", "m", "player_id").agg(F.var_samp("phi").alias("v")).groupBy("method", "m").agg(F.sum("v").alias("variance"))


def variance_ratio(runs: DataFrame, method: str, other: str) -> DataFrame:
    """(m, ratio) of one method's summed variance to another's, at equal evaluations."""
    v = variance_sum(runs)
    return v.where(F.col("method") == method).select("m", F.col("variance").alias("a")).join(v.where(F.col("method") == other).select("m", F.col("variance").alias("b")), "m").select("m", (F.col("a") / F.col("b")).alias("ratio"))


def bias(runs: DataFrame, truth: DataFrame) -> DataFrame:
    """(method, m, player_id, bias, z): the mean over replicates less the truth, and that in standard errors."""
    per = runs.groupBy("method", "m", "player_id").agg(F.avg("phi").alias("mean"), F.stddev_samp("phi").alias("sd"), F.count(F.lit(1)).alias("reps"))
    off = F.col("mean") - F.col("_true")
    return per.join(truth.select("player_id", F.col("phi").alias("_true")), "player_id").select("method", "m", "player_id", off.alias("bias"), (off / (F.col("sd") / F.sqrt("reps"))).alias("z"))


def error_curves(runs: DataFrame, truth: DataFrame) -> DataFrame:
    """(method, m, mean_error, rmse, max_error), each averaged over replicates."""
    e = F.col("phi") - F.col("_true")
    per = runs.join(truth.select("player_id", F.col("phi").alias("_true")), "player_id").groupBy("method", "m", "rep").agg(F.avg(F.abs(e)).alias("mean_error"), F.sqrt(F.avg(e * e)).alias("rmse"), F.max(F.abs(e)).alias("max_error"))
    return per.groupBy("method", "m").agg(F.avg("mean_error").alias("mean_error"), F.avg("rmse").alias("rmse"), F.avg("max_error").alias("max_error"))


def success_rate(runs: DataFrame, truth: DataFrame, epsilon: float) -> DataFrame:
    """(method, m, rate): the share of replicates with an RMSE of at most ``epsilon``."""
    e = F.col("phi") - F.col("_true")
    per = runs.join(truth.select("player_id", F.col("phi").alias("_true")), "player_id").groupBy("method", "m", "rep").agg(F.sqrt(F.avg(e * e)).alias("rmse"))
    return per.groupBy("method", "m").agg(F.avg((F.col("rmse") <= epsilon).cast("double")).alias("rate"))


def updates_per_eval(draws: DataFrame, n: int) -> DataFrame:
    """Pair updates per evaluation: seen, by the exact formula, and by the printed one."""
    k = F.col("k").cast("double")
    return draws.agg(F.avg(k * (n - k)).alias("seen")).select("seen", F.lit(n * (n - 1) / (2 * harmonic(n - 1))).alias("expected"), F.lit(n * n / (2 * harmonic(n - 1))).alias("printed"))


def state_table(spark: SparkSession, game_of, sizes: list[int], draws: int = 64) -> DataFrame:
    """(method, n, sent): the numbers that the fast form's tasks send of one run, counted; each of one task, or of all sizes.

    Inside a task the plain and stratified forms hold 3 n^2 more at a time, the anchor forms none."""
    from fairshare.operators import blocks
    from fairshare.plans.sizes import probabilities

    out = None
    for n in sizes:
        game = game_of(n)
        deal = blocks.Dealt(blocks.dealt(probabilities(n), draws * n, 1))
        start = blocks.Dealt({}, start=kernels.anchor_start_sizes(n))
        parts = {k: deal.parts(k) for k in range(1, n)}
        sent = {
            "gap_plain": blocks.gram_parts(spark, game, draws, 1, tasks=1),
            "gap_strat": blocks.folded(blocks.tiles(spark, game, deal, 1, None), n, parts).where(F.col("block") == blocks.GAPS),
            "anchor_plain": blocks.anchor_parts(spark, game, draws, 1, tasks=1),
            "anchor_strat": blocks.anchor_folded(blocks.tiles(spark, game, start, 1, lambda k, n=n: kernels.anchor_start_of(n, k, 1)), n, 0),
        }
        for name, rows in sent.items():
            one = rows.agg(F.sum(F.size("cells")).cast("long").alias("sent")).select(F.lit(name).alias("method"), F.lit(n).alias("n"), "sent")
            out = one if out is None else out.unionByName(one)
    return out


def cover_cost(spark: SparkSession, sizes: list[int], seed: int = 7) -> DataFrame:
    """(n, cost, four_n_ln_n): the start's evaluations, counted over the plan that tasks make, against 4 n ln n."""
    out = None
    for n in sizes:
        one = cover.cover_plan(spark, n, seed).agg(F.count(F.lit(1)).alias("cost")).select(F.lit(n).alias("n"), "cost", F.lit(float(4 * n * np.log(n))).alias("four_n_ln_n"))
        out = one if out is None else out.unionByName(one)
    return out


def influence_se(evals: DataFrame, game: Game) -> DataFrame:
    """(player_id, phi, se) of the plain method: each draw's influence on a value, from the directed means; a second pass over draws."""
    n = game.n
    stats = pairs_sql(evals, n)
    mean = np.zeros((n, n))
    cnt = np.zeros((n, n))
    for r in stats.collect():  # n x n
        mean[r["i"], r["j"]], cnt[r["i"], r["j"]] = r["sum"] / r["cnt"], r["cnt"]
    m = evals.count()
    p = np.maximum(cnt / m, 1e-300)
    phi = kernels.recover_full(mean - mean.T, game.total)
    ship(evals.sparkSession)
    from fairshare.operators.evaluate import matrix_of

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            b = matrix_of(batch.column(0), n).astype(float)
            u = batch.column(1).to_numpy(zero_copy_only=False)
            # player i inside: mean over outsiders j of (u - A_ij)/p_ij; outside: the same with the sign turned
            out = np.zeros((2, n))
            for t in range(len(u)):
                inside, outside = b[t], 1 - b[t]
                x = inside * (((u[t] - mean) / p) @ outside) - outside * (inside @ ((u[t] - mean) / p))
                out[0] += x / n
                out[1] += (x / n) ** 2
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(n, dtype=np.int32)), pa.array(out[0]), pa.array(out[1])], names=["player_id", "s", "q"])

    sums = evals.select("members", "u").mapInArrow(run, "player_id int, s double, q double").groupBy("player_id").agg(F.sum("s").alias("s"), F.sum("q").alias("q"))
    spread = (F.col("q") / m - (F.col("s") / m) * (F.col("s") / m)) / m
    return sums.join(evals.sparkSession.createDataFrame([(i, float(x)) for i, x in enumerate(phi)], "player_id int, phi double"), "player_id").select("player_id", "phi", F.sqrt(F.greatest(spread, F.lit(0.0))).alias("se"))


def rank_corr(est: DataFrame, truth: DataFrame, top: int = 5) -> DataFrame:
    """Spearman correlation of the two orders, and how many of the top players agree; values equal to 12 decimals tie, and go by player."""
    both = est.join(truth.select("player_id", F.col("phi").alias("_true")), "player_id")
    by = lambda c: Window.orderBy(F.desc(F.round(c, 12)), "player_id")  # noqa: E731  one row per player
    ranked = both.select(F.rank().over(by("phi")).cast("double").alias("a"), F.rank().over(by("_true")).cast("double").alias("b"))
    return ranked.agg(F.corr("a", "b").alias("spearman"), F.sum(((F.col("a") <= top) & (F.col("b") <= top)).cast("long")).alias("top_agree"))


def check_matrix(evals: DataFrame, n: int) -> DataFrame:
    return matrix.check(matrix.gaps_plain(pairs_sql(evals, n)))
