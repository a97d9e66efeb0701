"""The experiments on the given tables, scaled: error curves, time to a target error, pilot sizes, runtime by players, ablations."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.functions import kernels
from fairshare.functions.utilities import Table
from fairshare.operators import baselines, blocks, estimators, exact, metrics
from fairshare.plans.model import BudgetError, Game
from fairshare.plans.sizes import probabilities
from fairshare.shipping import ship
from fairshare.sources import players

PROPOSED = ("gap_plain", "gap_strat", "gap_adaptive", "anchor_plain", "anchor_strat")
BASELINES = ("marginal_mc", "utility_reuse", "complement_mc", "kernel_wls", "kernel_wls_paired")


#: Players up to which replicates run whole inside tasks; above, each run is a Spark job of its own.
REPLICATES_TO = 120


def small_sizes(task: str) -> tuple[int, int]:
    return (24, 50) if task == "lang3" else (30, 40)


def truth(spark: SparkSession, game: Game) -> DataFrame:
    """Exact values: enumeration up to 16 players, dynamic programming or a closed form beyond where there is one."""
    from fairshare.functions.utilities import Ceiling, Learner, Vote

    if game.n <= 16:
        return exact.by_subsets(spark, game)
    if isinstance(game.utility, Vote):
        return exact.voting(spark, game)
    if isinstance(game.utility, Ceiling):
        return exact.airport(spark.createDataFrame([(i, int(c)) for i, c in enumerate(game.utility.weights)], "player_id int, cost long"))
    if isinstance(game.utility, Learner) and game.utility.kind == "knn":
        u = game.utility
        train = spark.createDataFrame([(i, [float(v) for v in x], int(y)) for i, (x, y) in enumerate(zip(u.x, u.y, strict=True))], "player_id int, x array<double>, y int")
        valid = spark.createDataFrame([(i, [float(v) for v in x], int(y)) for i, (x, y) in enumerate(zip(u.valid_x, u.valid_y, strict=True))], "row_id int, x array<double>, y int")
        return exact.knn(train, valid, u.k)
    raise ValueError("no exact values for this game; use long_run")


def long_run(spark: SparkSession, game: Game, m: int = 500_000, seed: int = 99, cache: str | None = None) -> DataFrame:
    """Reference values of a black box: the complement estimator with ``m`` evaluations, spread over all tasks.

    With ``cache``, a folder, values of the same game and budget are kept there and read again.
    """
    phi = baselines.complement_fast(spark, game, m, seed)
    if cache is None:
        return phi
    path = f"{cache.rstrip('/')}/{game.utility.fingerprint()}-{m}-{seed}"
    phi.write.mode("ignore").parquet(path)
    return spark.read.parquet(path)


def runs_of_forms(spark: SparkSession, game: Game, methods: tuple[str, ...], budgets: list[int], reps: int, options: dict[str, dict] | None = None) -> DataFrame:
    """(method, m, rep, player_id, phi) as :func:`metrics.replicates`, but each run is spread over all tasks. Budgets below a method's start give no rows."""
    out = None
    for name in methods:
        for m in budgets:
            for rep in range(reps):
                try:
                    phi = baselines.FORMS[name](spark, game, m, 1_000_003 + rep, **(options or {}).get(name, {}))
                except BudgetError:
                    continue
                one = phi.select(F.lit(name).alias("method"), F.lit(m).cast("long").alias("m"), F.lit(rep).alias("rep"), F.col("player_id").cast("int").alias("player_id"), "phi")
                out = one if out is None else out.unionByName(one)
    return out if out is not None else spark.createDataFrame([], "method string, m long, rep int, player_id int, phi double")


def curves(spark: SparkSession, game: Game, budgets: list[int], reps: int, methods: tuple[str, ...] = PROPOSED + BASELINES, true: DataFrame | None = None) -> DataFrame:
    """(method, m, mean_error, rmse, max_error) over replicates."""
    runs = metrics.replicates(spark, game, list(methods), budgets, reps) if game.n <= REPLICATES_TO else runs_of_forms(spark, game, methods, budgets, reps)
    return metrics.error_curves(runs, truth(spark, game) if true is None else true)


def pilot_sizes(spark: SparkSession, game: Game, m: int, m_inits: list[int], reps: int = 1, true: DataFrame | None = None) -> DataFrame:
    """(m_init, rmse) of the adaptive method at one budget; pilots below the start are left out."""
    out, true = None, (truth(spark, game) if true is None else true).persist()
    for m_init in m_inits:
        option = {"gap_adaptive": {"m_init": m_init}}
        runs = metrics.replicates(spark, game, ["gap_adaptive"], [m], reps, options=option) if game.n <= REPLICATES_TO else runs_of_forms(spark, game, ("gap_adaptive",), [m], reps, option)
        one = metrics.error_curves(runs, true).select(F.lit(m_init).alias("m_init"), "rmse")
        out = one if out is None else out.unionByName(one)
    return out


def _timed(phi: Callable[[], DataFrame]) -> tuple[DataFrame, float]:
    """An estimate, held, and the seconds that its Spark jobs took."""
    began = time.perf_counter()
    held = phi().persist()
    held.count()
    return held, time.perf_counter() - began


def time_to_rmse(spark: SparkSession, game: Game, target: float, budgets: list[int], methods: tuple[str, ...] = PROPOSED + BASELINES, true: DataFrame | None = None) -> DataFrame:
    """(method, m, seconds, rmse): the first budget that reaches the target, and the time of the Spark run there; null if none does."""
    true = (truth(spark, game) if true is None else true).persist()
    _timed(lambda: blocks.anchor_plain_fast(spark, game, budgets[0], 1))  # workers start before the clock does
    rows = []
    for name in methods:
        hit = (name, None, None, None)
        for m in budgets:
            try:
                phi, seconds = _timed(lambda name=name, m=m: baselines.FORMS[name](spark, game, m, 1))
            except BudgetError:
                continue
            e = metrics.rmse(phi, true)
            phi.unpersist()
            if e <= target:
                hit = (name, m, seconds, e)
                break
        rows.append(hit)
    return spark.createDataFrame(rows, "method string, m long, seconds double, rmse double")


def time_fixed_samples(spark: SparkSession, game: Game, m: int, methods: tuple[str, ...] = PROPOSED + BASELINES) -> DataFrame:
    """(method, n, m, seconds) of one run of each method's Spark form; null where the budget does not reach the start."""
    rows = []
    for name in methods:
        try:
            phi, seconds = _timed(lambda name=name: baselines.FORMS[name](spark, game, m, 1))
            phi.unpersist()
            rows.append((name, game.n, m, seconds))
        except BudgetError:
            rows.append((name, game.n, m, None))
    return spark.createDataFrame(rows, "method string, n int, m long, seconds double")


def shared_matrix_ablation(spark: SparkSession, game: Game, m: int, reps: int, true: DataFrame | None = None) -> DataFrame:
    """(method, form, rmse): full and anchor recovery of the same estimated matrices, plain and stratified; replicates run in tasks."""
    ship(spark)

    def run(frames):
        import numpy as np
        import pandas as pd

        for pdf in frames:
            for rep in pdf["id"]:
                for method, drawn, gaps_of in (("plain", lambda s: kernels.draw(np.random.default_rng(s), game.n, m, probabilities(game.n)), kernels.gaps_plain), ("strat", lambda s: kernels._strat_draws(game, m, s), kernels.gaps_strat)):
                    b = drawn(int(rep))
                    gaps = gaps_of(b, game.utility.batch(b))
                    for form, phi in (("full", kernels.recover_full(gaps, game.total)), ("anchor", kernels.recover_anchor(gaps[0], game.total, 0))):
                        yield pd.DataFrame({"method": method, "form": form, "rep": int(rep), "player_id": np.arange(game.n), "phi": phi})

    ids = spark.range(reps, numPartitions=max(1, min(reps, 2 * spark.sparkContext.defaultParallelism)))
    runs = ids.mapInPandas(run, "method string, form string, rep int, player_id int, phi double")
    e = F.col("phi") - F.col("_true")
    true = truth(spark, game) if true is None else true
    return runs.join(true.select("player_id", F.col("phi").alias("_true")), "player_id").groupBy("method", "form").agg(F.sqrt(F.avg(e * e)).alias("rmse"))


def _r(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) for c in columns})


def curves_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(curves(spark, players.vote_nations(spark, sf_dir, 12), [240, 600, 1200, 2400], 20), "mean_error", "rmse", "max_error")


def curves_air12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(curves(spark, players.airport(spark, sf_dir, 12), [240, 600, 1200, 2400], 20), "mean_error", "rmse", "max_error")


def curves_vote_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Voting with 51 players, all ten methods."""
    game = players.vote_suppliers(spark, sf_dir)
    return _r(curves(spark, game, [game.n * x for x in (40, 100, 200, 400)], 8), "mean_error", "rmse", "max_error")


def curves_vote_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Voting with 51 players of weights from 1 to 50, all ten methods."""
    game = players.vote_parts(spark, sf_dir)
    return _r(curves(spark, game, [game.n * x for x in (40, 100, 200, 400)], 8), "mean_error", "rmse", "max_error")


def curves_air500(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The airport game with 500 players (as many as there are, on a small table), all ten methods."""
    game = players.airport(spark, sf_dir, 500)
    return _r(curves(spark, game, [game.n * 80, game.n * 160], 1), "mean_error", "rmse", "max_error")


def curves_lang3_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Against exact values of the nearest-neighbour utility."""
    game = players.learned(spark, sf_dir, "lang3", "knn", 14, 50)
    return _r(curves(spark, game, [game.n * 20, game.n * 60], 5), "mean_error", "rmse", "max_error")


def _lang3(spark: SparkSession, sf_dir: str, kind: str) -> Game:
    return players.learned(spark, sf_dir, "lang3", kind, *players.task_sizes(spark, sf_dir, "lang3", 100, 50))


def _quality2(spark: SparkSession, sf_dir: str, kind: str, train: int = 600) -> Game:
    return players.learned(spark, sf_dir, "quality2", kind, *players.task_sizes(spark, sf_dir, "quality2", train, 99))


#: Evaluations of the reference run where a utility has no exact values.
LONG_RUN = 500_000


def curves_quality2_svm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Against a long run, as no exact values of this utility exist."""
    game = players.learned(spark, sf_dir, "quality2", "ls_svm", 20, 40)
    return _r(curves(spark, game, [400, 800], 3, true=long_run(spark, game, LONG_RUN)), "mean_error", "rmse", "max_error")


def curves_lang3_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three-class task, 100 training and 50 validation rows as far as the table has them, nearest neighbours against exact values."""
    game = _lang3(spark, sf_dir, "knn")
    return _r(curves(spark, game, [game.n * 30, game.n * 60], 2), "mean_error", "rmse", "max_error")


def curves_lang3_svm_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with the support vector machine, all ten methods, against a long run."""
    game = _lang3(spark, sf_dir, "ls_svm")
    return _r(curves(spark, game, [game.n * 50, game.n * 100], 2, true=long_run(spark, game, LONG_RUN)), "mean_error", "rmse", "max_error")


def curves_quality2_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The binary task, 600 training and 99 validation rows as far as the table has them, nearest neighbours against exact values."""
    game = _quality2(spark, sf_dir, "knn")
    methods = ("gap_plain", "anchor_plain", "marginal_mc", "utility_reuse", "complement_mc")
    return _r(curves(spark, game, [game.n * 5], 2, methods), "mean_error", "rmse", "max_error")


def curves_quality2_svm_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with the support vector machine, all ten methods, against a long run."""
    game = _quality2(spark, sf_dir, "ls_svm")
    return _r(curves(spark, game, [game.n * 80], 1, true=long_run(spark, game, LONG_RUN)), "mean_error", "rmse", "max_error")


def long_run_lang3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The reference run of 500 000 evaluations, kept in the session's warehouse and read again."""
    return _r(long_run(spark, _lang3(spark, sf_dir, "ls_svm"), LONG_RUN, cache=spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/long_runs"), "phi")


def runtime_large(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, n, m, seconds) with 40 n evaluations of the airport game, n from 500 to 2000 or all parts."""
    out = None
    for n in sorted({players.airport(spark, sf_dir, n).n for n in (500, 1000, 1500, 2000)}):
        one = time_fixed_samples(spark, players.airport(spark, sf_dir, n), 40 * n, ("gap_plain", "anchor_plain", "marginal_mc", "utility_reuse", "complement_mc"))
        out = one if out is None else out.unionByName(one)
    return out


def pilot_sizes_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(pilot_sizes(spark, players.vote_nations(spark, sf_dir, 12), 2400, [360, 720, 1200, 1680, 2160], 20), "rmse")


def pilot_sizes_air12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(pilot_sizes(spark, players.airport(spark, sf_dir, 12), 2400, [360, 720, 1200, 1680, 2160], 20), "rmse")


def pilot_sweep(spark: SparkSession, game: Game, per_player: int = 2000, reps: int = 1, true: DataFrame | None = None) -> DataFrame:
    """The sweep of the pilot from 1/20 to 3/4 of ``per_player`` evaluations a player."""
    n = game.n
    return _r(pilot_sizes(spark, game, per_player * n, [per_player * n * x // 20 for x in (1, 3, 5, 10, 15)], reps, true), "rmse")


def pilot_sizes_vote_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pilot_sweep(spark, players.vote_suppliers(spark, sf_dir), reps=4)


def pilot_sizes_vote_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pilot_sweep(spark, players.vote_parts(spark, sf_dir), reps=4)


def pilot_sizes_air500(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pilot_sweep(spark, players.airport(spark, sf_dir, 500))


def pilot_sizes_lang3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pilot_sweep(spark, _lang3(spark, sf_dir, "knn"))


def pilot_sizes_quality2(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = _quality2(spark, sf_dir, "ls_svm")
    return pilot_sweep(spark, game, true=long_run(spark, game, LONG_RUN))


def _ladder(n: int, *per_player: int) -> list[int]:
    return [n * x for x in per_player]


def time_to_rmse_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return time_to_rmse(spark, players.vote_nations(spark, sf_dir, 12), 0.02, [300, 1200, 4800, 19200])


def time_to_rmse_vote_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.vote_suppliers(spark, sf_dir)
    return time_to_rmse(spark, game, 0.01, _ladder(game.n, 40, 160, 640))


def time_to_rmse_vote_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.vote_parts(spark, sf_dir)
    return time_to_rmse(spark, game, 0.005, _ladder(game.n, 40, 160, 640))


def time_to_rmse_air500(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.airport(spark, sf_dir, 500)
    return time_to_rmse(spark, game, 0.05, _ladder(game.n, 20, 80, 320))


def time_to_rmse_lang3(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = _lang3(spark, sf_dir, "ls_svm")
    return time_to_rmse(spark, game, 0.002, _ladder(game.n, 20, 80, 320), true=long_run(spark, game, LONG_RUN))


def time_to_rmse_quality2(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = _quality2(spark, sf_dir, "ls_svm")
    return time_to_rmse(spark, game, 0.001, _ladder(game.n, 20, 80), true=long_run(spark, game, LONG_RUN))


def runtime_by_players(spark: SparkSession, sf_dir: str) -> DataFrame:
    """100 n evaluations of the airport game, all ten methods; growing n."""
    out = None
    for n in sorted({players.airport(spark, sf_dir, n).n for n in (10, 30, 60, 100, 300)}):
        one = time_fixed_samples(spark, players.airport(spark, sf_dir, n), 100 * n)
        out = one if out is None else out.unionByName(one)
    return out


def runtime_quality2(spark: SparkSession, sf_dir: str, per_player: int = 1000) -> DataFrame:
    """(method, n, m, seconds) of all ten methods on the binary task's machine, 1000 n evaluations; n from 10 to 600 as far as the table has rows."""
    out = None
    for n in sorted({players.task_sizes(spark, sf_dir, "quality2", n, 99)[0] for n in (10, 30, 60, 100, 300, 600)}):
        one = time_fixed_samples(spark, _quality2(spark, sf_dir, "ls_svm", n), per_player * n)
        out = one if out is None else out.unionByName(one)
    return out


def shared_matrix_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(shared_matrix_ablation(spark, players.vote_nations(spark, sf_dir, 12), 600, 60), "rmse")


def shared_matrix_air12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(shared_matrix_ablation(spark, players.airport(spark, sf_dir, 12), 600, 60), "rmse")


def shared_matrix_random6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _r(shared_matrix_ablation(spark, players.random_lines(spark, sf_dir), 300, 100), "rmse")


def variance_ratio_complement_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plain method's summed variance to the complement baseline's, at equal evaluations."""
    game = players.vote_nations(spark, sf_dir, 12)
    runs = metrics.replicates(spark, game, ["gap_plain", "complement_mc"], [2400], 120, options={"complement_mc": {"stratified": False}})
    return _r(metrics.variance_ratio(runs, "gap_plain", "complement_mc"), "ratio")


def variance_sum_random6(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = Game(6, Table.random(6, 5), "random6")
    return _r(metrics.variance_sum(metrics.replicates(spark, game, ["gap_plain", "anchor_plain", "utility_reuse", "complement_mc"], [2000], 200)), "variance")


def variance_ratio_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.vote_nations(spark, sf_dir, 12)
    return _r(metrics.variance_ratio(metrics.replicates(spark, game, ["gap_plain", "utility_reuse"], [2400], 120), "gap_plain", "utility_reuse"), "ratio")


def bias_random6(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.random_lines(spark, sf_dir)
    runs = metrics.replicates(spark, game, ["gap_plain", "gap_strat"], [400], 500)
    return _r(metrics.bias(runs, exact.by_subsets(spark, game)), "bias", "z")


def success_rate_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.vote_nations(spark, sf_dir, 12)
    runs = metrics.replicates(spark, game, ["gap_plain", "gap_strat"], [300, 1200], 60)
    return _r(metrics.success_rate(runs, exact.by_subsets(spark, game), 0.02), "rate")


def variance_ratio_random6(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = Game(6, Table.random(6, 5), "random6")
    return _r(metrics.variance_ratio(metrics.replicates(spark, game, ["gap_plain", "utility_reuse"], [2000], 200), "gap_plain", "utility_reuse"), "ratio")


def success_rate_random6(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.random_lines(spark, sf_dir)
    runs = metrics.replicates(spark, game, ["gap_plain", "gap_strat"], [400], 500)
    return _r(metrics.success_rate(runs, exact.by_subsets(spark, game), 0.02), "rate")


def error_curves_random6(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = players.random_lines(spark, sf_dir)
    runs = metrics.replicates(spark, game, ["gap_plain", "gap_strat"], [400], 500)
    return _r(metrics.error_curves(runs, exact.by_subsets(spark, game)), "mean_error", "rmse", "max_error")


def estimate_until_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    out, m = blocks.estimate_until(spark, players.vote_nations(spark, sf_dir, 12), 0.02, 1024, 8192)
    return _r(out.withColumn("m", F.lit(m)), "phi", "se")


def data_selection_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three most and least valuable players of an estimate."""
    phi = estimators.gap_plain(spark, players.vote_nations(spark, sf_dir, 12), 3000, 11).persist()
    high = phi.orderBy(F.desc("phi"), "player_id").limit(3).withColumn("end", F.lit("top"))
    low = phi.orderBy("phi", "player_id").limit(3).withColumn("end", F.lit("bottom"))
    return _r(high.unionByName(low).select("end", "player_id", "phi"), "phi")


_OWN = (curves_vote12, curves_air12, curves_vote_suppliers, curves_vote_parts, curves_air500, curves_lang3_knn, curves_quality2_svm, curves_lang3_full, curves_lang3_svm_full, curves_quality2_full, curves_quality2_svm_full, long_run_lang3, runtime_large, pilot_sizes_vote12, pilot_sizes_air12, pilot_sizes_vote_suppliers, pilot_sizes_vote_parts, pilot_sizes_air500, pilot_sizes_lang3, pilot_sizes_quality2, time_to_rmse_vote12, time_to_rmse_vote_suppliers, time_to_rmse_vote_parts, time_to_rmse_air500, time_to_rmse_lang3, time_to_rmse_quality2, runtime_by_players, runtime_quality2, shared_matrix_vote12, shared_matrix_air12, shared_matrix_random6, variance_ratio_complement_vote12, variance_sum_random6, variance_ratio_vote12, bias_random6, success_rate_vote12, variance_ratio_random6, success_rate_random6, error_curves_random6, estimate_until_vote12, data_selection_vote12)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in _OWN}


@lru_cache(maxsize=4)
def _replicates_as_values(methods: tuple[str, ...], m: int, reps: int) -> str:
    """CTEs for the game of random utilities: runs (method, m, rep, player_id, phi) of the array forms, and the exact values."""
    game = Game(6, Table.random(6, 5), "random6")
    rows = (f"('{k}', {m}, {rep}, {i}, {float(x)!r}::DOUBLE)" for k in methods for rep in range(reps) for i, x in enumerate(kernels.METHODS[k](game, m, 1_000_003 + rep)))
    true = ", ".join(f"({i}, {float(x)!r}::DOUBLE)" for i, x in enumerate(kernels.exact_by_subsets(game)))
    return f"WITH runs(method, m, rep, player_id, phi) AS (VALUES {', '.join(rows)}), truth(player_id, phi) AS (VALUES {true})"


@lru_cache(maxsize=1)
def _replicates_of_lines(m: int, reps: int, n: int = 6) -> str:
    """CTEs for the game of random worths of order lines: runs (method, m, rep, player_id, phi) from the array forms' draws, counted by bit mask, and truth."""
    import numpy as np

    game, bits = Game(n, Table([0.0] * (1 << n))), 1 << np.arange(n)
    drawn = {"gap_plain": lambda seed: kernels.draw(np.random.default_rng(seed), n, m, probabilities(n)), "gap_strat": lambda seed: kernels._strat_draws(game, m, seed)}
    rows = ", ".join(f"('{k}', {rep}, {np.bincount(f(1_000_003 + rep) @ bits, minlength=1 << n).tolist()})" for k, f in drawn.items() for rep in range(reps))
    weight = f"factorial((a.k - 1)::INTEGER)::DOUBLE * factorial(({n} - a.k)::INTEGER)::DOUBLE / factorial({n})::DOUBLE"
    return f"""WITH cents AS (SELECT l_orderkey % {1 << n} AS mask, sum(round(l_extendedprice * 100)::BIGINT) AS c FROM lineitem WHERE l_orderkey IS NOT NULL GROUP BY 1),
w AS (SELECT range AS mask, bit_count(range)::BIGINT AS k, CASE WHEN range = 0 THEN 0.3e0 ELSE (coalesce(c, 0) % {players.RESIDUE})::DOUBLE / {players.RESIDUE}e0 END AS u FROM range({1 << n}) LEFT JOIN cents ON mask = range),
ids AS (SELECT range::INTEGER AS id FROM range({n})), total AS (SELECT max(u) FILTER (mask = {(1 << n) - 1}) - 0.3e0 AS total FROM w),
truth AS (SELECT id AS player_id, sum(({weight}) * (a.u - b.u)) AS phi FROM w a JOIN ids ON (a.mask >> id) & 1 = 1 JOIN w b ON b.mask = a.mask - (1 << id) GROUP BY 1),
drawn(method, rep, counts) AS (VALUES {rows}),
d AS (SELECT method, rep, mask, u, CASE WHEN method = 'gap_strat' THEN k ELSE 0 END AS k, counts[mask + 1] AS c FROM drawn, w WHERE counts[mask + 1] > 0),
means AS (SELECT method, rep, i.id AS i, j.id AS j, k, sum(c * u) / sum(c) AS mean FROM d JOIN ids i ON (mask >> i.id) & 1 = 1 JOIN ids j ON (mask >> j.id) & 1 = 0 GROUP BY ALL),
gaps AS (SELECT method, rep, id, sum(CASE WHEN id = i THEN mean ELSE -mean END) / CASE WHEN method = 'gap_strat' THEN {n - 1} ELSE 1 END AS gap FROM means JOIN ids ON id = i OR id = j GROUP BY 1, 2, 3),
runs AS (SELECT method, {m} AS m, rep, id AS player_id, (gap + total) / {n} AS phi FROM gaps, total)"""


def oracle_sql() -> dict[str, str]:
    from fairshare import sqltext

    plain = sqltext.gap_plain("vote12", 3000, 11).replace(", 9) AS phi", ", 12) AS phi")
    four = _replicates_as_values(("gap_plain", "anchor_plain", "utility_reuse", "complement_mc"), 2000, 200)
    two = _replicates_of_lines(400, 500)
    spread = "v AS (SELECT method, m, sum(w) AS variance FROM (SELECT method, m, player_id, var_samp(phi) AS w FROM runs GROUP BY 1, 2, 3) GROUP BY 1, 2)"
    each = "e AS (SELECT method, m, rep, avg(abs(r.phi - t.phi)) AS mean_error, sqrt(avg((r.phi - t.phi) * (r.phi - t.phi))) AS rmse, max(abs(r.phi - t.phi)) AS max_error FROM runs r JOIN truth t USING (player_id) GROUP BY 1, 2, 3)"
    return {
        "variance_sum_random6": f"{four}, {spread} SELECT method, m::BIGINT AS m, round(variance, 9) AS variance FROM v",
        "variance_ratio_random6": f"{four}, {spread} SELECT a.m::BIGINT AS m, round(a.variance / b.variance, 9) AS ratio FROM v a JOIN v b ON a.m = b.m AND a.method = 'gap_plain' AND b.method = 'utility_reuse'",
        "bias_random6": f"""{two}, p AS (SELECT method, m, player_id, avg(phi) AS mean, stddev_samp(phi) AS sd, count(*) AS reps FROM runs GROUP BY 1, 2, 3)
SELECT method, m::BIGINT AS m, player_id::INTEGER AS player_id, round(mean - t.phi, 9) AS bias, round((mean - t.phi) / (sd / sqrt(reps)), 9) AS z FROM p JOIN truth t USING (player_id)""",
        "success_rate_random6": f"{two}, {each} SELECT method, m::BIGINT AS m, round(avg(CASE WHEN rmse <= 0.02 THEN 1e0 ELSE 0e0 END), 9) AS rate FROM e GROUP BY 1, 2",
        "error_curves_random6": f"{two}, {each} SELECT method, m::BIGINT AS m, round(avg(mean_error), 9) AS mean_error, round(avg(rmse), 9) AS rmse, round(avg(max_error), 9) AS max_error FROM e GROUP BY 1, 2",
        "data_selection_vote12": f"""WITH e AS ({plain})
SELECT 'top' AS "end", player_id, round(phi, 9) AS phi FROM (SELECT * FROM e ORDER BY phi DESC, player_id LIMIT 3)
UNION ALL SELECT 'bottom', player_id, round(phi, 9) FROM (SELECT * FROM e ORDER BY phi, player_id LIMIT 3)""",
    }
