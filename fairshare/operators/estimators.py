"""The estimators as DataFrame plans over portable draws. Each gives (player_id, phi); budgets are evaluations of the utility.

Where a method's first step decides its second (adaptive allocation) the driver sees one number per size, never per draw.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.functions import kernels
from fairshare.operators import matrix
from fairshare.operators.accumulate import anchor_stats, gram_rows, pairs_sql
from fairshare.operators.evaluate import evaluate
from fairshare.plans import allocate, cover
from fairshare.plans.draws import draw_coalitions, draw_ids, everyone, fixed_draws, hash32, mirrored, order_of
from fairshare.plans.model import BudgetError, Game
from fairshare.plans.sizes import harmonic, probabilities, size_of
from fairshare.shipping import ship


def _one_player(spark: SparkSession, game: Game) -> DataFrame:
    return spark.createDataFrame([(0, game.total)], "player_id int, phi double")


def _all_players(phi: DataFrame, spark: SparkSession, n: int, rest: float) -> DataFrame:
    """Players without a single row get ``rest``."""
    every = spark.range(n).select(F.col("id").cast("int").alias("player_id"))
    return every.join(phi, "player_id", "left").select("player_id", F.coalesce("phi", F.lit(rest)).alias("phi"))


def plain_evaluations(spark: SparkSession, game: Game, m: int, seed: int, law: str = "pair") -> DataFrame:
    return evaluate(draw_coalitions(spark, game.n, m, seed, law), game)


#: Players above which pair statistics come from Gram products: the relational form lists k (n - k) pairs a draw.
GRAM_FROM = 64


def pair_statistics(evals: DataFrame, n: int, accumulator: str = "auto") -> DataFrame:
    """(i, j, cnt, sum, sumsq) by the relational form ("sql") or by products ("gram"); both say the same."""
    if accumulator == "sql" or accumulator == "auto" and n <= GRAM_FROM:
        return pairs_sql(evals, n)
    from fairshare.operators import blocks

    return blocks.pairs_gram(blocks.gram_of(evals, n), n).select("i", "j", "cnt", "sum", "sumsq")


def gap_plain(spark: SparkSession, game: Game, m: int, seed: int = 7, on_missing: str = "zero", accumulator: str = "auto") -> DataFrame:
    """Directed means over all draws that split a pair. ``on_missing``: an unseen side counts 0, or raises ("error")."""
    if game.n == 1:
        return _one_player(spark, game)
    stats = pair_statistics(plain_evaluations(spark, game, m, seed), game.n, accumulator)
    if on_missing == "error" and not matrix.unseen_pairs(spark, stats, game.n).isEmpty():
        raise BudgetError("some pairs were never split")
    return _all_players(matrix.recover_full(matrix.gaps_plain(stats), game.n, game.total), spark, game.n, game.total / game.n)


def stratified_draws(spark: SparkSession, game: Game, m: int, seed: int, fill: str = "greedy", skip_exact_ends: bool = False) -> DataFrame:
    """The start (unless ``fill`` is "off"), whole or as much of it as ``m`` affords, and then draws by the pair law, ids after it."""
    n = game.n
    law = "pair_inner" if skip_exact_ends and n > 3 else "pair"
    if fill == "off":
        return draw_coalitions(spark, n, m, seed, law)
    counts = cover.cover_counts(spark, n, seed, fill)
    take = cover.affordable(counts, n, m)
    start = cover.cover_plan(spark, n, seed, fill, start=1 << 40)
    if sum(take.values()) < 2 * sum(a + b for a, b in counts.values()):
        nth = F.row_number().over(Window.partitionBy("k").orderBy(F.desc("origin"), "draw_id"))  # seed blocks first; a size's start
        start = start.withColumn("_nth", nth).where(F.col("_nth") <= F.create_map(*[F.lit(x) for kv in take.items() for x in kv])[F.col("k")])
    return start.select("draw_id", "k", "members").unionByName(draw_coalitions(spark, n, m - sum(take.values()), seed, law))


def gap_strat(spark: SparkSession, game: Game, m: int, seed: int = 7, fill: str = "greedy", skip_exact_ends: bool = False, on_missing: str = "zero") -> DataFrame:
    """Directed means per size, each size with equal weight. ``on_missing``: a cell never seen counts 0 ("zero"), its size's mean
    ("stratum_mean"), or raises ("error"); with the whole start no cell is missing."""
    if game.n == 1:
        return _one_player(spark, game)
    evals = evaluate(stratified_draws(spark, game, m, seed, fill, skip_exact_ends), game)
    return _stratified(spark, game, evals, on_missing)


def _every_cell(spark: SparkSession, stats: DataFrame, evals: DataFrame, n: int, on_missing: str) -> DataFrame:
    """Cells (k, i, j) with those never seen filled in by their size's mean, or a refusal to go on."""
    cells = spark.range(1, n).select(F.col("id").cast("int").alias("k"), F.explode(everyone(n)).alias("i")).select("k", "i", F.explode(everyone(n)).alias("j")).where("i != j")
    lost = cells.join(stats, ["k", "i", "j"], "left_anti")
    if on_missing == "error":
        if not lost.isEmpty():
            raise BudgetError("some pairs were never split in some size")
        return stats
    middle = evals.groupBy("k").agg(F.avg("u").alias("sum"))
    filled = lost.join(middle, "k").select("k", "i", "j", F.lit(1).cast("long").alias("cnt"), "sum", (F.col("sum") * F.col("sum")).alias("sumsq"))
    return stats.unionByName(filled)


def _stratified(spark: SparkSession, game: Game, evals: DataFrame, on_missing: str = "zero") -> DataFrame:
    stats = pairs_sql(evals, game.n, by_size=True)
    if on_missing != "zero":
        stats = _every_cell(spark, stats, evals, game.n, on_missing)
    gaps = matrix.gaps_strat(stats, game.n)
    return _all_players(matrix.recover_full(gaps, game.n, game.total), spark, game.n, game.total / game.n)


def size_variances(evals: DataFrame, n: int) -> dict[int, float]:
    """Per size its cells' variances added up; the utility is centred by its size's mean, so that sums of squares do not cancel."""
    middle = evals.groupBy(F.col("k").alias("_k")).agg(F.avg("u").alias("_mid"))
    centred = evals.join(F.broadcast(middle), F.col("k") == F.col("_k")).withColumn("u", F.col("u") - F.col("_mid"))  # n - 1 rows on that side
    cells = pairs_sql(centred, n, by_size=True)
    spread = F.greatest(F.col("sumsq") - F.col("sum") * F.col("sum") / F.col("cnt"), F.lit(0.0))
    per = cells.groupBy("k").agg(
        F.sum(F.when(F.col("cnt") > 1, spread / (F.col("cnt") - 1)).otherwise(0.0)).alias("seen"),
        F.sum(F.when(F.col("cnt") > 1, spread).otherwise(0.0)).alias("sq"),
        F.sum(F.when(F.col("cnt") > 1, F.col("cnt") - 1).otherwise(0)).alias("df"),
        F.sum(F.when(F.col("cnt") > 1, 1).otherwise(0)).alias("many"),
    )
    out = {k: 0.0 for k in range(1, n)}
    for r in per.collect():  # one row per size
        pooled = r["sq"] / r["df"] if r["df"] else 0.0
        out[r["k"]] = r["seen"] + pooled * (n * (n - 1) - r["many"])
    return out


def gap_adaptive(spark: SparkSession, game: Game, m: int, m_init: int | None = None, seed: int = 7, allocation: str = "random", fill: str = "greedy", combine: str = "pooled") -> DataFrame:
    """A stratified pilot of ``m_init``, then the rest by the learned law. ``combine``: "pooled" means over all draws, or
    "weighted_fixed", the two runs' values by their budgets."""
    if game.n == 1:
        return _one_player(spark, game)
    m_init = m_init or m // 2
    pilot = evaluate(stratified_draws(spark, game, m_init, seed, fill), game).persist()
    weights = allocate.stratum_weights(game.n, size_variances(pilot, game.n))
    law = probabilities(game.n, "weights", {k: w if w > 1e-9 else 0.0 for k, w in weights.items()})
    if allocation == "fixed":
        more = fixed_draws(spark, game.n, allocate.largest_remainder(law, m - m_init), seed, start=m_init)
    else:
        more = draw_coalitions(spark, game.n, m - m_init, seed, law, start=m_init)
    main = evaluate(more, game)
    if combine == "pooled":
        return _stratified(spark, game, pilot.unionByName(main))
    share = m_init / m
    both = _stratified(spark, game, pilot).withColumn("w", F.lit(share)).unionByName(_stratified(spark, game, main).withColumn("w", F.lit(1 - share)))
    return both.groupBy("player_id").agg(F.sum(F.col("phi") * F.col("w")).alias("phi"))


def gap_fixed(spark: SparkSession, game: Game, allocation: dict[int, int], seed: int = 7) -> DataFrame:
    """Exactly ``allocation[k]`` draws of each size."""
    return _stratified(spark, game, evaluate(fixed_draws(spark, game.n, allocation, seed), game))


def anchor_plain(spark: SparkSession, game: Game, m: int, seed: int = 7, anchor: int = 0) -> DataFrame:
    """The same draws as :func:`gap_plain`, but only the anchor's row of gaps."""
    if game.n == 1:
        return _one_player(spark, game)
    stats = anchor_stats(plain_evaluations(spark, game, m, seed), game.n, anchor)
    signed = F.when(F.col("has"), F.col("sum") / F.col("cnt")).otherwise(-F.col("sum") / F.col("cnt"))
    row = _full_row(spark, stats.groupBy("j").agg(F.sum(signed).alias("gap")), game.n, anchor)
    return matrix.recover_anchor(row, game.n, game.total, anchor)


def _full_row(spark: SparkSession, row: DataFrame, n: int, anchor: int) -> DataFrame:
    every = spark.range(n).select(F.col("id").cast("int").alias("j")).where(F.col("j") != anchor)
    return every.join(row, "j", "left").select("j", F.coalesce("gap", F.lit(0.0)).alias("gap"))


def anchor_start_plan(spark: SparkSession, n: int, seed: int, anchor: int = 0, start: int = 1 << 40) -> DataFrame:
    """(draw_id, k, members, fed): the anchor methods' start, made in tasks size by size."""

    def plan(frames):
        import pandas as pd

        for pdf in frames:
            for k in pdf["id"]:
                found = zip(*kernels.anchor_start_of(n, int(k), seed, anchor), strict=True)
                rows = [(start + int(k) * 1_000_000 + t, int(k), np.flatnonzero(b).tolist(), np.flatnonzero(f).tolist()) for t, (b, f) in enumerate(found)]
                yield pd.DataFrame(rows, columns=["draw_id", "k", "members", "fed"])

    ship(spark)
    sizes = spark.range(1, n, numPartitions=max(1, min(n - 1, 2 * spark.sparkContext.defaultParallelism)))
    return sizes.mapInPandas(plan, "draw_id long, k int, members array<int>, fed array<int>")


def anchor_strat(spark: SparkSession, game: Game, m: int, seed: int = 7, anchor: int = 0) -> DataFrame:
    """Exact end sizes, blocks over the other players (four evaluations each), then draws of sizes 2 .. n-2."""
    n = game.n
    if n < 4:
        from fairshare.operators.exact import by_subsets

        return by_subsets(spark, game)
    cost = sum(kernels.anchor_start_sizes(n).values())
    if m < cost:
        raise BudgetError(f"{m} evaluations; the start alone takes {cost}")
    main = draw_coalitions(spark, n, m - cost, seed, "pair_inner").withColumn("fed", everyone(n))
    start = anchor_start_plan(spark, n, seed, anchor)
    evals = evaluate(start.unionByName(main), game)
    with_anchor = F.array_contains("members", anchor)
    split = F.when(with_anchor, F.array_except(everyone(n), F.col("members"))).otherwise(F.col("members"))
    cells = evals.select("k", "u", with_anchor.alias("has"), F.explode(F.array_intersect(split, F.col("fed"))).alias("j")).groupBy("k", "j", "has").agg(F.avg("u").alias("mean"))
    row = cells.groupBy("j").agg((F.sum(F.when(F.col("has"), F.col("mean")).otherwise(-F.col("mean"))) / (n - 1)).alias("gap"))
    return matrix.recover_anchor(_full_row(spark, row, n, anchor), n, game.total, anchor)


def pair_direct_draws(spark: SparkSession, n: int, m: int, seed: int) -> DataFrame:
    """(draw_id, i, j, base): pairs in turn, and a coalition without both, of uniform size."""
    pairs = [(i, j) for i in range(n) for j in range(i + 1, n)]
    at = (F.pmod("draw_id", F.lit(len(pairs))) + 1).cast("int")
    text = F.col("draw_id").cast("string")
    size = size_of(hash32(seed, "k", text), {k: 1.0 / (n - 1) for k in range(n - 1)})
    rows = draw_ids(spark, m // 2).select("draw_id", F.element_at(F.array(*[F.lit(i) for i, _ in pairs]), at).alias("i"), F.element_at(F.array(*[F.lit(j) for _, j in pairs]), at).alias("j"), size.alias("k"))
    pool = F.filter(everyone(n), lambda x: (x != F.col("i")) & (x != F.col("j")))
    return rows.select("draw_id", "i", "j", "k", F.when(F.col("k") > 0, F.slice(order_of(pool, F.lit(str(seed)), F.lit("p"), text), F.lit(1), F.col("k"))).otherwise(F.array().cast("array<int>")).alias("base"))


def pair_direct(spark: SparkSession, game: Game, m: int, seed: int = 7) -> DataFrame:
    """Each pair's gap by itself: two evaluations feed one pair."""
    draws = pair_direct_draws(spark, game.n, m, seed)
    first = evaluate(draws.withColumn("members", F.array_append("base", F.col("i"))), game).withColumnRenamed("u", "u_i")
    both = evaluate(first.withColumn("members", F.array_append("base", F.col("j"))), game)
    gap = both.groupBy("i", "j").agg(F.avg(F.col("u_i") - F.col("u")).alias("g"))
    gaps = gap.select("i", "j", F.col("g").alias("gap")).unionByName(gap.select(F.col("j").alias("i"), F.col("i").alias("j"), (-F.col("g")).alias("gap")))
    return _all_players(matrix.recover_full(gaps, game.n, game.total), spark, game.n, game.total / game.n)


def gap_plain_linear(spark: SparkSession, game: Game, m: int, seed: int = 7, centre: float = 0.0) -> DataFrame:
    """Expected counts instead of those seen: one sum per player, no pair state; unbiased for any fixed ``centre``."""
    n = game.n
    evals = plain_evaluations(spark, game, m, seed)
    rows = evals.select((F.col("u") - centre).alias("v"), "k", "members", F.explode(everyone(n)).alias("player_id"))
    term = F.col("v") * (F.when(F.array_contains("members", F.col("player_id")), n).otherwise(0) - F.col("k"))
    return rows.groupBy("player_id").agg((F.sum(term) * (2 * harmonic(n - 1) / (n * m)) + game.total / n).alias("phi"))


def marginal_mc(spark: SparkSession, game: Game, m: int, seed: int = 7, unit: str = "evals") -> DataFrame:
    """Average gain of a player over the players before it in random orders; n evaluations an order. ``m`` counts evaluations or
    whole orders (``unit="orders"``)."""
    n = game.n
    orders = draw_ids(spark, m if unit == "orders" else max(1, m // n)).select("draw_id", order_of(everyone(n), F.lit(str(seed)), F.lit("o"), F.col("draw_id").cast("string")).alias("o"))
    if game.utility.is_decomposable and game.utility.column(F.col("o")) is not None:
        # every prefix once, inside the row
        gains = orders.select("o", F.transform(F.sequence(F.lit(0), F.lit(n)), lambda p: game.utility.column(F.slice("o", F.lit(1), p))).alias("us"))
        rows = gains.select(F.posexplode_outer("o").alias("pos", "player_id"), "us").select("player_id", (F.get("us", F.col("pos") + 1) - F.get("us", F.col("pos"))).alias("gain"))
    else:
        steps = orders.select("draw_id", F.posexplode_outer("o").alias("pos", "player_id"), "o").withColumn("members", F.slice("o", F.lit(1), F.col("pos") + 1))
        before = F.lag("u", 1, game.empty).over(Window.partitionBy("draw_id").orderBy("pos"))
        rows = evaluate(steps, game).select("player_id", (F.col("u") - before).alias("gain"))
    return rows.groupBy("player_id").agg(F.avg("gain").alias("phi"))


def utility_reuse(spark: SparkSession, game: Game, m: int, seed: int = 7, recenter: bool = False) -> DataFrame:
    """A dummy (player n) joins; a value is H_n times the mean over draws with the player less that over draws with the dummy."""
    n = game.n
    evals = evaluate(draw_coalitions(spark, n + 1, m, seed, probabilities(n, "pair_plus")), game, players=n)
    mean = evals.select("u", F.explode_outer("members").alias("player_id")).groupBy("player_id").agg(F.avg("u").alias("mean")).persist()  # n + 1 rows, read twice
    dummy = mean.where(F.col("player_id") == n).agg(F.max("mean")).first()[0] or 0.0  # one number
    phi = mean.where(F.col("player_id") < n).select("player_id", ((F.col("mean") - dummy) * harmonic(n)).alias("phi"))
    phi = _all_players(phi, spark, n, -dummy * harmonic(n))
    if recenter:
        off = (game.total - phi.agg(F.sum("phi")).first()[0]) / n
        phi = phi.withColumn("phi", F.col("phi") + off)
    return phi


def complement_evaluations(spark: SparkSession, game: Game, m: int, seed: int) -> DataFrame:
    """(draw_id, k, members, cc): a coalition's utility less its complement's; two evaluations a draw."""
    n = game.n
    first = evaluate(draw_coalitions(spark, n, m // 2, seed, "uniform"), game).withColumnsRenamed({"members": "_s", "u": "_u"})
    both = evaluate(first.withColumn("members", F.array_except(everyone(n), F.col("_s"))), game)
    return both.select("draw_id", "k", F.col("_s").alias("members"), (F.col("_u") - F.col("u")).alias("cc"))


def complement_mc(spark: SparkSession, game: Game, m: int, seed: int = 7, stratified: bool = True) -> DataFrame:
    n = game.n
    rows = complement_evaluations(spark, game, m, seed).select("k", "cc", "members", F.explode(everyone(n)).alias("player_id")).withColumn("b", F.array_contains("members", F.col("player_id")))
    if not stratified:
        w = F.when(F.col("b"), F.lit(1.0) / F.col("k")).otherwise(F.lit(1.0) / (F.lit(n) - F.col("k")))
        signed = F.when(F.col("b"), F.col("cc")).otherwise(-F.col("cc"))
        return rows.groupBy("player_id").agg((((n - 1) * F.sum(w * signed) / F.sum(w) + game.total) / n).alias("phi"))
    side, signed = F.when(F.col("b"), F.col("k")).otherwise(F.lit(n) - F.col("k")), F.when(F.col("b"), F.col("cc")).otherwise(-F.col("cc"))
    cells = rows.groupBy("player_id", side.alias("s")).agg(F.sum(signed).alias("sum"), F.count(F.lit(1)).alias("cnt"))
    # a cell never seen takes its size's mean: small sides are worth less, so leaving out those not seen would raise all values
    middle = cells.groupBy("s").agg((F.sum("sum") / F.sum("cnt")).alias("middle")).select("s", "middle", F.explode(everyone(n)).alias("player_id"))
    filled = middle.join(cells, ["s", "player_id"], "left").select("player_id", F.coalesce(F.col("sum") / F.col("cnt"), "middle").alias("mean"))
    phi = filled.groupBy("player_id").agg(((F.sum("mean") + game.total) / (F.count(F.lit(1)) + 1)).alias("phi"))
    return _all_players(phi, spark, n, game.total)


def kernel_moments(spark: SparkSession, game: Game, m: int, seed: int = 7, paired: bool = False) -> DataFrame:
    """(i, j, a, moment): mean of z_i z_j, and on the diagonal the mean of z_i (v - v(empty))."""
    n = game.n
    draws = draw_coalitions(spark, n, m // 2 if paired else m, seed)
    if paired:
        draws = draws.unionByName(mirrored(draws, n))
    rows = gram_rows(evaluate(draws, game), n)
    count = 2 * (m // 2) if paired else m
    return rows.select("i", "j", (F.col("both") / F.lit(count)).alias("a"), F.when(F.col("i") == F.col("j"), (F.col("u_both") - F.col("both") * F.lit(game.empty)) / F.lit(count)).alias("moment"))


def kernel_wls(spark: SparkSession, game: Game, m: int, seed: int = 7, paired: bool = False, gram: str = "sample", ridge: float = 0.0) -> DataFrame:
    """Weighted least squares of the utility on membership; the n x n system is solved on the driver."""
    n = game.n
    a, moment = np.zeros((n, n)), np.zeros(n)
    for r in kernel_moments(spark, game, m, seed, paired).collect():
        a[r["i"], r["j"]] = r["a"]
        if r["i"] == r["j"]:
            moment[r["i"]] = r["moment"]
    phi = kernels.kernel_solve(kernels.exact_gram(n) if gram == "exact" else a, moment, game.total, ridge)
    return spark.createDataFrame([(i, float(x)) for i, x in enumerate(phi)], "player_id int, phi double")


def kernel_wls_paired(spark: SparkSession, game: Game, m: int, seed: int = 7, **options) -> DataFrame:
    return kernel_wls(spark, game, m, seed, paired=True, **options)


METHODS = {f.__name__: f for f in (gap_plain, gap_strat, gap_adaptive, anchor_plain, anchor_strat, pair_direct, gap_plain_linear, marginal_mc, utility_reuse, complement_mc, kernel_wls, kernel_wls_paired)}
