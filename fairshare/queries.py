"""The reference's methods, baselines, measures and workloads as queries over the given tables, with SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare import sqltext, surface, workloads
from fairshare.functions import queryutility
from fairshare.functions.utilities import Additive, Affine
from fairshare.operators import baselines, blocks, estimators, exact, matrix, metrics, theory
from fairshare.operators.accumulate import pairs_sql
from fairshare.operators.evaluate import distinct_evaluations, evaluate
from fairshare.plans import allocate, cover
from fairshare.plans.draws import draw_coalitions
from fairshare.plans.model import Game
from fairshare.shipping import ship
from fairshare.sources import players

M, SEED = 3000, 11
GAMES: dict[str, Callable[[SparkSession, str], object]] = {
    "vote12": lambda s, d: players.vote_nations(s, d, 12),
    "vote25": players.vote_all_nations,
    "air12": lambda s, d: players.airport(s, d, 12),
    "types6": players.vote_types,
    "mix6": lambda s, d: combined_types(s, d),
    "regions": players.additive_regions,
}


#: The estimators and baselines that run on games of whole tables, with their options there.
WHOLE: dict[str, dict] = {
    "gap_plain": {}, "gap_strat": {}, "gap_adaptive": {}, "anchor_plain": {}, "anchor_strat": {}, "pair_direct": {}, "gap_plain_linear": {"centre": 0.5},
    "marginal_mc": {}, "utility_reuse": {}, "complement_mc": {}, "kernel_wls": {}, "kernel_wls_paired": {},
}


def combined_types(spark: SparkSession, sf_dir: str) -> Game:
    """A sum of scaled and shifted games: 300 for a majority of the six types, and the members' weights, and 5."""
    vote = players.vote_types(spark, sf_dir)
    weights = vote.utility.weights
    return Game(vote.n, Affine(vote.utility, 300.0, 5.0) + Additive(weights), "mix6", vote.keys)


def rounded(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) + F.lit(0.0) for c in columns})


def _phi(df: DataFrame) -> DataFrame:
    return rounded(df.select(F.col("player_id").cast("int").alias("player_id"), "phi"), "phi")


def _estimate(method: str, game: str, m: int = M, **options):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _phi(estimators.METHODS[method](spark, GAMES[game](spark, sf_dir), m, seed=SEED, **options))

    return run


def _exact(form, game: str, **options):
    return lambda s, d: _phi(form(s, GAMES[game](s, d), **options))


def exact_gap_matrix_types6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(exact.gap_matrix(spark, GAMES["types6"](spark, sf_dir)), "gap").where("i != j")


def exact_gap_strata_types6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(exact.gap_matrix(spark, GAMES["types6"](spark, sf_dir), form="strata"), "gap").where("i != j")


def exact_airport_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(exact.airport(players.part_costs(spark, sf_dir)))


def exact_voting_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(exact.voting(spark, players.vote_suppliers(spark, sf_dir)))


def exact_voting_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(exact.voting(spark, players.vote_parts(spark, sf_dir)))


def exact_voting_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(exact.voting(spark, GAMES["vote12"](spark, sf_dir)))


def exact_voting_vote25(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(exact.voting(spark, players.vote_nations(spark, sf_dir, 25)))


def state_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counted, on airport games: 3 n^2, n (n - 1), 4 n and 4 n (n - 1)."""
    return metrics.state_table(spark, lambda n: players.airport(spark, sf_dir, n), [12, 40, 80])


def exact_coverage_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(exact.coverage(players.part_facts(spark, sf_dir)).select(F.col("owner").alias("l_suppkey"), "phi"), "phi").withColumn("phi", F.round("phi", 6))


def exact_sessions_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.sessions(players.user_sessions(spark, sf_dir)).select(F.col("owner").alias("event_type"), F.round("phi", 4).alias("phi"))


def exact_knn_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All labelled documents; at 399 of them the SQL has the same rows."""
    rows = players.all_labelled(spark, sf_dir)
    train = rows.where("split = 'train'").select(F.col("row_id").alias("player_id"), "x", "y")
    valid = rows.where("split = 'valid'").select("row_id", "x", "y")
    return rounded(exact.knn_whole(train, valid).select(F.col("player_id").alias("doc_id"), "phi"), "phi")


def recover_forms_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three recoveries of one estimated matrix: they must agree."""
    game = GAMES["vote12"](spark, sf_dir)
    gaps = matrix.gaps_plain(pairs_sql(estimators.plain_evaluations(spark, game, M, SEED), game.n)).persist()
    full = matrix.recover_full(gaps, game.n, game.total).withColumn("form", F.lit("full"))
    linear = matrix.recover_linear(gaps, game.n, game.total).withColumn("form", F.lit("linear"))
    lsq = matrix.recover_lsq(gaps, game.n, game.total).withColumn("form", F.lit("least_squares"))
    return rounded(full.unionByName(linear).unionByName(lsq).select("form", F.col("player_id").cast("int").alias("player_id"), "phi"), "phi")


def gap_fixed_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return _phi(estimators.gap_fixed(spark, game, allocate.plan(game.n, 1200, "equal"), SEED))


def kernel_moments_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(estimators.kernel_moments(spark, GAMES["vote12"](spark, sf_dir), M, SEED), "a", "moment")


def kernel_moments_paired_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(estimators.kernel_moments(spark, GAMES["vote12"](spark, sf_dir), M, SEED, paired=True), "a", "moment")


def pair_stats_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return pairs_sql(estimators.plain_evaluations(spark, game, M, SEED), game.n)


def pair_stats_gram_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return blocks.pairs_gram(blocks.gram_of(estimators.plain_evaluations(spark, game, M, SEED), game.n), game.n).select("i", "j", "cnt", "sum", "sumsq")


def updates_per_eval_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(metrics.updates_per_eval(draw_coalitions(spark, 12, M, SEED), 12), "seen", "expected", "printed")


def eval_counts_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return distinct_evaluations(estimators.plain_evaluations(spark, GAMES["vote12"](spark, sf_dir), M, SEED))


def errors_gap_plain_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return rounded(metrics.errors(estimators.gap_plain(spark, game, M, SEED), exact.by_subsets(spark, game)), "mean_error", "rmse", "max_error")


def matrix_check_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return rounded(metrics.check_matrix(estimators.plain_evaluations(spark, game, M, SEED), game.n), "violation")


def influence_se_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return rounded(metrics.influence_se(estimators.plain_evaluations(spark, game, M, SEED), game), "phi", "se")


def rank_corr_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return rounded(metrics.rank_corr(estimators.gap_strat(spark, game, M, SEED, fill="off"), exact.by_subsets(spark, game)), "spearman")


def efficiency_gap_reuse_vote12(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote12"](spark, sf_dir)
    return rounded(metrics.efficiency_gap(estimators.utility_reuse(spark, game, M, SEED), game.total), "residual")


def cover_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For as many players as the games of part types, of ten suppliers and of nations have."""
    suppliers = players.part_facts(spark, sf_dir).where("owner < 10").select("owner").distinct().count()
    sizes = [GAMES["types6"](spark, sf_dir).n, suppliers, *(GAMES[k](spark, sf_dir).n for k in ("vote12", "vote25"))]
    return rounded(metrics.cover_cost(spark, sizes), "four_n_ln_n")


def constraint_demo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With the orders' prices as noise; about 64 runs a bucket."""
    orders = players.read(spark, sf_dir, "orders").where("o_totalprice IS NOT NULL").select(F.col("o_orderkey").alias("key"), F.col("o_totalprice").alias("v"))
    return theory.constraint_of_values(orders, 10, 1.0, max(1, orders.count() // (28 * 64)))


def gap_plain_fast_air(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(blocks.gap_plain_fast(spark, players.airport(spark, sf_dir, 200), 20_000, SEED))


def gap_strat_fast_air(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(blocks.gap_strat_fast(spark, players.airport(spark, sf_dir, 60), 20_000, SEED))


def gap_adaptive_fast_air(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(blocks.gap_adaptive_fast(spark, players.airport(spark, sf_dir, 60), 20_000, SEED))


def anchor_plain_fast_air(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(blocks.anchor_plain_fast(spark, players.airport(spark, sf_dir, 200), 20_000, SEED))


def anchor_strat_fast_air(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(blocks.anchor_strat_fast(spark, players.airport(spark, sf_dir, 60), 20_000, SEED))


def _fast_air(name: str, n: int, m: int):
    """A fast form on the airport game."""
    return lambda s, d: _phi(baselines.FORMS[name](s, players.airport(s, d, n), m, SEED))


def learned_query(method: str, task: str, kind: str, m: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        game = players.learned(spark, sf_dir, task, kind, *workloads.small_sizes(task))
        draws = draw_coalitions(spark, game.n, m, SEED)
        if method == "gap_plain":
            evals = evaluate(draws, game, dedupe=True)
            return _phi(matrix.recover_full(matrix.gaps_plain(pairs_sql(evals, game.n)), game.n, game.total))
        return _phi(estimators.METHODS[method](spark, game, m, seed=SEED))

    return run


def coverage_estimate_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(estimators.gap_plain(spark, players.cover_parts(spark, sf_dir), M, SEED))


def errors_vote25(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, mean_error, rmse, max_error) of all estimators and baselines over all nations, against the exact values."""
    game = GAMES["vote25"](spark, sf_dir)
    true = exact.voting(spark, game).persist()
    parts = [metrics.errors(estimators.METHODS[k](spark, game, M, seed=SEED, **o), true).withColumn("method", F.lit(k)) for k, o in WHOLE.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return rounded(out.select("method", "mean_error", "rmse", "max_error"), "mean_error", "rmse", "max_error")


def matrix_check_vote25(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote25"](spark, sf_dir)
    return rounded(metrics.check_matrix(estimators.plain_evaluations(spark, game, M, SEED), game.n), "violation")


def influence_se_vote25(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote25"](spark, sf_dir)
    return rounded(metrics.influence_se(estimators.plain_evaluations(spark, game, M, SEED), game), "phi", "se")


def rank_corr_vote25(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote25"](spark, sf_dir)
    return rounded(metrics.rank_corr(estimators.gap_plain(spark, game, M, SEED), exact.voting(spark, game)), "spearman")


def efficiency_gap_reuse_vote25(spark: SparkSession, sf_dir: str) -> DataFrame:
    game = GAMES["vote25"](spark, sf_dir)
    return rounded(metrics.efficiency_gap(estimators.utility_reuse(spark, game, M, SEED), game.total), "residual")


def coverage_estimate_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coverage of all parts by all suppliers, estimated; pairs of suppliers are worked off in blocks, and parts stay in the tasks."""
    place = surface._suppliers(spark, sf_dir).persist()
    n = place.count()
    facts = players.part_facts(spark, sf_dir).where("item IS NOT NULL").join(place, "owner").select("item", "player_id")
    packed = blocks.packed_draws(spark, n, M, SEED)
    u, total = queryutility.coverage_of_packed(facts, packed, M)
    keys = place.select("player_id", F.col("owner").alias("l_suppkey"))
    return rounded(blocks.gap_plain_packed(spark, packed, u, total).join(keys, "player_id").select("l_suppkey", "phi"), "phi")


def session_estimate_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _phi(exact.by_subsets(spark, players.session_types(spark, sf_dir))).withColumn("phi", F.round("phi", 4))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found: dict[str, Callable[[SparkSession, str], DataFrame]] = {
        "exact_subsets_vote12": _exact(exact.by_subsets, "vote12"),
        "exact_subsets_air12": _exact(exact.by_subsets, "air12"),
        "exact_complements_vote12": _exact(exact.by_complements, "vote12"),
        "exact_combined_types6": _exact(exact.by_subsets, "mix6"),
        "exact_utilities_dummy_types6": _exact(exact.by_utilities, "types6"),
        "exact_permutations_types6": _exact(exact.by_permutations, "types6"),
        "exact_permutations_regions": lambda s, d: exact.by_permutations(s, GAMES["regions"](s, d)).select("player_id", F.round("phi", 2).alias("phi")),
        "gap_plain_vote12": _estimate("gap_plain", "vote12"),
        "gap_plain_air12": _estimate("gap_plain", "air12"),
        "gap_strat_vote12": _estimate("gap_strat", "vote12", fill="off"),
        "gap_strat_air12": _estimate("gap_strat", "air12", fill="off"),
        "gap_strat_cover_vote12": _estimate("gap_strat", "vote12"),
        "gap_strat_filled_vote12": _estimate("gap_strat", "vote12", m=300, fill="off", on_missing="stratum_mean"),
        "gap_adaptive_vote12": _estimate("gap_adaptive", "vote12"),
        "gap_adaptive_fixed_air12": _estimate("gap_adaptive", "air12", allocation="fixed"),
        "anchor_plain_vote12": _estimate("anchor_plain", "vote12"),
        "anchor_plain_air12": _estimate("anchor_plain", "air12", anchor=3),
        "anchor_strat_vote12": _estimate("anchor_strat", "vote12"),
        "pair_direct_vote12": _estimate("pair_direct", "vote12"),
        "gap_plain_linear_vote12": _estimate("gap_plain_linear", "vote12", centre=0.5),
        "marginal_mc_vote12": _estimate("marginal_mc", "vote12"),
        "marginal_mc_air12": _estimate("marginal_mc", "air12"),
        "utility_reuse_vote12": _estimate("utility_reuse", "vote12"),
        "utility_reuse_air12": _estimate("utility_reuse", "air12"),
        "complement_mc_vote12": _estimate("complement_mc", "vote12"),
        "complement_mc_plain_vote12": _estimate("complement_mc", "vote12", stratified=False),
        "kernel_wls_vote12": _estimate("kernel_wls", "vote12"),
        "kernel_wls_exact_gram_vote12": _estimate("kernel_wls", "vote12", gram="exact"),
        "kernel_wls_paired_vote12": _estimate("kernel_wls_paired", "vote12"),
        "gap_plain_quality2": learned_query("gap_plain", "quality2", "ls_svm", 1200),
        "gap_strat_lang3": learned_query("gap_strat", "lang3", "centroid", 2400),
        "complement_mc_lang3": learned_query("complement_mc", "lang3", "ls_svm", 1200),
        "gap_adaptive_quality2_knn": learned_query("gap_adaptive", "quality2", "knn", 3000),
        "gap_plain_quality2_svm": learned_query("gap_plain", "quality2", "svm", 300),
    }
    own = (exact_gap_matrix_types6, exact_gap_strata_types6, exact_airport_parts, exact_voting_suppliers, exact_voting_parts, exact_voting_vote12, exact_voting_vote25, state_cells, exact_coverage_parts, exact_sessions_types, exact_knn_quality, recover_forms_vote12, gap_fixed_vote12, kernel_moments_vote12, kernel_moments_paired_vote12, pair_stats_vote12, pair_stats_gram_vote12, updates_per_eval_vote12, eval_counts_vote12, errors_gap_plain_vote12, matrix_check_vote12, influence_se_vote12, rank_corr_vote12, efficiency_gap_reuse_vote12, cover_cost, constraint_demo, gap_plain_fast_air, gap_strat_fast_air, gap_adaptive_fast_air, anchor_plain_fast_air, anchor_strat_fast_air, coverage_estimate_parts, session_estimate_types, errors_vote25, matrix_check_vote25, influence_se_vote25, rank_corr_vote25, efficiency_gap_reuse_vote25, coverage_estimate_all)
    found |= {f.__name__: f for f in own}
    fast = {"marginal_fast_air": "marginal_mc", "reuse_fast_air": "utility_reuse", "complement_fast_air": "complement_mc", "kernel_fast_air": "kernel_wls", "kernel_paired_fast_air": "kernel_wls_paired"}
    found |= {k: _fast_air(v, 200, 20_000) for k, v in fast.items()}
    found |= {"gap_plain_fast_air500": _fast_air("gap_plain", 500, 50_000), "gap_strat_fast_air500": _fast_air("gap_strat", 500, 50_000)}
    found |= {f"{k}_{game}": _estimate(k, game, **o) for game in ("vote25", "types6", "regions") for k, o in WHOLE.items()}
    found |= workloads.queries() | surface.queries()

    def shipped(f):
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            ship(spark)
            return f(spark, sf_dir)

        return run

    return {k: shipped(f) for k, f in found.items()}


def oracle_sql() -> dict[str, str]:
    q = sqltext
    out = {
        "exact_subsets_vote12": q.exact("vote12"),
        "exact_subsets_air12": q.exact("air12"),
        "exact_complements_vote12": q.exact("vote12"),
        "exact_voting_vote12": q.exact("vote12"),
        "exact_utilities_dummy_types6": q.exact("types6"),
        "exact_permutations_types6": q.exact("types6"),
        "exact_permutations_regions": q.exact("regions").replace(", 9) AS phi", ", 2) AS phi"),
        "exact_gap_matrix_types6": q.exact_gaps("types6"),
        "exact_gap_strata_types6": q.exact_gaps("types6"),
        "gap_plain_vote12": q.gap_plain("vote12", M, SEED),
        "gap_plain_air12": q.gap_plain("air12", M, SEED),
        "gap_strat_vote12": q.gap_strat("vote12", M, SEED),
        "gap_strat_air12": q.gap_strat("air12", M, SEED),
        "gap_strat_cover_vote12": q.gap_strat_cover("vote12", M, SEED),
        "gap_adaptive_vote12": q.gap_adaptive("vote12", M, SEED),
        "anchor_strat_vote12": q.anchor_strat("vote12", M, SEED),
        "kernel_wls_vote12": q.kernel_wls("vote12", M, SEED),
        "gap_adaptive_fixed_air12": q.gap_adaptive("air12", M, SEED, fixed=True),
        "kernel_wls_exact_gram_vote12": q.kernel_wls("vote12", M, SEED, exact_gram=True),
        "kernel_wls_paired_vote12": q.kernel_wls("vote12", M, SEED, True),
        "gap_strat_filled_vote12": q.gap_strat_filled("vote12", 300, SEED),
        "anchor_plain_vote12": q.anchor_plain("vote12", M, SEED),
        "anchor_plain_air12": q.anchor_plain("air12", M, SEED, 3),
        "pair_direct_vote12": q.pair_direct("vote12", M, SEED),
        "gap_plain_linear_vote12": q.gap_plain_linear("vote12", M, SEED, 0.5),
        "marginal_mc_vote12": q.marginal_mc("vote12", M, SEED),
        "marginal_mc_air12": q.marginal_mc("air12", M, SEED),
        "utility_reuse_vote12": q.utility_reuse("vote12", M, SEED),
        "utility_reuse_air12": q.utility_reuse("air12", M, SEED),
        "complement_mc_vote12": q.complement_mc("vote12", M, SEED),
        "complement_mc_plain_vote12": q.complement_mc("vote12", M, SEED, False),
        "kernel_moments_vote12": q.kernel_moments("vote12", M, SEED),
        "kernel_moments_paired_vote12": q.kernel_moments("vote12", M, SEED, True),
        "updates_per_eval_vote12": q.updates("vote12", M, SEED),
        "eval_counts_vote12": q.eval_counts("vote12", M, SEED),
        "pair_stats_vote12": f"{q.draws('vote12', M, SEED)}, {q.pairs()} SELECT i, j, n AS cnt, s AS sum, q AS sumsq FROM acc",
        "exact_airport_parts": """WITH p AS (SELECT p_partkey::INTEGER AS id, p_size AS c FROM part), l AS (SELECT c, count(*) AS m FROM p GROUP BY c),
s AS (SELECT c, (c - coalesce(lag(c) OVER (ORDER BY c), 0)) / (sum(m) OVER (ORDER BY c DESC))::DOUBLE AS step FROM l),
f AS (SELECT c, sum(step) OVER (ORDER BY c) AS phi FROM s)
SELECT id AS player_id, round(phi, 9) AS phi FROM p JOIN f USING (c)""",
        "exact_coverage_parts": """WITH f AS (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem), d AS (SELECT l_partkey, count(*) AS d FROM f GROUP BY 1)
SELECT l_suppkey, round(sum(1e0 / d), 6) AS phi FROM f JOIN d USING (l_partkey) GROUP BY 1""",
        "exact_sessions_types": _SESSIONS + " SELECT event_type, round(sum(value / n), 4) AS phi FROM o GROUP BY 1",
    }
    whole = {
        "gap_plain": q.gap_plain, "gap_strat": q.gap_strat_cover, "gap_adaptive": q.gap_adaptive, "anchor_plain": q.anchor_plain, "anchor_strat": q.anchor_strat, "pair_direct": q.pair_direct,
        "gap_plain_linear": lambda *a: q.gap_plain_linear(*a, 0.5), "marginal_mc": q.marginal_mc, "utility_reuse": q.utility_reuse, "complement_mc": q.complement_mc, "kernel_wls": q.kernel_wls, "kernel_wls_paired": lambda *a: q.kernel_wls(*a, True),
    }
    out |= {f"{k}_{game}": f(game, M, SEED) for k, f in whole.items() for game in ("vote25", "types6")}
    out["exact_voting_vote25"] = q.voting(q.PLAYERS["vote25"])
    out["exact_voting_suppliers"] = q.voting(f"SELECT key AS id, w FROM ({q.SUPPLIERS})")
    out["exact_voting_parts"] = q.voting("SELECT p_partkey AS id, p_size AS w FROM part WHERE p_partkey < 51")
    out["exact_combined_types6"] = q.exact("mix6")
    fine = {k: out[f"{k}_vote25"].replace(", 9) AS phi", ", 15) AS phi") for k in whole}
    out["errors_vote25"] = f"WITH x AS ({out['exact_voting_vote25'].replace(', 9) AS phi', ', 15) AS phi')}) " + " UNION ALL ".join(
        f"SELECT '{k}' AS method, round(avg(abs(e.phi - x.phi)), 9) AS mean_error, round(sqrt(avg((e.phi - x.phi) * (e.phi - x.phi))), 9) AS rmse, round(max(abs(e.phi - x.phi)), 9) AS max_error FROM ({text}) e JOIN x USING (player_id)"
        for k, text in fine.items()
    )
    out |= {f"influence_se_{game}": q.influence_se(game, M, SEED) for game in ("vote12", "vote25")}
    out["rank_corr_vote12"] = q.rank_corr(out["gap_strat_vote12"], out["exact_subsets_vote12"])
    out["rank_corr_vote25"] = q.rank_corr(out["gap_plain_vote25"], out["exact_voting_vote25"])
    out["matrix_check_vote25"] = q.matrix_check("vote25", M, SEED)
    out["efficiency_gap_reuse_vote25"] = f"WITH e AS ({out['utility_reuse_vote25'].replace(', 9) AS phi', ', 15) AS phi')}) SELECT round(sum(phi) - 1, 9) + 0e0 AS residual FROM e"
    air = {
        "gap_plain_fast_air": (q.gap_plain, "pair", 0, 1), "anchor_plain_fast_air": (q.anchor_plain, "pair", 0, 1), "reuse_fast_air": (q.utility_reuse, "pair_plus", 1, 1),
        "complement_fast_air": (q.complement_mc, "uniform", 0, 2), "kernel_fast_air": (q.kernel_wls, "pair", 0, 1), "kernel_paired_fast_air": (lambda *a: q.kernel_wls(*a, True), "pair", 0, 2),
    }
    out |= {k: q.of_keyed(f("air200", 20_000, SEED), "air200", 20_000 // each, SEED, law, extra) for k, (f, law, extra, each) in air.items()}
    out["marginal_fast_air"] = q.fast_marginal("air200", 20_000, SEED)
    out["gap_strat_fast_air"] = q.fast_strat("air60", 20_000, SEED)
    out["anchor_strat_fast_air"] = q.fast_anchor_strat("air60", 20_000, SEED)
    out["stream_values_vote12"] = q.of_keyed(q.gap_plain("vote12", 1500, 5), "vote12", 1500, 5)
    out["source_coalitions"] = q.keyed("vote12", 2000, 3) + " SELECT k::INTEGER AS k, count(*) AS n FROM ev GROUP BY k"
    out["state_cells"] = "SELECT method, n::INTEGER AS n, (CASE method WHEN 'gap_plain' THEN 3 * n * n WHEN 'gap_strat' THEN n * (n - 1) WHEN 'anchor_plain' THEN 4 * n ELSE 4 * n * (n - 1) END)::BIGINT AS sent FROM (VALUES ('gap_plain'), ('gap_strat'), ('anchor_plain'), ('anchor_strat')) m(method), (VALUES (12), (40), (80)) s(n)"
    out["cover_cost"] = "SELECT n::INTEGER AS n, cost::BIGINT AS cost, round(4 * n * ln(n), 9) AS four_n_ln_n FROM (VALUES " + ", ".join(f"({n}, {cover.cover_cost(n)})" for n in (6, 10, 12, 25)) + ") v(n, cost)"
    out["pair_stats_gram_vote12"] = out["pair_stats_vote12"]
    out["errors_gap_plain_vote12"] = f"""WITH e AS ({q.gap_plain('vote12', M, SEED).replace(', 9) AS phi', ', 15) AS phi')}), x AS ({q.exact('vote12').replace(', 9) AS phi', ', 15) AS phi')})
SELECT round(avg(abs(e.phi - x.phi)), 9) AS mean_error, round(sqrt(avg((e.phi - x.phi) * (e.phi - x.phi))), 9) AS rmse, round(max(abs(e.phi - x.phi)), 9) AS max_error FROM e JOIN x USING (player_id)"""
    out["efficiency_gap_reuse_vote12"] = f"WITH e AS ({q.utility_reuse('vote12', M, SEED).replace(', 9) AS phi', ', 15) AS phi')}) SELECT round(sum(phi) - 1, 9) + 0e0 AS residual FROM e"
    out |= {
        "gap_fixed_vote12": q.gap_fixed("vote12", allocate.plan(12, 1200, "equal"), SEED),
        "matrix_check_vote12": q.matrix_check("vote12", M, SEED),
        "coverage_estimate_parts": q.coverage_estimate(10, M, SEED),
        "exact_knn_quality": q.knn(300, 99),
        "session_estimate_types": _SESSIONS + " SELECT (row_number() OVER (ORDER BY event_type) - 1)::INTEGER AS player_id, round(sum(value / n), 4) AS phi FROM o GROUP BY event_type",
    }
    forms = q.gap_plain("vote12", M, SEED)
    out["recover_forms_vote12"] = f"WITH e AS ({forms}) SELECT form, player_id, phi FROM e, (VALUES ('full'), ('linear'), ('least_squares')) f(form)"
    return out | workloads.oracle_sql() | surface.oracle_sql()


_SESSIONS = """WITH e AS (SELECT user_id, event_type, value, ts, event_id, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) > 1800000000 THEN 1 ELSE 0 END AS fresh FROM events),
s AS (SELECT user_id, event_type, value, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM e),
v AS (SELECT user_id, session, sum(value) AS value, count(DISTINCT event_type) AS n FROM s GROUP BY 1, 2),
t AS (SELECT DISTINCT user_id, session, event_type FROM s),
o AS (SELECT t.event_type, v.value, v.n FROM t JOIN v ON t.user_id = v.user_id AND t.session = v.session)"""
