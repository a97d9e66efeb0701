"""The DataFrame plans: against DuckDB, against kernels, under repartitioning, as streams, and through the SQL front end."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from fairshare import queries as engine
from fairshare import sqltext, surface, workloads
from fairshare.functions import kernels, queryutility, sqlfunctions, utilities
from fairshare.operators import baselines, blocks, estimators, exact, matrix, metrics, theory
from fairshare.operators.accumulate import pairs_sql
from fairshare.operators.evaluate import evaluate
from fairshare.plans import cover, sizes
from fairshare.plans.draws import draw_coalitions, fixed_draws, members_view, mirrored
from fairshare.plans.model import EVALUATIONS, PLAYERS, BudgetError, Game, RunSpec, SchemaError, require_schema
from fairshare.plans.sizes import size_law
from fairshare.sources import coalitions, players, storage
from fairshare.streaming import incremental, windows

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
GAME = Game(8, utilities.Table.random(8, 4), "random8")
VOTE = Game(6, utilities.Vote([4, 6, 7, 5, 6, 6]), "vote6")


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def values(df):
    return np.array([r["phi"] for r in sorted(df.select("player_id", "phi").collect(), key=lambda r: r["player_id"])])


SQL = sorted(engine.oracle_sql())


@pytest.mark.parametrize("name", SQL)
def test_query_equals_its_sql(spark, duck, sf_dir, name):
    if name == "exact_knn_quality":  # its SQL has the row counts of the next scale
        sf_dir = "/root/testdata/sf0.01"
        duck = duckdb.connect()
        for t in ("documents", "labels"):
            duck.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    got = sorted(str(sorted(r.asDict().items())) for r in engine.queries()[name](spark, sf_dir).collect())
    cur = duck.execute(engine.oracle_sql()[name])
    names = [c[0] for c in cur.description]
    assert got == sorted(str(sorted(zip(names, r, strict=True))) for r in cur.fetchall())


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.count() == 12 and df.columns == ["player_id", "phi"]
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


@pytest.mark.parametrize("method", ["gap_plain", "gap_strat", "gap_adaptive", "anchor_plain", "anchor_strat", "pair_direct", "marginal_mc", "kernel_wls", "kernel_wls_paired", "gap_plain_linear", "utility_reuse", "complement_mc"])
def test_estimators_are_near_the_truth(spark, method):
    phi = values(estimators.METHODS[method](spark, VOTE, 3000, seed=3))
    assert np.abs(phi - kernels.exact_by_subsets(VOTE)).max() < 0.05
    if method not in ("utility_reuse", "complement_mc", "marginal_mc"):
        assert abs(phi.sum() - VOTE.total) < 1e-9


@pytest.mark.parametrize("form", [exact.by_subsets, exact.by_complements, exact.by_utilities])
def test_exact_forms_agree(spark, form):
    assert np.allclose(values(form(spark, GAME)), kernels.exact_by_subsets(GAME))


def test_exact_orders_gaps_and_limits(spark):
    small = Game(5, utilities.Table.random(5, 9))
    phi = kernels.exact_by_subsets(small)
    assert np.allclose(values(exact.by_permutations(spark, small)), phi)
    for form in ("pair", "strata"):
        assert np.allclose(matrix.dense(exact.gap_matrix(spark, small, form), 5), phi[:, None] - phi[None])
    for bad in (lambda: exact.by_permutations(spark, Game(10, utilities.Additive(range(10)))), lambda: exact.all_coalitions(spark, 30)):
        with pytest.raises(ValueError):
            bad()


def test_voting_by_counting_in_both_forms(spark):
    game = Game(9, utilities.Vote([5, 3, 8, 1, 9, 4, 4, 2, 7]))
    want = kernels.exact_by_subsets(game)
    assert np.allclose(values(exact.voting(spark, game)), want) and np.allclose(values(exact.voting(spark, game, exact_cells=0)), want)
    with pytest.raises(TypeError):
        exact.voting(spark, GAME)


def test_airport_and_knn_closed_forms(spark):
    costs = [5, 9, 9, 2, 7]
    rows = spark.createDataFrame(list(enumerate(costs)), "player_id int, cost long")
    assert np.allclose(values(exact.airport(rows)), kernels.exact_by_subsets(Game(5, utilities.Ceiling(costs))))
    rng = np.random.default_rng(2)
    for n, k in ((7, 3), (3, 5)):
        x, y, vx, vy = rng.integers(0, 9, (n, 2)), rng.integers(0, 2, n), rng.integers(0, 9, (6, 2)), rng.integers(0, 2, 6)
        train = spark.createDataFrame([(i, [float(v) for v in x[i]], int(y[i])) for i in range(n)], "player_id int, x array<double>, y int")
        valid = spark.createDataFrame([(i, [float(v) for v in vx[i]], int(vy[i])) for i in range(6)], "row_id int, x array<double>, y int")
        want = kernels.exact_by_subsets(Game(n, utilities.Learner("knn", x, y, vx, vy, k)))
        assert np.allclose(values(exact.knn(train, valid, k)), want)


def test_knn_values_of_all_labelled_documents(spark, sf_dir, tmp_path):
    """Every label counts, whatever the folder is called, and the blocks give what the plan gives."""
    import shutil

    other = tmp_path / "any"
    other.mkdir()
    for t in ("documents", "labels"):
        shutil.copyfile(f"{sf_dir}/{t}.parquet", other / f"{t}.parquet")
    rows = players.all_labelled(spark, str(other))
    labels = players.read(spark, sf_dir, "labels").count()
    assert rows.count() == labels
    x = F.transform("x", lambda v: v.cast("double")).alias("x")
    train, valid = rows.where("split = 'train'").select(F.col("row_id").alias("player_id"), x, "y"), rows.where("split = 'valid'").select("row_id", x, "y")
    want = {r["player_id"]: r["phi"] for r in exact.knn(train, valid).collect()}
    assert len(want) == round(labels * 300 / 399)
    for folder in (sf_dir, str(other)):
        got = {r["doc_id"]: r["phi"] for r in engine.queries()["exact_knn_quality"](spark, folder).collect()}
        assert got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-8 for i in want)


def test_knn_values_equal_the_sql_at_the_tables_counts(spark):
    """Above the 399 rows of the SQL its text with the table's counts has the query's values, to the last decimal."""
    folder = "/root/testdata/sf0.1"
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"create view {t} as select * from '{folder}/{t}.parquet'")
    got = {r["doc_id"]: r["phi"] for r in engine.queries()["exact_knn_quality"](spark, folder).collect()}
    labels = con.execute("select count(*) from labels").fetchone()[0]
    assert 399 < labels and len(got) == round(labels * 300 / 399)
    assert got == dict(con.execute(sqltext.knn(len(got), labels - len(got))).fetchall())


@pytest.mark.parametrize("method", list(engine.WHOLE))
def test_estimates_over_all_nations(spark, sf_dir, method):
    found = {r["player_id"]: r["phi"] for r in engine.queries()[f"{method}_vote25"](spark, sf_dir).collect()}
    game = players.vote_all_nations(spark, sf_dir)
    true = values(exact.voting(spark, game))
    assert sorted(found) == list(range(25)) == list(range(players.read(spark, sf_dir, "nation").count()))
    assert sum(game.utility.weights) == players.read(spark, sf_dir, "customer").count()
    # the dummy player's mean shifts all reused values by about H(25) * 0.5 / sqrt(m / 2) = 0.05
    assert np.sqrt(np.mean((np.array([found[i] for i in range(25)]) - true) ** 2)) < (0.15 if method == "utility_reuse" else 0.05)


def test_coverage_by_all_suppliers(spark, sf_dir):
    found = {r["l_suppkey"]: r["phi"] for r in engine.queries()["coverage_estimate_all"](spark, sf_dir).collect()}
    true = {r["l_suppkey"]: r["phi"] for r in engine.queries()["exact_coverage_parts"](spark, sf_dir).collect()}
    assert len(found) == players.read(spark, sf_dir, "supplier").count() and abs(sum(found.values()) - sum(true.values())) < 1e-4
    assert max(abs(found[k] - v) for k, v in true.items()) < 0.2 * max(true.values())
    tiles, sql = (sorted((r["draw_id"], r["u"]) for r in engine.queries()[k](spark, sf_dir).collect()) for k in ("query_coverage_tiles_all", "query_sql_utility_all"))
    assert tiles == sql and len(tiles) == 200


def test_users_sql_in_parts_of_the_draws(spark, sf_dir, monkeypatch):
    """Many members: the text runs once for each part of the draws, and no pair of a draw and an item is shuffled."""
    tiles = sorted((r["draw_id"], r["u"]) for r in surface.query_coverage_tiles_all(spark, sf_dir).collect())
    plan = surface.query_sql_utility_all(spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert not [x for x in plan.splitlines() if "hashpartitioning(draw_id" in x and "item" in x.split("hashpartitioning(")[1].split(")")[0]]
    monkeypatch.setattr(queryutility, "MOST_MEMBERS", 300)
    assert sorted((r["draw_id"], r["u"]) for r in surface.query_sql_utility_all(spark, sf_dir).collect()) == tiles


def test_coverage_by_more_sets_of_owners_than_the_driver_takes(spark, sf_dir, monkeypatch):
    """Sets of owners stay in the tasks, and pairs in blocks give what all pairs at once give."""
    game = players.cover_all_parts(spark, sf_dir)
    want = {int(game.keys[i]): v for i, v in enumerate(values(blocks.gap_plain_fast(spark, game, engine.M, engine.SEED)))}
    monkeypatch.setattr(players, "MOST_PLAYERS", 20)
    with pytest.raises(ValueError):
        players.cover_all_parts(spark, sf_dir)
    got = {r["l_suppkey"]: r["phi"] for r in engine.coverage_estimate_all(spark, sf_dir).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - v) < 1e-8 for k, v in want.items())
    b = blocks.keyed_draws(np.arange(1001), GAME.n, 5, sizes.probabilities(GAME.n))
    packed = blocks.packed_draws(spark, GAME.n, 1001, 5)
    assert (np.unpackbits(packed, axis=1, count=1001).T.astype(bool) == b).all()
    u = GAME.utility.batch(b)
    for side in (3, 8):
        assert np.allclose(values(blocks.gap_plain_packed(spark, packed, u, GAME.total, side)), kernels.recover_full(kernels.gaps_plain(b, u), GAME.total))


def test_coverage_and_sessions_against_enumeration(spark, sf_dir):
    game = players.cover_parts(spark, sf_dir, 8)
    facts = players.part_facts(spark, sf_dir).where("owner < 8")
    got = values(exact.coverage(facts).select(F.col("owner").cast("int").alias("player_id"), "phi"))
    assert np.allclose(got, kernels.exact_by_subsets(game)) and np.allclose(values(exact.by_subsets(spark, game)), got)
    sessions = players.session_types(spark, sf_dir)
    split = {r["owner"]: r["phi"] for r in exact.sessions(players.user_sessions(spark, sf_dir)).collect()}
    assert np.allclose([split[k] for k in sessions.keys], kernels.exact_by_subsets(sessions))


@pytest.mark.parametrize("tasks", [1, 3, 17])
def test_draws_do_not_depend_on_partitions(spark, tasks):
    a = draw_coalitions(spark, 9, 300, 5).repartition(tasks)
    b = draw_coalitions(spark, 9, 300, 5)
    assert sorted(map(str, a.collect())) == sorted(map(str, b.collect()))
    fast = [values(blocks.gap_plain_fast(spark, GAME, 3000, 5, tasks=t)) for t in (1, tasks)]
    assert np.allclose(fast[0], fast[1], atol=1e-12)


def test_gram_equals_relational_accumulation(spark):
    evals = estimators.plain_evaluations(spark, GAME, 800, 3)
    a, b = (sorted((r["i"], r["j"], r["cnt"], round(r["sum"], 9), round(r["sumsq"], 9)) for r in df.collect()) for df in (pairs_sql(evals, 8), blocks.pairs_gram(blocks.gram_of(evals, 8), 8)))
    assert a == b


def test_fast_forms_follow_their_own_draws(spark):
    from fairshare.plans.sizes import probabilities

    b = blocks.keyed_draws(np.arange(4000), 8, 5, probabilities(8))
    u = GAME.utility.batch(b)
    assert np.allclose(values(blocks.gap_plain_fast(spark, GAME, 4000, 5)), kernels.recover_full(kernels.gaps_plain(b, u), GAME.total))
    assert np.allclose(values(blocks.anchor_plain_fast(spark, GAME, 4000, 5, anchor=2)), kernels.recover_anchor(kernels.gaps_plain(b, u)[2], GAME.total, 2))
    adaptive = np.array([values(blocks.gap_adaptive_fast(spark, VOTE, 3000, s)) for s in (1, 2)])
    assert np.abs(np.array([values(blocks.anchor_strat_fast(spark, VOTE, 3000, s)) for s in (1, 2)]) - kernels.exact_by_subsets(VOTE)).max() < 0.08
    assert np.abs(adaptive - kernels.exact_by_subsets(VOTE)).max() < 0.05 and np.allclose(adaptive.sum(1), 1)
    with pytest.raises(BudgetError):
        blocks.gap_plain_fast(spark, Game(20_000, utilities.Additive([1] * 20_000)), 10, 1)


def own_draws(n, m, seed, fill):
    """The start and the draws of the stratified block form, as one matrix."""
    start = [blocks.start_of(n, k, seed, fill) for k in range(1, n)] if fill != "off" else [np.zeros((0, n), bool)]
    counts = blocks.dealt(sizes.probabilities(n), m - sum(map(len, start)), seed)
    return np.concatenate(start + [blocks.sized_draws(np.arange(c), k, n, seed) for k, c in counts.items()])


@pytest.mark.parametrize("fill", ["greedy", "off"])
def test_stratified_blocks_follow_their_own_draws(spark, monkeypatch, fill):
    b = own_draws(GAME.n, 4000, 5, fill)
    assert len(b) == 4000 and (fill == "off" or {tuple(r) for r in kernels._start(GAME.n, 4000, 5, fill)} <= {tuple(r) for r in b})
    want = kernels.recover_full(kernels.gaps_strat(b, GAME.utility.batch(b)), GAME.total)
    for tasks, part in ((None, 1 << 16), (1, 1 << 16), (3, 300), (17, 300)):
        monkeypatch.setattr(blocks, "PART_DRAWS", part)
        assert np.allclose(values(blocks.gap_strat_fast(spark, GAME, 4000, 5, fill=fill, tasks=tasks)), want, atol=1e-12)


def test_adaptive_and_anchor_blocks_do_not_depend_on_tasks_or_parts(spark, monkeypatch):
    for form in (blocks.gap_adaptive_fast, blocks.anchor_strat_fast):
        first = values(form(spark, VOTE, 2000, 3))
        for tasks, part in ((1, 1 << 16), (3, 100), (17, 100)):
            monkeypatch.setattr(blocks, "PART_DRAWS", part)
            assert np.allclose(values(form(spark, VOTE, 2000, 3, tasks=tasks)), first, atol=1e-12)
        monkeypatch.undo()


def test_anchor_blocks_follow_their_own_draws(spark):
    n = VOTE.n
    start, fed = kernels.anchor_start(n, 4)
    counts = blocks.dealt(sizes.probabilities(n, "pair_inner"), 1500 - len(start), 4)
    b = np.concatenate([start, *(blocks.sized_draws(np.arange(c), k, n, 4) for k, c in counts.items())])
    masks = np.concatenate([fed, np.ones((len(b) - len(start), n), bool)])
    want = kernels.recover_anchor(kernels.anchor_row(b, masks, VOTE.utility.batch(b), 0), VOTE.total, 0)
    assert np.allclose(values(blocks.anchor_strat_fast(spark, VOTE, 1500, 4)), want, atol=1e-12)


@pytest.mark.parametrize("n", [20, 60])
def test_a_size_leaves_its_task_as_n_numbers(spark, n):
    """What the stratified form sends out of its tasks is (n - 1)(n + 1) numbers, not 3 n^2 a size."""
    game = Game(n, utilities.Ceiling(list(range(1, n + 1))))
    deal = blocks.Dealt(blocks.dealt(sizes.probabilities(n), 3000, 1))
    found = blocks.tiles(spark, game, deal, 1, None)
    sent = blocks.folded(found, n, {k: deal.parts(k) for k in range(1, n)}).selectExpr("sum(size(cells)) AS cells", "min(block) AS least", "max(block) AS most").first()
    assert sent.cells <= (n - 1) * (n + 1) and (sent.least, sent.most) == (blocks.VARIANCE, blocks.GAPS)


def test_start_is_trimmed_to_budgets_from_4_n_ln_n_on(spark):
    n = 25
    game = Game(n, utilities.Vote([1 + i % 7 for i in range(n)]))
    low, cost = cover.least_budget(n), cover.cover_cost(n, 7)
    assert low < cost
    counts = cover.cover_counts(spark, n, 7)
    assert sum(cover.affordable(counts, n, cost).values()) == cost
    assert sum(a + b for a, b in counts.values()) * 2 == cost
    trimmed = cover.affordable(counts, n, low)
    assert 0.9 * low < sum(trimmed.values()) <= low and all(trimmed[k] >= counts[min(k, n - k)][0] for k in trimmed)
    for form in (estimators.gap_strat, blocks.gap_strat_fast):
        assert abs(values(form(spark, game, low, 7)).sum() - 1) < 1e-9
        with pytest.raises(BudgetError):
            form(spark, game, low - 1, 7)
    assert abs(kernels.gap_strat(game, low, 7).sum() - 1) < 1e-9


def test_fast_baselines_follow_their_own_draws(spark):
    n, m, u = GAME.n, 1200, GAME.utility.batch
    ids = np.arange(m)
    b = blocks.keyed_draws(ids, n + 1, 5, sizes.probabilities(n, "pair_plus"))
    mean = np.array([u(b[:, :n])[b[:, i]].mean() for i in range(n + 1)])
    assert np.allclose(values(baselines.reuse_fast(spark, GAME, m, 5)), sizes.harmonic(n) * (mean[:n] - mean[n]))
    order = np.argsort(blocks.player_keys(np.arange(m // n), n, 5), axis=1)
    gains = np.zeros(n)
    for o in order:
        for k, i in enumerate(o):
            gains[i] += GAME.utility.at(o[: k + 1]) - GAME.utility.at(o[:k])
    assert np.allclose(values(baselines.marginal_fast(spark, GAME, m, 5, tasks=3)), gains / len(order))
    b = blocks.keyed_draws(ids[: m // 2], n, 5, sizes.probabilities(n, "uniform"))
    cc, cells = u(b) - u(~b), {}
    for row, c in zip(b, cc, strict=True):
        for i in range(n):
            cells.setdefault((i, row.sum() if row[i] else n - row.sum()), []).append(c if row[i] else -c)
    assert len(cells) == n * (n - 1)
    want = [(sum(np.mean(v) for (j, _), v in cells.items() if j == i) + GAME.total) / n for i in range(n)]
    assert np.allclose(values(baselines.complement_fast(spark, GAME, m, 5)), want)
    for paired in (False, True):
        b = blocks.keyed_draws(ids[: m // 2] if paired else ids, n, 5, sizes.probabilities(n))
        b = np.concatenate([b, ~b]) if paired else b
        a, moment = kernels.kernel_moments(b, u(b), GAME.empty)
        assert np.allclose(values(baselines.kernel_fast(spark, GAME, m, 5, paired, tasks=2)), kernels.kernel_solve(a, moment, GAME.total))


def test_blocks_of_columns_fit_together(spark):
    """More players than a block has columns."""
    n = blocks.EDGE + 44
    game = Game(n, utilities.Ceiling([1 + 7 * i % 50 for i in range(n)]))
    b = blocks.keyed_draws(np.arange(3000), n, 5, sizes.probabilities(n))
    want = kernels.recover_full(kernels.gaps_plain(b, game.utility.batch(b)), game.total)
    assert np.allclose(values(blocks.gap_plain_fast(spark, game, 3000, 5)), want)
    evals = estimators.plain_evaluations(spark, game, 200, 5)
    a, c = (sorted(map(tuple, f.select("i", "j", "cnt", F.round("sum", 6), F.round("sumsq", 6)).collect())) for f in (pairs_sql(evals, n), blocks.pairs_gram(blocks.gram_of(evals, n), n)))
    assert a == c


def test_complements_of_few_draws_are_not_raised_by_cells_never_seen(spark):
    """Sides of one player are rarely drawn; the values' sum stays near the total."""
    game = Game(60, utilities.Additive([1.0] * 60))
    for phi in (kernels.complement_mc(game, 600, 1), values(baselines.complement_fast(spark, game, 600, 1)), values(estimators.complement_mc(spark, game, 600, 1))):
        assert abs(phi.sum() - 60) < 0.05 * 60


def test_every_fast_form_comes_near_the_exact_values(spark):
    true = kernels.exact_by_subsets(VOTE)
    for name, form in baselines.FORMS.items():
        phi = values(form(spark, VOTE, 6000, 2))
        assert np.abs(phi - true).max() < 0.06, name


def test_least_squares_machine_in_one_go_equals_row_by_row():
    rng = np.random.default_rng(0)
    machine = utilities.Learner("ls_svm", rng.normal(size=(30, 5)), rng.integers(0, 3, 30), rng.normal(size=(20, 5)), rng.integers(0, 3, 20))
    b = rng.random((300, 30)) < rng.random((300, 1)) ** 2
    b[0], b[1], b[2] = False, np.arange(30) == 4, machine.y == 1
    assert np.allclose(machine.batch(b), [machine._accuracy(r) for r in b])


def test_gap_plain_by_products_equals_the_relational_form(spark):
    a, b = (values(estimators.gap_plain(spark, GAME, 1500, 5, accumulator=k)) for k in ("sql", "gram"))
    assert np.allclose(a, b, atol=1e-12)


def test_cover_plan_equals_the_drivers_plan(spark):
    rows = cover.cover_plan(spark, 7, 7).collect()
    assert sorted((r["k"], r["origin"], tuple(r["members"])) for r in rows) == sorted(cover.cover(7, 7))
    assert len({r["draw_id"] for r in rows}) == len(rows)


def test_draw_forms(spark):
    d = draw_coalitions(spark, 7, 50, 3)
    m = mirrored(d, 7)
    both = d.join(m.select("draw_id", F.col("members").alias("rest")), "draw_id").collect()
    assert all(sorted(r["members"] + r["rest"]) == list(range(7)) and len(r["members"]) == r["k"] for r in both)
    assert members_view(d, 7).where("b = 1").count() == d.agg(F.sum("k")).first()[0]
    fixed = fixed_draws(spark, 7, {2: 5, 4: 3}, 3).groupBy("k").count().collect()
    assert {r["k"]: r["count"] for r in fixed} == {2: 5, 4: 3}
    assert size_law(spark, 7).agg(F.sum(F.col("hi") - F.col("lo"))).first()[0] == 2**32


def test_missing_pairs_and_options(spark):
    with pytest.raises(BudgetError):
        estimators.gap_plain(spark, GAME, 2, 1, on_missing="error")
    assert abs(values(estimators.gap_plain(spark, GAME, 2, 1)).sum() - GAME.total) < 1e-9
    with pytest.raises(BudgetError):
        estimators.gap_strat(spark, GAME, 10)
    with pytest.raises(BudgetError):
        estimators.gap_strat(spark, GAME, 10, fill="off", on_missing="error")
    assert np.allclose(values(estimators.gap_strat(spark, GAME, 900, on_missing="error")), values(estimators.gap_strat(spark, GAME, 900, on_missing="stratum_mean")))
    assert abs(values(estimators.utility_reuse(spark, GAME, 300, recenter=True)).sum() - GAME.total) < 1e-9
    one = Game(1, utilities.Table([1.0, 4.0]))
    assert values(estimators.gap_plain(spark, one, 5)) == [3.0] and len(values(estimators.anchor_strat(spark, Game(3, utilities.Table.random(3, 1)), 50))) == 3
    for combine in ("pooled", "weighted_fixed"):
        assert abs(values(estimators.gap_adaptive(spark, VOTE, 900, combine=combine, allocation="fixed")).sum() - 1) < 1e-9


def test_black_boxes_evaluate_in_batches(spark):
    rng = np.random.default_rng(1)
    x, y = rng.normal(size=(8, 2)), np.array([0, 1] * 4)
    game = Game(8, utilities.Learner("ls_svm", x, y, x, y))
    d = draw_coalitions(spark, 8, 200, 3)
    plain, once = (sorted((r["draw_id"], r["u"]) for r in evaluate(d, game, dedupe=f).collect()) for f in (False, True))
    assert plain == once and all(0 <= u <= 1 for _, u in plain)
    assert len(values(estimators.marginal_mc(spark, game, 80))) == 8
    assert np.allclose(values(estimators.marginal_mc(spark, GAME, 80)), values(estimators.marginal_mc(spark, GAME, 10, unit="orders")))
    value = sqlfunctions.utility_of(game)
    assert sorted((r["draw_id"], r["u"]) for r in d.select("draw_id", value("members").alias("u")).collect()) == plain


def test_schemas(spark):
    require_schema(GAME.players(spark), PLAYERS)
    require_schema(estimators.plain_evaluations(spark, GAME, 5, 1), EVALUATIONS)
    with pytest.raises(SchemaError):
        require_schema(spark.range(3), PLAYERS)
    assert RunSpec(10).with_options(fill="none").options == {"fill": "none"}
    with pytest.raises(ValueError):
        Game(0, None)


# --- measures


def test_errors_and_matrix_check(spark):
    est = spark.createDataFrame([(0, 1.0), (1, 2.0)], "player_id int, phi double")
    true = spark.createDataFrame([(0, 0.5), (2, 1.0)], "player_id int, phi double")
    r = metrics.errors(est, true).first()
    assert (round(r["mean_error"], 9), r["max_error"]) == (round(3.5 / 3, 9), 2.0) and abs(r["rmse"] - np.sqrt((0.25 + 4 + 1) / 3)) < 1e-12
    found = {r["property"]: r["violation"] for r in metrics.check_matrix(estimators.plain_evaluations(spark, GAME, 400, 1), 8).collect()}
    assert found["skew"] < 1e-12 and found["diagonal"] == 0 and found["triangle"] > 1e-6
    done = {r["property"]: r["violation"] for r in matrix.check(exact.gap_matrix(spark, GAME)).collect()}
    assert done["triangle"] < 1e-9


def test_replicates_curves_and_standard_errors(spark):
    runs = metrics.replicates(spark, VOTE, ["gap_plain", "gap_strat"], [60, 400, 1600], 40).persist()
    true = exact.by_subsets(spark, VOTE)
    curve = {(r["method"], r["m"]): r["rmse"] for r in metrics.error_curves(runs, true).collect()}
    assert curve["gap_plain", 60] > curve["gap_plain", 400] > curve["gap_plain", 1600] and curve["gap_strat", 1600] < curve["gap_plain", 1600]
    assert metrics.variance_sum(runs).count() == len(curve) and metrics.variance_ratio(runs, "gap_strat", "gap_plain").where("m = 1600").first()["ratio"] < 1
    assert metrics.success_rate(runs, true, 10.0).agg(F.min("rate")).first()[0] == 1.0
    evals = estimators.plain_evaluations(spark, VOTE, 4000, 3)
    se = sum(r["se"] ** 2 for r in metrics.influence_se(evals, VOTE).collect())
    many = metrics.replicates(spark, VOTE, ["gap_plain"], [4000], 60)
    assert 0.6 < se / metrics.variance_sum(many).first()["variance"] < 1.6
    out, m = blocks.estimate_until(spark, VOTE, 0.05, 256, 2048)
    assert m in (256, 512, 1024, 2048) and out.count() == 6


def test_constraint_demo(spark):
    for n, dependent in ((3, False), (10, False), (3, True)):
        r = {x["form"]: x["variance"] for x in theory.constraint_demo(spark, n, 1.0, 20_000, dependent=dependent).collect()}
        assert abs(r["direct"] - 1) < 0.05 and abs(r["gaps"] / theory.gap_variance(n, 1.0, dependent) - 1) < 0.05


def test_workloads_show_the_reported_behaviour(spark, sf_dir, tmp_path):
    pilot = workloads.pilot_sizes(spark, players.vote_nations(spark, sf_dir, 12), 1200, [240, 600, 1080], 10).orderBy("m_init").collect()
    assert pilot[0]["rmse"] < 2 * pilot[-1]["rmse"] + 1
    for query in (workloads.shared_matrix_vote12, workloads.shared_matrix_air12, workloads.shared_matrix_random6):
        shared = {(r["method"], r["form"]): r["rmse"] for r in query(spark, sf_dir).collect()}
        assert shared["plain", "full"] < shared["plain", "anchor"] and shared["strat", "full"] < shared["strat", "anchor"]
    for name, f in workloads.queries().items():
        if name in ("curves_air12", "time_to_rmse_vote12", "success_rate_vote12", "variance_ratio_complement_vote12"):
            assert f(spark, sf_dir).count() > 0
    game = players.learned(spark, sf_dir, "lang3", "knn", 8, 20)
    near = values(workloads.long_run(spark, game, 4000))
    kept = [values(workloads.long_run(spark, game, 400, cache=str(tmp_path))) for _ in range(2)]
    assert (kept[0] == kept[1]).all()
    assert np.abs(near - kernels.exact_by_subsets(game)).max() < 0.05


# --- sources, SQL, streams


def test_coalition_source_batch_and_stream(spark, tmp_path):
    coalitions.register(spark)
    rows = spark.read.format("coalitions").options(n=7, m=500, seed=3, tasks=4).load()
    assert rows.count() == 500 and rows.where(F.size("members") != F.col("k")).isEmpty()
    again = spark.read.format("coalitions").options(n=7, m=500, seed=3, tasks=9).load()
    assert sorted(map(str, rows.collect())) == sorted(map(str, again.collect()))
    game = Game(7, utilities.Table.random(7, 2))
    q = incremental.stream_values(incremental.coalition_stream(spark, 7, 500, 3, 200), game, str(tmp_path / "v"), str(tmp_path / "c"))
    q.processAllAvailable()
    q.stop()
    batch = matrix.recover_full(matrix.gaps_plain(pairs_sql(evaluate(rows, game), 7)), 7, game.total)
    assert np.allclose(values(incremental.latest_values(spark, str(tmp_path / "v"))), values(batch))


def test_late_and_repeated_events(spark, tmp_path):
    from datetime import datetime, timedelta

    t0 = datetime(2024, 1, 1)
    one = [(1, t0, 1, "a", 1.0), (2, t0 + timedelta(hours=30), 1, "b", 2.0), (1, t0, 1, "a", 1.0)]
    two = [(3, t0 + timedelta(hours=1), 1, "a", 5.0), (4, t0 + timedelta(hours=31), 2, "a", 7.0), (5, t0 + timedelta(hours=80), 2, "b", 1.0)]
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    src = tmp_path / "in"
    middle = [(6, t0 + timedelta(hours=32), 3, "b", 1.0)]  # a batch is judged by the watermark of the batch before the last
    for k, part in enumerate((one, middle, two)):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(src / f"p{k}"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(src))
    got = surface._finished(spark, windows.additive_windows(windows.timed(stream)), "late", "append").collect()
    sums = {(r["start"], r["player"]): r["phi"] for r in got}
    assert sums[(t0, "a")] == 1.0  # once, and the late 5.0 is dropped
    assert sums[(t0 + timedelta(days=1), "a")] == 7.0


def test_windows_static(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    peaks = windows.peak_windows(events)
    top = peaks.groupBy("start").agg(F.max("peak").alias("t"))
    total = windows.ceiling_values(peaks).groupBy("start").agg(F.sum("phi").alias("s"))
    assert total.join(top, "start").where(F.abs(F.col("s") - F.col("t")) > 1e-9).isEmpty()
    a = windows.session_values(events.withColumn("ts", F.col("ts").cast("timestamp")))
    assert a.agg(F.sum("events")).first()[0] == events.count()


def test_query_utilities_agree(spark, sf_dir):
    a, b = (sorted((r["draw_id"], r["u"]) for r in f(spark, sf_dir).collect()) for f in (surface.query_coverage_tiles, surface.query_sql_utility))
    assert a == b
    draws = draw_coalitions(spark, 8, 150, 2)
    direct = evaluate(draws, players.cover_parts(spark, sf_dir, 8))
    tiled = queryutility.coverage_of(players.part_facts(spark, sf_dir).where("owner < 8"), draws)
    assert sorted((r["draw_id"], r["u"]) for r in direct.collect()) == sorted((r["draw_id"], r["u"]) for r in tiled.collect())


def test_sql_functions_and_views(spark):
    sqlfunctions.register(spark)
    assert spark.sql("SELECT sum(phi) AS s FROM shapley('gap_plain', 'vote', array(1, 2, 3), 200, 1)").first()["s"] == pytest.approx(1.0)
    assert spark.sql("SELECT count(*) AS n FROM coalition_members(9, 4, 1, 7)").first()["n"] == 4
    assert spark.sql("SELECT harmonic(4) AS h").first()["h"] == pytest.approx(25 / 12)
    assert spark.sql("SELECT sum(size_weight(9, k)) AS s FROM (SELECT explode(sequence(1, 8)) AS k)").first()["s"] == pytest.approx(1.0)
    sqlfunctions.open_views(spark, VOTE, 300)
    assert spark.sql("SELECT count(*) AS n FROM gaps").first()["n"] == 30


def test_storage(spark, tmp_path):
    df = spark.createDataFrame([(1, "a"), (2, "b")], "id long, name string")
    for kind in ("parquet", "orc", "json", "csv"):
        path = str(tmp_path / kind)
        (df.write.option("header", True).csv(path) if kind == "csv" else df.write.format(kind).save(path))
        back = storage.load(spark, path, kind, None if kind in ("parquet", "orc") else df.schema)
        assert sorted(map(tuple, back.collect())) == [(1, "a"), (2, "b")]
    with pytest.raises(ValueError):
        storage.load(spark, str(tmp_path / "csv"), "csv")
    phi = spark.createDataFrame([(0, 1.0)], "player_id int, phi double")
    for v in (1.0, 2.0):
        storage.write_values(phi.withColumn("phi", F.lit(v)), str(tmp_path / "values"), "g", "gap_plain", 10, 1)
    storage.write_values(phi, str(tmp_path / "values"), "g", "gap_strat", 10, 1)
    assert sorted(r["phi"] for r in spark.read.parquet(str(tmp_path / "values")).collect()) == [1.0, 2.0]
    cache = str(tmp_path / "cache")
    d = draw_coalitions(spark, 8, 100, 3)
    first = storage.cached_evaluate(spark, d, GAME, cache).count()
    n = spark.read.parquet(cache).count()
    again = storage.cached_evaluate(spark, d, GAME, cache)
    assert first == again.count() == 100 and spark.read.parquet(cache).count() == n
    want = {r["draw_id"]: r["u"] for r in evaluate(d, GAME).collect()}
    assert all(abs(want[r["draw_id"]] - r["u"]) < 1e-12 for r in again.collect())
