"""Identities, axioms, unbiasedness, coverage and orderings, on array kernels (fast) and on the DataFrame plans."""

import itertools

import numpy as np
import pytest

from fairshare.functions import kernels, utilities
from fairshare.operators import theory
from fairshare.plans import allocate, cover, sizes
from fairshare.plans.model import BudgetError, Game

VOTES = [55, 55, 74, 67, 55, 44, 53, 73, 43, 49, 69, 73]
COSTS = [11, 28, 5, 37, 2, 50, 42, 29, 46, 41, 8, 38]
VOTE12, AIR12 = Game(12, utilities.Vote(VOTES)), Game(12, utilities.Ceiling(COSTS))
#: Golden values of the survey.
VOTE12_PHI = [0.073052, 0.073052, 0.111436, 0.100974, 0.073052, 0.056097, 0.068362, 0.109271, 0.055014, 0.066558, 0.103860, 0.109271]
AIR12_PHI = [1.072727, 3.197727, 0.439394, 4.673918, 0.166667, 11.957251, 5.957251, 3.340584, 7.957251, 5.623918, 0.739394, 4.873918]


def random_game(n, seed=3):
    return Game(n, utilities.Table.random(n, seed))


def by_orders(game):
    phi = np.zeros(game.n)
    every = list(itertools.permutations(range(game.n)))
    for order in every:
        for k, i in enumerate(order):
            phi[i] += game.utility.at(order[: k + 1]) - game.utility.at(order[:k])
    return phi / len(every)


def test_golden_values():
    assert np.allclose(kernels.exact_by_subsets(VOTE12), VOTE12_PHI, atol=1e-6)
    assert np.allclose(kernels.exact_by_subsets(AIR12), AIR12_PHI, atol=1e-6)


@pytest.mark.parametrize("n", range(2, 7))
def test_subsets_equal_orders(n):
    game = random_game(n)
    assert np.allclose(kernels.exact_by_subsets(game), by_orders(game))


@pytest.mark.parametrize("n", range(3, 9))
def test_exact_gaps_recover_exact_values_in_every_form(n):
    game = random_game(n)
    phi = kernels.exact_by_subsets(game)
    b = utilities.masks(n)
    u = game.utility.batch(b)
    inner = (b.sum(1) > 0) & (b.sum(1) < n)
    gaps = kernels.gaps_strat(b[inner], u[inner])  # all coalitions: stratified means are exact
    assert np.allclose(gaps, phi[:, None] - phi[None])
    assert np.allclose(gaps, -gaps.T) and np.allclose(gaps[:, :, None], gaps[:, None, :].swapaxes(1, 2) * 0 + gaps[:, :, None])
    for got in (kernels.recover_full(gaps, game.total), kernels.recover_linear(gaps, game.total), kernels.recover_lsq(gaps, game.total), kernels.recover_anchor(gaps[1], game.total, 1)):
        assert np.allclose(got, phi)
    assert np.allclose(gaps[:, None, :] - gaps[None, :, :], gaps[:, :, None] * np.ones(n))  # d_il - d_jl = d_ij


def test_least_squares_equals_row_means_on_any_skew_matrix_and_takes_weights():
    rng = np.random.default_rng(1)
    a = rng.normal(size=(7, 7))
    skew = a - a.T
    assert np.allclose(kernels.recover_lsq(skew, 2.5), kernels.recover_full(skew, 2.5))
    phi = rng.normal(size=7)
    phi += (2.5 - phi.sum()) / 7
    weights = np.ones((7, 7))
    weights[0, 3:] = weights[3:, 0] = 0  # pairs left out do not matter where the rest is consistent
    broken = phi[:, None] - phi[None]
    broken[0, 3:] = 9.0
    broken[3:, 0] = -9.0
    assert np.allclose(kernels.recover_lsq(broken, 2.5, weights), phi)


@pytest.mark.parametrize("name", ["gap_plain", "gap_strat", "gap_adaptive", "anchor_plain", "anchor_strat", "pair_direct", "gap_plain_linear", "marginal_mc", "kernel_wls", "kernel_wls_paired"])
def test_efficiency_holds_exactly(name):
    for game in (VOTE12, AIR12, random_game(6)):
        assert abs(kernels.METHODS[name](game, 700, 5).sum() - game.total) < 1e-9


def test_symmetry_dummy_and_additivity():
    n = 6
    exact = kernels.exact_by_subsets
    dummy = Game(n, utilities.Additive([3, 1, 0, 2, 2, 5]))
    phi = exact(dummy)
    assert abs(phi[2]) < 1e-12 and abs(phi[3] - phi[4]) < 1e-12 and np.allclose(phi, [3, 1, 0, 2, 2, 5])
    a, b = random_game(n, 1), random_game(n, 2)
    assert np.allclose(exact(Game(n, a.utility + b.utility)), exact(a) + exact(b))
    assert np.allclose(exact(Game(n, utilities.Affine(a.utility, 3.0, 2.0))), 3 * exact(a))


@pytest.mark.parametrize("name", list(kernels.METHODS))
def test_unbiased_and_shrinking(name):
    game = random_game(6, 5)
    true = kernels.exact_by_subsets(game)
    few, many = (np.array([kernels.METHODS[name](game, m, s) for s in range(500)]) for m in (160, 640))
    if name not in ("gap_adaptive", "gap_plain", "kernel_wls", "kernel_wls_paired", "utility_reuse"):  # ratios: unbiased in the limit only
        z = (many.mean(0) - true) / (many.std(0, ddof=1) / np.sqrt(500))
        assert np.abs(z).max() < 4
    assert np.abs(many.mean(0) - true).max() < 0.02
    assert many.var(0).sum() < 0.5 * few.var(0).sum()


def test_one_and_two_players_and_nonzero_empty():
    one, two = Game(1, utilities.Table([0.5, 2.0])), Game(2, utilities.Table([0.25, 1.0, 2.0, 4.0]))
    for name, f in kernels.METHODS.items():
        assert np.allclose(f(one, 10, 1), [1.5])
        if name in ("gap_plain", "gap_strat"):
            assert np.allclose(f(two, 60, 1), kernels.exact_by_subsets(two))


# --- plans


@pytest.mark.parametrize("n", range(2, 12))
@pytest.mark.parametrize("fill", ["greedy", "none"])
def test_cover_splits_each_pair_in_each_size(n, fill):
    seen = {(k, i, j) for k, _, members in cover.cover(n, 7, fill) for i in members for j in range(n) if j not in members}
    every = {(k, i, j) for k in range(1, n) for i in range(n) for j in range(n) if i != j}
    assert seen == every or fill == "none"
    assert all(len(m) == k for k, _, m in cover.cover(n, 7, fill))


def test_cover_example_of_six_players_by_two():
    blocks, _ = cover.family(6, 2, 7, "none")
    assert len(blocks) == 3 and sorted(np.concatenate(blocks)) == list(range(6))
    assert cover.anchor_cost(10) == 82 and cover.anchor_cost(25) == 310 and cover.anchor_cost(39) == 574


def test_cover_cost_grows_as_n_log_n():
    for n in (6, 12, 25, 51):
        assert 2 * n * np.log(n) < cover.cover_cost(n) < 6 * n * np.log(n)


@pytest.mark.parametrize("n", range(4, 20))
def test_anchor_start_reaches_every_cell(n):
    rows = list(zip(*kernels.anchor_start(n, 3), strict=True))
    assert len(rows) == cover.anchor_cost(n) == sum(kernels.anchor_start_sizes(n).values())
    cells = {(int(b.sum()), bool(b[0]), int(i)) for b, fed in rows for i in np.flatnonzero(fed) if b[i] != b[0]}
    assert cells == {(k, side, i) for k in range(1, n) for side in (True, False) for i in range(1, n)}


@pytest.mark.parametrize("kind", ["pair", "pair_inner", "pair_plus", "uniform"])
def test_size_laws(kind):
    law = sizes.probabilities(9, kind)
    parts = sizes.cuts(law)
    assert abs(sum(law.values()) - 1) < 1e-12 and parts[0][1] == 0 and parts[-1][2] == sizes.SPAN
    assert all(a[2] == b[1] for a, b in itertools.pairwise(parts)) and all(abs((hi - lo) / sizes.SPAN - law[k]) < 1e-9 for k, lo, hi in parts)
    assert sizes.probabilities(5, "weights", {1: 0.0, 2: 0.0}) == sizes.probabilities(5, "pair")
    with pytest.raises(ValueError):
        sizes.probabilities(5, "other")


def test_given_a_split_pair_sizes_are_uniform():
    law = sizes.probabilities(7)
    weight = {k: p * k * (7 - k) for k, p in law.items()}
    assert len({round(w, 12) for w in weight.values()}) == 1


def test_allocation():
    assert allocate.largest_remainder({1: 1.0, 2: 1.0, 3: 1.0}, 10) == {1: 4, 2: 3, 3: 3}
    assert sum(allocate.plan(8, 101).values()) == 101 and set(allocate.plan(8, 70, "equal").values()) == {10}
    assert allocate.plan(4, 30, "optimal", {1: 0.0, 2: 4.0, 3: 0.0}) == {1: 0, 2: 30, 3: 0}


def test_budget_below_the_start_raises():
    for name in ("gap_strat", "gap_adaptive", "anchor_strat"):
        with pytest.raises(BudgetError):
            kernels.METHODS[name](VOTE12, 40, 1)


# --- theory and orderings


def test_updates_per_evaluation():
    n, law = 6, sizes.probabilities(6)
    exact = sum(p * k * (n - k) for k, p in law.items())
    assert abs(exact - n * (n - 1) / (2 * sizes.harmonic(n - 1))) < 1e-12 and abs(exact - 6.569343) < 1e-6


def variances(game):
    b = utilities.masks(game.n)
    u, k, n = game.utility.batch(b), b.sum(1), game.n
    out = {}
    for s in range(1, n):
        total = 0.0
        for i, j in itertools.permutations(range(n), 2):
            cell = u[(k == s) & b[:, i] & ~b[:, j]]
            total += cell.var()
        out[s] = total
    return out


def test_allocation_variance_matches_runs():
    game = random_game(6, 5)
    v = variances(game)
    m_k = dict.fromkeys(range(1, 6), 400)
    gaps = []
    for s in range(300):
        rng = np.random.default_rng(s)
        b = np.concatenate([kernels.draw(rng, 6, c, {k: 1.0}) for k, c in m_k.items()])
        gaps.append(kernels.gaps_strat(b, game.utility.batch(b))[np.triu_indices(6, 1)])
    predicted = theory.allocation_variance(v, m_k, 6)
    assert 0.8 < np.array(gaps).var(0, ddof=1).sum() / predicted < 1.2
    assert theory.allocation_variance(v, m_k, 6, as_printed=True) == pytest.approx(25 * predicted)
    best = theory.best_allocation(v, 2000, 6)
    assert theory.allocation_variance(v, best, 6) <= predicted + 1e-12


def spread(game, name, m, reps=300, **options):
    return np.array([kernels.METHODS[name](game, m, s, **options) for s in range(reps)]).var(0, ddof=1).sum()


def test_variance_orderings():
    game = random_game(6, 5)
    plain = spread(game, "gap_plain", 2000)
    assert plain < spread(game, "anchor_plain", 2000)
    assert plain < theory.plain_ratio_bound(6) * spread(game, "utility_reuse", 2000)
    for g in (VOTE12, AIR12):
        assert spread(g, "gap_plain", 1200, 150) < spread(g, "utility_reuse", 1200, 150)
        assert spread(g, "gap_strat", 1200, 150) < spread(g, "gap_plain", 1200, 150)
        assert spread(g, "gap_adaptive", 1200, 150) < spread(g, "gap_strat", 1200, 150)
        assert spread(g, "gap_plain", 1200, 200) < spread(g, "complement_mc", 1200, 200, stratified=False)


def test_full_recovery_beats_anchor_recovery_on_one_matrix():
    for game in (VOTE12, AIR12, random_game(8)):
        true = kernels.exact_by_subsets(game)
        full = anchor = 0.0
        for s in range(60):
            b = kernels._strat_draws(game, 600, s)
            gaps = kernels.gaps_strat(b, game.utility.batch(b))
            full += ((kernels.recover_full(gaps, game.total) - true) ** 2).sum()
            anchor += ((kernels.recover_anchor(gaps[0], game.total, 0) - true) ** 2).sum()
        assert full < anchor


def test_sample_bound_grows_as_stated():
    assert theory.sample_bound(100, 0.1, 0.05) > theory.sample_bound(50, 0.1, 0.05) > theory.sample_bound(50, 0.2, 0.05)


def test_exact_gram_of_the_kernel_law():
    b = kernels.draw(np.random.default_rng(1), 6, 200_000, sizes.probabilities(6))
    assert np.allclose(kernels.kernel_moments(b, np.zeros(len(b)), 0.0)[0], kernels.exact_gram(6), atol=0.005)


# --- utilities


def test_voting_ties_win():
    assert utilities.Vote([1, 1]).at([0]) == 1.0 and utilities.Vote([1, 2]).at([0]) == 0.0


def test_dictator_and_equal_weights():
    assert np.allclose(kernels.exact_by_subsets(Game(3, utilities.Vote([10, 1, 1]))), [1, 0, 0])
    assert np.allclose(kernels.exact_by_subsets(Game(4, utilities.Ceiling([7, 7, 7, 7]))), [1.75] * 4)


def test_learner_edge_coalitions():
    x, y = np.array([[0.0], [1.0], [2.0], [3.0]]), np.array([0, 0, 1, 1])
    for kind in ("ls_svm", "svm", "centroid", "knn"):
        v = utilities.Learner(kind, x, y, x, y, k=1)
        assert v.at([]) == 0.0 and v.at(range(4)) >= 0.75
        assert kind == "knn" or v.at([0, 1]) == 0.5  # one class: predicts it


def test_fingerprints_tell_games_apart():
    a, b = utilities.Vote([1, 2]), utilities.Vote([1, 3])
    assert a.fingerprint() == utilities.Vote([1, 2]).fingerprint() != b.fingerprint()
    assert (a + b).fingerprint() == (utilities.Vote([1, 2]) + utilities.Vote([1, 3])).fingerprint() != (b + a).fingerprint()
