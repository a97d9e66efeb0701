"""The baselines in the fast form: keyed draws in Arrow tasks that keep sums, whatever their number of draws; the sums meet once.

State per task: O(n) for marginal gains and reused utilities, O(n^2) for complements by size and kernel moments.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from fairshare.functions import kernels
from fairshare.operators import blocks
from fairshare.plans.model import Game
from fairshare.plans.sizes import harmonic, probabilities

#: Orders that a task walks through at once.
ORDERS = 512


def marginal_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, tasks: int | None = None) -> DataFrame:
    """Average gains over m // n random orders; each order is walked once, a player at a time."""
    n, utility, empty, runs = game.n, game.utility, game.empty, max(1, m // game.n)

    def add(ids: np.ndarray, s: np.ndarray) -> None:
        for at in range(0, len(ids), ORDERS):
            place = np.argsort(np.argsort(blocks.player_keys(ids[at : at + ORDERS], n, seed), axis=1), axis=1)
            order = np.argsort(place, axis=1)
            last = np.full(len(place), empty)
            for k in range(1, n + 1):
                now = np.asarray(utility.batch(place < k), float)
                s += np.bincount(order[:, k - 1], weights=now - last, minlength=n)
                last = now

    return blocks.solved(blocks.summed(spark, runs, n, add, tasks or blocks._tasks(spark, None, runs)), lambda s: s / runs)


def reuse_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, tasks: int | None = None) -> DataFrame:
    """A dummy joins; a value is H_n times the mean over draws with the player less that over draws with the dummy."""
    n, utility, law = game.n, game.utility, probabilities(game.n, "pair_plus")

    def add(ids: np.ndarray, s: np.ndarray) -> None:
        b = blocks.keyed_draws(ids, n + 1, seed, law)
        s = s.reshape(2, n + 1)
        s[0] += b.sum(0)
        s[1] += b.T.astype(float) @ np.asarray(utility.batch(b[:, :n]), float)

    def solve(s: np.ndarray) -> np.ndarray:
        mean = kernels.means(*s.reshape(2, n + 1))
        return harmonic(n) * (mean[:n] - mean[n])

    return blocks.solved(blocks.summed(spark, m, 2 * (n + 1), add, tasks), solve)


def complement_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, tasks: int | None = None) -> DataFrame:
    """A coalition's utility less its complement's, by player and size of the player's side; two evaluations a draw."""
    n, utility, total = game.n, game.utility, game.total
    law = probabilities(n, "uniform")
    blocks._check(n)

    def add(ids: np.ndarray, s: np.ndarray) -> None:
        s = s.reshape(2, n, n)  # count and sum by size of the side, player
        b = blocks.keyed_draws(ids, n, seed, law)
        cc = np.asarray(utility.batch(b), float) - np.asarray(utility.batch(~b), float)
        size = b.sum(1)
        for k in np.unique(size):
            own = size == k
            x = b[own].astype(float)
            s[0, k] += x.sum(0)
            s[1, k] += cc[own] @ x
            s[0, n - k] += (1 - x).sum(0)
            s[1, n - k] -= cc[own] @ (1 - x)

    def solve(s: np.ndarray) -> np.ndarray:
        return kernels.complement_values(*s.reshape(2, n, n), total)

    return blocks.solved(blocks.summed(spark, m // 2, 2 * n * n, add, tasks), solve)


def kernel_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, paired: bool = False, tasks: int | None = None) -> DataFrame:
    """Weighted least squares of the utility on membership, from moments; the n x n system is solved in a task."""
    n, utility, total, empty = game.n, game.utility, game.total, game.empty
    law, draws = probabilities(n), m // 2 if paired else m
    blocks._check(n)

    def add(ids: np.ndarray, s: np.ndarray) -> None:
        b = blocks.keyed_draws(ids, n, seed, law)
        b = np.concatenate([b, ~b]) if paired else b
        z = b.astype(float)
        s = s.reshape(n + 1, n)
        s[:n] += z.T @ z
        s[n] += (np.asarray(utility.batch(b), float) - empty) @ z

    def solve(s: np.ndarray) -> np.ndarray:
        s = s.reshape(n + 1, n) / ((2 if paired else 1) * draws)
        return kernels.kernel_solve(s[:n], s[n], total)

    return blocks.solved(blocks.summed(spark, draws, n * (n + 1), add, tasks), solve)


def kernel_paired_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, tasks: int | None = None) -> DataFrame:
    return kernel_fast(spark, game, m, seed, True, tasks)


#: The five proposed methods and the five baselines in their fast forms, by the names of the others.
FORMS = {
    "gap_plain": blocks.gap_plain_fast, "gap_strat": blocks.gap_strat_fast, "gap_adaptive": blocks.gap_adaptive_fast, "anchor_plain": blocks.anchor_plain_fast, "anchor_strat": blocks.anchor_strat_fast,
    "marginal_mc": marginal_fast, "utility_reuse": reuse_fast, "complement_mc": complement_fast, "kernel_wls": kernel_fast, "kernel_wls_paired": kernel_paired_fast,
}
