"""The estimators on arrays: draws, and values from coalitions (rows of a 0/1 matrix) and their utilities.

These run inside Arrow tasks: for replicates, error curves and black-box utilities. The DataFrame forms are in
``fairshare.operators.estimators``; tests hold both against each other.
"""

from __future__ import annotations

from functools import wraps

import numpy as np

from fairshare.plans import allocate, cover
from fairshare.plans.model import BudgetError
from fairshare.plans.sizes import harmonic, probabilities


def draw(rng: np.random.Generator, n: int, m: int, law: dict[int, float], without: int | None = None) -> np.ndarray:
    """``m`` coalitions as a 0/1 matrix; sizes by ``law``, members uniform."""
    if m <= 0 or not law:
        return np.zeros((0, n), bool)
    k = rng.choice(list(law), size=m, p=list(law.values()))
    keys = rng.random((m, n))
    if without is not None:
        keys[:, without] = 2.0
    last = np.take_along_axis(np.sort(keys, axis=1), np.maximum(k, 1)[:, None] - 1, 1)
    return (keys <= last) & (k > 0)[:, None]


def pair_stats(inside: np.ndarray, u: np.ndarray, centre: float = 0.0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts, sums and sums of squares over coalitions with i inside and j outside, as Gram products."""
    b = inside.astype(float)
    v = u - centre
    out = []
    for w in (np.ones(len(u)), v, v * v):
        g = (b * w[:, None]).T @ b
        out.append(np.diag(g)[:, None] - g)
    return out[0], out[1], out[2]


def means(cnt: np.ndarray, total: np.ndarray) -> np.ndarray:
    return np.divide(total, cnt, out=np.zeros_like(total), where=cnt > 0)


def gaps_plain(inside: np.ndarray, u: np.ndarray) -> np.ndarray:
    cnt, total, _ = pair_stats(inside, u)
    mean = means(cnt, total)
    return mean - mean.T


def gaps_strat(inside: np.ndarray, u: np.ndarray) -> np.ndarray:
    n = inside.shape[1]
    sizes = inside.sum(1)
    out = np.zeros((n, n))
    for k in range(1, n):
        own = sizes == k
        if own.any():
            out += gaps_plain(inside[own], u[own])
    return out / (n - 1)


def recover_full(gaps: np.ndarray, total: float) -> np.ndarray:
    return (gaps.sum(1) + total) / len(gaps)


def recover_anchor(row: np.ndarray, total: float, anchor: int) -> np.ndarray:
    """``row[j]``: the anchor's value less j's."""
    own = (row.sum() + total) / len(row)
    return np.where(np.arange(len(row)) == anchor, own, own - row)


def recover_lsq(gaps: np.ndarray, total: float, weights: np.ndarray | None = None) -> np.ndarray:
    """Least squares over pairs under the sum constraint; ``weights`` 0 leaves a pair out."""
    n = len(gaps)
    w = np.ones((n, n)) if weights is None else (weights + weights.T) / 2
    w = w * (1 - np.eye(n))
    laplacian = np.diag(w.sum(1)) - w
    system = np.block([[laplacian, np.ones((n, 1))], [np.ones((1, n)), np.zeros((1, 1))]])
    return np.linalg.lstsq(system, np.concatenate([(w * (gaps - gaps.T) / 2).sum(1), [total]]), rcond=None)[0][:n]


def recover_linear(gaps: np.ndarray, total: float) -> np.ndarray:
    """The n equations n phi_i - sum_j gap_ij = total."""
    n = len(gaps)
    return np.linalg.solve(n * np.eye(n), gaps.sum(1) + total)


def _start(n: int, m: int, seed: int, fill: str) -> np.ndarray:
    """The start, or as much of it as ``m`` affords."""
    rows = cover.cover(n, seed, fill)
    counts = {k: tuple(sum(1 for r in rows if r[0] == k and r[1] == o) // (2 if 2 * k == n else 1) for o in ("seed", "fill")) for k in range(1, n // 2 + 1)}
    take = cover.affordable(counts, n, m)
    by: dict[int, list] = {}
    for k, origin, members in rows:
        by.setdefault(k, []).append((origin == "fill", members))
    chosen = [members for k, found in by.items() for _, members in sorted(found, key=lambda r: r[0])[: take[k]]]
    out = np.zeros((len(chosen), n), bool)
    for t, members in enumerate(chosen):
        out[t, list(members)] = True
    return out


def gap_plain(game, m: int, seed: int) -> np.ndarray:
    b = draw(np.random.default_rng(seed), game.n, m, probabilities(game.n))
    return recover_full(gaps_plain(b, game.utility.batch(b)), game.total)


def _strat_draws(game, m: int, seed: int, fill: str = "greedy", skip_exact_ends: bool = False) -> np.ndarray:
    start = _start(game.n, m, seed, fill)
    law = probabilities(game.n, "pair_inner" if skip_exact_ends and game.n > 3 else "pair")
    return np.concatenate([start, draw(np.random.default_rng(seed), game.n, m - len(start), law)])


def gap_strat(game, m: int, seed: int, fill: str = "greedy", skip_exact_ends: bool = False) -> np.ndarray:
    b = _strat_draws(game, m, seed, fill, skip_exact_ends)
    return recover_full(gaps_strat(b, game.utility.batch(b)), game.total)


def cell_variances(inside: np.ndarray, u: np.ndarray) -> dict[int, float]:
    """Per size the cells' variances added up, with n - 1 below; a cell seen once takes its size's pooled variance."""
    n, sizes, out = inside.shape[1], inside.sum(1), {}
    for k in range(1, n):
        own = sizes == k
        if not own.any():
            out[k] = 0.0
            continue
        cnt, total, square = pair_stats(inside[own], u[own], float(u[own].mean()))
        cells = ~np.eye(n, dtype=bool)
        var = np.where(cnt > 1, (square - np.divide(total**2, cnt, out=np.zeros_like(total), where=cnt > 0)) / np.maximum(cnt - 1, 1), 0.0)
        many = cells & (cnt > 1)
        pooled = float((var[many] * (cnt[many] - 1)).sum() / (cnt[many] - 1).sum()) if many.any() else 0.0
        out[k] = float(np.maximum(var, 0)[many].sum() + pooled * (cells & (cnt <= 1)).sum())
    return out


def gap_adaptive(game, m: int, seed: int, m_init: int | None = None, allocation: str = "random", fill: str = "greedy", floor: float = 0.0) -> np.ndarray:
    m_init = m_init or m // 2
    pilot = _strat_draws(game, m_init, seed, fill)
    u = game.utility.batch(pilot)
    weights = allocate.stratum_weights(game.n, cell_variances(pilot, u))
    top = max(weights.values(), default=0.0)
    weights = {k: max(w, floor * top) for k, w in weights.items()}
    law = probabilities(game.n, "weights", {k: w if w > 1e-9 else 0.0 for k, w in weights.items()})
    rng = np.random.default_rng([seed, 1])
    if allocation == "fixed":
        more = np.concatenate([draw(rng, game.n, c, {k: 1.0}) for k, c in allocate.largest_remainder(law, m - m_init).items()])
    else:
        more = draw(rng, game.n, m - m_init, law)
    both = np.concatenate([pilot, more])
    return recover_full(gaps_strat(both, np.concatenate([u, game.utility.batch(more)])), game.total)


def gap_fixed(game, allocation: dict[int, int], seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    b = np.concatenate([draw(rng, game.n, c, {k: 1.0}) for k, c in allocation.items()])
    return recover_full(gaps_strat(b, game.utility.batch(b)), game.total)


def anchor_plain(game, m: int, seed: int, anchor: int = 0) -> np.ndarray:
    b = draw(np.random.default_rng(seed), game.n, m, probabilities(game.n))
    u, has = game.utility.batch(b), b[:, anchor]
    # only the anchor's row: O(n) per draw
    inside, outside = ~b[has], b[~has]
    row = means(inside.sum(0), inside.T @ u[has]) - means(outside.sum(0), outside.T @ u[~has])
    return recover_anchor(row, game.total, anchor)


def anchor_start_sizes(n: int) -> dict[int, int]:
    """How many coalitions of each size the anchor methods' start has."""
    out = dict.fromkeys(range(1, n), 0)
    out[1] += 1
    out[n - 1] += 1
    for k in range(1, (n - 1) // 2 + 1):
        for size in (k, n - k, k + 1, n - k - 1):
            out[size] += -(-(n - 1) // k)
    return {k: c for k, c in out.items() if c}


def anchor_start_of(n: int, k: int, seed: int, anchor: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Of the start the coalitions of size k, and masks of the players each one feeds: the single end, and four coalitions per block."""
    everyone, others = np.arange(n), np.array([i for i in range(n) if i != anchor])
    alone, rest = everyone == anchor, everyone != anchor
    rows = [(b, rest) for b, size in ((alone, 1), (rest, n - 1)) if size == k]
    for size in sorted({x for x in (k, n - k, k - 1, n - k - 1) if 1 <= x <= (n - 1) // 2}):
        for block in cover.seed_blocks(np.random.default_rng([seed, n, size]).permutation(others), size):
            s = np.isin(everyone, block)
            unfed = ~s & rest
            rows += [(b, fed) for b, fed in ((s, s), (~s, s), (s | alone, unfed), (~(s | alone), unfed)) if b.sum() == k]
    return np.array([b for b, _ in rows]).reshape(-1, n), np.array([f for _, f in rows]).reshape(-1, n)


def anchor_start(n: int, seed: int, anchor: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """All coalitions of the start, and the masks."""
    parts = [anchor_start_of(n, k, seed, anchor) for k in anchor_start_sizes(n)]
    return np.concatenate([b for b, _ in parts]), np.concatenate([f for _, f in parts])


def anchor_strat(game, m: int, seed: int, anchor: int = 0) -> np.ndarray:
    n = game.n
    if n < 4:
        return exact_by_subsets(game)
    start, masks = anchor_start(n, seed, anchor)
    if m < len(start):
        raise BudgetError(f"{m} evaluations; the start alone takes {len(start)}")
    more = draw(np.random.default_rng(seed), n, m - len(start), probabilities(n, "pair_inner"))
    b = np.concatenate([start, more])
    fed = np.concatenate([masks, np.ones((len(more), n), bool)])
    return recover_anchor(anchor_row(b, fed, game.utility.batch(b), anchor), game.total, anchor)


def anchor_row(b: np.ndarray, fed: np.ndarray, u: np.ndarray, anchor: int) -> np.ndarray:
    """The anchor's gaps from (size, player, side) cell means, each size with equal weight."""
    n = b.shape[1]
    sizes = b.sum(1)
    row = np.zeros(n)
    for k in range(1, n):
        own = sizes == k
        has = b[own][:, [anchor]]
        split = (b[own] != has) & fed[own]
        for side, sign in ((True, 1.0), (False, -1.0)):
            w = split & (has == side)
            cnt = w.sum(0)
            row += sign * np.divide(w.T @ u[own], cnt, out=np.zeros(n), where=cnt > 0)
    return row / (n - 1)


def pair_direct(game, m: int, seed: int) -> np.ndarray:
    """Each pair's gap by itself, from the utilities of S + i and S + j with S holding neither; two evaluations a draw."""
    n, rng = game.n, np.random.default_rng(seed)
    i, j = np.triu_indices(n, 1)
    p = np.arange(m // 2) % len(i)
    a, b = i[p], j[p]
    rows = np.arange(len(p))
    keys = rng.random((len(p), n))
    keys[rows, a] = keys[rows, b] = 2.0
    base = np.argsort(np.argsort(keys, axis=1), axis=1) < rng.integers(0, n - 1, len(p))[:, None]
    with_a, with_b = base.copy(), base.copy()
    with_a[rows, a] = with_b[rows, b] = True
    d = game.utility.batch(with_a) - game.utility.batch(with_b)
    total, cnt = np.zeros((n, n)), np.zeros((n, n))
    np.add.at(total, (a, b), d)
    np.add.at(cnt, (a, b), 1)
    mean = means(cnt, total)
    return recover_full(mean - mean.T, game.total)


def gap_plain_linear(game, m: int, seed: int, centre: float | None = None) -> np.ndarray:
    """Expected counts instead of those seen: one sum per player."""
    n = game.n
    b = draw(np.random.default_rng(seed), n, m, probabilities(n))
    u = game.utility.batch(b)
    c = float(u[: max(1, m // 10)].mean()) if centre is None else centre
    return 2 * harmonic(n - 1) / (n * m) * ((u - c) @ (n * b - b.sum(1)[:, None])) + game.total / n


def marginal_mc(game, m: int, seed: int) -> np.ndarray:
    n, rng = game.n, np.random.default_rng(seed)
    runs = max(1, m // n)
    order = np.argsort(rng.random((runs, n)), axis=1)
    place = np.argsort(order, axis=1)
    phi, last = np.zeros(n), np.full(runs, game.empty)
    for k in range(1, n + 1):
        now = game.utility.batch(place < k)
        np.add.at(phi, order[:, k - 1], now - last)
        last = now
    return phi / runs


def utility_reuse(game, m: int, seed: int, recenter: bool = False) -> np.ndarray:
    n = game.n
    b = draw(np.random.default_rng(seed), n + 1, m, probabilities(n, "pair_plus"))  # the last column is the dummy
    u = game.utility.batch(b[:, :n])
    mean = np.divide(b.T @ u, b.sum(0), out=np.zeros(n + 1), where=b.sum(0) > 0)
    phi = harmonic(n) * (mean[:n] - mean[n])
    return phi + (game.total - phi.sum()) / n if recenter else phi


def complement_mc(game, m: int, seed: int, stratified: bool = True) -> np.ndarray:
    n = game.n
    b = draw(np.random.default_rng(seed), n, m // 2, probabilities(n, "uniform"))
    cc = game.utility.batch(b) - game.utility.batch(~b)
    k = b.sum(1)
    if not stratified:
        w = np.where(b, 1.0 / k[:, None], -1.0 / (n - k)[:, None])
        weight = np.abs(w)
        return ((n - 1) * means(weight.sum(0), w.T @ cc) + game.total) / n
    cnt, tot = np.zeros((n, n)), np.zeros((n, n))  # by size of the player's side, player
    for s in np.unique(k):
        own = k == s
        cnt[s] += b[own].sum(0)
        tot[s] += cc[own] @ b[own]
        cnt[n - s] += (~b[own]).sum(0)
        tot[n - s] -= cc[own] @ ~b[own]
    return complement_values(cnt, tot, game.total)


def complement_values(cnt: np.ndarray, tot: np.ndarray, total: float) -> np.ndarray:
    """Values from counts and sums by size of the player's side (rows 1 .. n-1) and player. A cell never seen takes its size's mean: small
    sides are worth less, so leaving out those not seen would raise all values. Sizes without a draw are left out."""
    middle = means(cnt.sum(1), tot.sum(1))
    filled = np.where(cnt > 0, means(cnt, tot), middle[:, None])
    return (filled.sum(0) + total) / ((cnt.sum(1) > 0).sum() + 1)


def kernel_moments(b: np.ndarray, u: np.ndarray, empty: float) -> tuple[np.ndarray, np.ndarray]:
    z = b.astype(float)
    return z.T @ z / len(z), z.T @ (u - empty) / len(z)


def kernel_solve(a: np.ndarray, b: np.ndarray, total: float, ridge: float = 0.0) -> np.ndarray:
    n = len(b)
    inverse = np.linalg.pinv(a + ridge * np.eye(n))
    one = np.ones(n)
    return inverse @ (b - one * (one @ inverse @ b - total) / (one @ inverse @ one))


def exact_gram(n: int) -> np.ndarray:
    off = 0.5 - 1.0 / (2 * harmonic(n - 1))
    return np.full((n, n), off) + (0.5 - off) * np.eye(n)


def kernel_wls(game, m: int, seed: int, paired: bool = False, gram: str = "sample", ridge: float = 0.0) -> np.ndarray:
    b = draw(np.random.default_rng(seed), game.n, m // 2 if paired else m, probabilities(game.n))
    b = np.concatenate([b, ~b]) if paired else b
    a, moment = kernel_moments(b, game.utility.batch(b), game.empty)
    return kernel_solve(exact_gram(game.n) if gram == "exact" else a, moment, game.total, ridge)


def kernel_wls_paired(game, m: int, seed: int, **options) -> np.ndarray:
    return kernel_wls(game, m, seed, paired=True, **options)


def exact_by_subsets(game) -> np.ndarray:
    from math import factorial

    from fairshare.functions.utilities import masks

    n = game.n
    b = masks(n)
    u, k = game.utility.batch(b), b.sum(1)
    inside = np.array([factorial(s - 1) * factorial(n - s) / factorial(n) if s else 0.0 for s in k])
    outside = np.array([factorial(s) * factorial(n - s - 1) / factorial(n) if s < n else 0.0 for s in k])
    return b.T @ (inside * u) - (~b).T @ (outside * u)


def _at_least_two(method):
    """One player takes the total, whatever the method."""

    @wraps(method)
    def run(game, m: int, seed: int, **options) -> np.ndarray:
        return np.array([game.total]) if game.n == 1 else method(game, m, seed, **options)

    return run


#: The paper's five methods, the direct form, the two own forms and the five baselines, by name.
METHODS = {f.__name__: _at_least_two(f) for f in (gap_plain, gap_strat, gap_adaptive, anchor_plain, anchor_strat, pair_direct, gap_plain_linear, marginal_mc, utility_reuse, complement_mc, kernel_wls, kernel_wls_paired)}
