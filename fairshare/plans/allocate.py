"""How evaluations are spread over sizes."""

from __future__ import annotations

import math

from fairshare.plans.sizes import probabilities


def largest_remainder(weights: dict[int, float], m: int) -> dict[int, int]:
    """Whole numbers in proportion to the weights that add up to ``m``; leftovers go to the largest remainders, then small sizes."""
    total = sum(weights.values())
    exact = {k: m * w / total for k, w in weights.items()}
    out = {k: math.floor(x) for k, x in exact.items()}
    for k in sorted(weights, key=lambda k: (out[k] - exact[k], k))[: m - sum(out.values())]:
        out[k] += 1
    return out


def plan(n: int, m: int, kind: str = "pair", variances: dict[int, float] | None = None) -> dict[int, int]:
    """``pair``: the base law; ``equal``: the same for each size; ``optimal``: by the root of the summed variances over k(n-k)."""
    if kind == "equal":
        weights = {k: 1.0 for k in range(1, n)}
    elif kind == "optimal":
        weights = stratum_weights(n, variances or {})
        if not sum(weights.values()):
            weights = probabilities(n, "pair")
    else:
        weights = probabilities(n, kind)
    return largest_remainder(weights, m)


def stratum_weights(n: int, variances: dict[int, float]) -> dict[int, float]:
    """``variances[k]``: the variances of size k's cells, added up over ordered pairs."""
    return {k: math.sqrt(max(0.0, v) / (k * (n - k))) for k, v in variances.items()}
