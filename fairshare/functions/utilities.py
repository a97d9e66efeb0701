"""Utilities of coalitions: each as a column of a ``members`` array (JVM side) and as a batch over a 0/1 matrix (numpy)."""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Iterable, Sequence

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Players up to which a utility's weights go into a plan as literals; beyond, Arrow batches evaluate.
MOST_LITERALS = 5_000


class Utility:
    """What a coalition is worth. ``column`` is None for black boxes."""

    is_decomposable = True
    is_integer = False
    is_monotone = False

    def column(self, members: Column) -> Column | None:
        return None

    def batch(self, inside: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def at(self, members: Iterable[int]) -> float:
        inside = np.zeros((1, self.n), bool)
        inside[0, list(members)] = True
        return float(self.batch(inside)[0])

    @property
    def n(self) -> int:
        raise NotImplementedError

    @property
    def empty_value(self) -> float:
        return self.at([])

    def fingerprint(self) -> str:
        """The same for equal games in any session."""

        def told(v: object) -> object:
            if isinstance(v, Utility):
                return v.fingerprint()
            if isinstance(v, np.ndarray):
                return v.shape, v.tobytes()
            return tuple(told(x) for x in v) if isinstance(v, tuple) else v

        return hashlib.sha256(repr((type(self).__name__, sorted((k, told(v)) for k, v in vars(self).items()))).encode()).hexdigest()[:16]

    def __add__(self, other: Utility) -> SumOf:
        return SumOf((self, other))


def _literals(values: Sequence) -> Column:
    return F.array(*[F.lit(v) for v in values])


def _total(members: Column, weights: Sequence, zero) -> Column:
    held = _literals(weights)
    return F.aggregate(members, F.lit(zero), lambda acc, i: acc + F.get(held, i))


class Weighted(Utility):
    def __init__(self, weights: Sequence) -> None:
        self.weights = tuple(w.item() if isinstance(w, np.generic) else w for w in weights)

    @property
    def n(self) -> int:
        return len(self.weights)


class Vote(Weighted):
    """1 if a coalition has at least half of all weight (twice its weight is not below the total), else 0."""

    is_integer = is_monotone = True

    def column(self, members: Column) -> Column:
        return (2 * _total(members, self.weights, 0).cast("long") >= F.lit(sum(self.weights))).cast("double")

    def batch(self, inside: np.ndarray) -> np.ndarray:
        return (2 * (inside @ np.array(self.weights, np.int64)) >= sum(self.weights)).astype(float)


class Ceiling(Weighted):
    """The largest cost in a coalition; 0 if empty."""

    is_integer = is_monotone = True

    def column(self, members: Column) -> Column:
        held = _literals(self.weights)
        return F.coalesce(F.array_max(F.transform(members, lambda i: F.get(held, i))), F.lit(0)).cast("double")

    def batch(self, inside: np.ndarray) -> np.ndarray:
        return np.where(inside, np.array(self.weights, float), 0.0).max(1, initial=0.0)


class Additive(Weighted):
    """The sum of the weights."""

    def column(self, members: Column) -> Column:
        return _total(members, [float(w) for w in self.weights], 0.0)

    def batch(self, inside: np.ndarray) -> np.ndarray:
        return inside @ np.array(self.weights, float)


class Coverage(Utility):
    """How many items a coalition touches: ``items`` has each item's value and its owners as a bit mask (few players), or as tuples."""

    is_monotone = True

    def __init__(self, n: int, items: Sequence[tuple[float, tuple[int, ...]]]) -> None:
        merged: dict[tuple[int, ...], float] = {}
        for value, owners in items:
            key = tuple(sorted(owners))
            merged[key] = merged.get(key, 0.0) + value
        self.size, self.items = n, tuple(sorted(merged.items()))

    @property
    def n(self) -> int:
        return self.size

    def column(self, members: Column) -> Column | None:
        if len(self.items) > MOST_LITERALS:
            return None
        held = F.array(*[F.struct(F.array(*[F.lit(i) for i in owners]).alias("o"), F.lit(float(v)).alias("v")) for owners, v in self.items])
        return F.aggregate(held, F.lit(0.0), lambda acc, x: acc + F.when(F.arrays_overlap(x["o"], members), x["v"]).otherwise(0.0))

    def batch(self, inside: np.ndarray) -> np.ndarray:
        out = np.zeros(len(inside))
        for owners, v in self.items:
            out += v * inside[:, list(owners)].any(1)
        return out


class SessionSet(Coverage):
    """The value of all sets that lie in the coalition as a whole."""

    def column(self, members: Column) -> Column | None:
        if len(self.items) > MOST_LITERALS:
            return None
        held = F.array(*[F.struct(F.array(*[F.lit(i) for i in owners]).alias("o"), F.lit(float(v)).alias("v")) for owners, v in self.items])
        return F.aggregate(held, F.lit(0.0), lambda acc, x: acc + F.when(F.size(F.array_except(x["o"], members)) == 0, x["v"]).otherwise(0.0))

    def batch(self, inside: np.ndarray) -> np.ndarray:
        out = np.zeros(len(inside))
        for owners, v in self.items:
            out += v * inside[:, list(owners)].all(1)
        return out


class Table(Utility):
    """An explicit game: the utility of each bit mask of players."""

    def __init__(self, values: Sequence[float]) -> None:
        self.values = np.asarray(values, float)
        if len(self.values) & (len(self.values) - 1):
            raise ValueError("a table has 2^n values")

    @property
    def n(self) -> int:
        return len(self.values).bit_length() - 1

    def column(self, members: Column) -> Column:
        held = _literals([float(v) for v in self.values])
        return F.get(held, F.aggregate(members, F.lit(0), lambda acc, i: acc + F.pow(F.lit(2), i).cast("int")))

    def batch(self, inside: np.ndarray) -> np.ndarray:
        return self.values[inside @ (1 << np.arange(self.n))]

    @classmethod
    def random(cls, n: int, seed: int, empty: float = 0.3) -> Table:
        values = np.random.default_rng(seed).random(1 << n)
        values[0] = empty
        return cls(values)


class SumOf(Utility):
    def __init__(self, parts: tuple[Utility, ...]) -> None:
        self.parts = parts

    @property
    def n(self) -> int:
        return self.parts[0].n

    def column(self, members: Column) -> Column | None:
        columns = [p.column(members) for p in self.parts]
        return None if any(c is None for c in columns) else sum(columns[1:], columns[0])

    def batch(self, inside: np.ndarray) -> np.ndarray:
        return sum(p.batch(inside) for p in self.parts)


class Affine(Utility):
    """``scale * v + shift``."""

    def __init__(self, part: Utility, scale: float = 1.0, shift: float = 0.0) -> None:
        self.part, self.scale, self.shift = part, scale, shift

    @property
    def n(self) -> int:
        return self.part.n

    def column(self, members: Column) -> Column | None:
        inner = self.part.column(members)
        return None if inner is None else inner * self.scale + self.shift

    def batch(self, inside: np.ndarray) -> np.ndarray:
        return self.part.batch(inside) * self.scale + self.shift


class Learner(Utility):
    """Validation accuracy of a classifier trained on the coalition's rows: a black box.

    An empty coalition is worth 0; one class alone predicts that class. Kinds: ``ls_svm`` (closed form, one against the rest),
    ``svm`` (hinge loss, fixed epochs), ``knn``, ``centroid``.
    """

    is_decomposable = False

    def __init__(self, kind: str, x: np.ndarray, y: np.ndarray, valid_x: np.ndarray, valid_y: np.ndarray, k: int = 5) -> None:
        self.kind, self.k = kind, k
        self.x, self.y, self.valid_x, self.valid_y = (np.asarray(a, float if i % 2 == 0 else int) for i, a in enumerate((x, y, valid_x, valid_y)))
        self._distances = ((self.valid_x[:, None, :] - self.x[None]) ** 2).sum(2) if kind == "knn" else None
        if kind == "knn":
            self._order = np.argsort(self._distances, axis=1, kind="stable")

    @property
    def n(self) -> int:
        return len(self.y)

    def batch(self, inside: np.ndarray) -> np.ndarray:
        if self.kind == "knn":
            return self._knn(inside)
        if self.kind == "ls_svm":
            return np.concatenate([np.zeros(0), *(self._least_squares(inside[a : a + 4096]) for a in range(0, len(inside), 4096))])
        return np.array([self._accuracy(row) for row in inside])

    def _least_squares(self, inside: np.ndarray) -> np.ndarray:
        """The closed form for many coalitions at once: their normal equations are sums over members, and are solved together."""
        a, b = (np.concatenate([m, np.ones((len(m), 1))], 1) for m in (self.x, self.valid_x))
        classes = np.unique(self.y)
        d, z = a.shape[1], inside.astype(float)
        left = (z @ (a[:, :, None] * a[:, None, :]).reshape(len(a), -1)).reshape(-1, d, d) + 0.1 * np.eye(d)
        sums = np.stack([z @ (a * (self.y == c)[:, None]) for c in classes], 2)
        w = np.linalg.solve(left, 2 * sums - sums.sum(2, keepdims=True))
        score = b @ w  # coalition, validation row, class
        held = np.stack([inside[:, self.y == c].any(1) for c in classes], 1)
        guess = classes[np.where(held[:, None, :], score, -np.inf).argmax(2)]  # one class alone predicts that class
        return np.where(held.any(1), (guess == self.valid_y).mean(1), 0.0)

    def _knn(self, inside: np.ndarray) -> np.ndarray:
        """The soft form: the share of right labels among the k nearest, missing neighbours counting as wrong."""
        out = np.zeros(len(inside))
        for v, order in enumerate(self._order):
            held = inside[:, order]
            first = held & (np.cumsum(held, 1) <= self.k)
            out += (first & (self.y[order] == self.valid_y[v])).sum(1) / self.k
        return out / len(self._order)

    def _accuracy(self, row: np.ndarray) -> float:
        x, y = self.x[row], self.y[row]
        if not len(y):
            return 0.0
        classes = np.unique(y)
        if len(classes) == 1:
            return float((self.valid_y == classes[0]).mean())
        if self.kind == "centroid":
            centre = np.array([x[y == c].mean(0) for c in classes])
            guess = classes[((self.valid_x[:, None] - centre) ** 2).sum(2).argmin(1)]
            return float((guess == self.valid_y).mean())
        a, b = (np.concatenate([m, np.ones((len(m), 1))], 1) for m in (x, self.valid_x))
        if self.kind == "ls_svm":
            goal = np.where(y[:, None] == classes, 1.0, -1.0)
            w = np.linalg.solve(a.T @ a + 0.1 * np.eye(a.shape[1]), a.T @ goal)
        elif self.kind == "svm":
            w = np.stack([self._hinge(a, np.where(y == c, 1.0, -1.0)) for c in classes], 1)
        else:
            raise ValueError(f"no such learner: {self.kind}")
        return float((classes[(b @ w).argmax(1)] == self.valid_y).mean())

    @staticmethod
    def _hinge(a: np.ndarray, y: np.ndarray, penalty: float = 0.01, epochs: int = 60) -> np.ndarray:
        w = np.zeros(a.shape[1])
        for t in range(1, epochs + 1):
            wrong = y * (a @ w) < 1
            w -= (penalty * w - (a[wrong] * y[wrong, None]).sum(0) / len(y)) / (penalty * (t + 10))
        return w


def masks(n: int) -> np.ndarray:
    """All coalitions of n players as a 0/1 matrix, by bit mask."""
    return (np.arange(1 << n)[:, None] >> np.arange(n) & 1).astype(bool)


def orders(n: int) -> np.ndarray:
    return np.array(list(itertools.permutations(range(n))))
