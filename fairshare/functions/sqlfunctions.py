"""Functions for SQL users: table functions for draws and exact values, scalar helpers, and views of a run."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType

from fairshare.plans.model import Game
from fairshare.plans.sizes import harmonic
from fairshare.shipping import ship


class CoalitionMembers:
    """``coalition_members(n, k, seed, draw)``: the members of one random coalition."""

    def eval(self, n: int, k: int, seed: int, draw: int):
        import numpy as np

        from fairshare.operators.blocks import keyed_draws

        b = keyed_draws(np.array([draw]), n, seed, {k: 1.0})
        for i in np.flatnonzero(b[0]):
            yield (int(i),)


class CoverPlan:
    """``cover_plan(n, seed)``: the coalitions that split each pair in each size."""

    def eval(self, n: int, seed: int):
        from fairshare.plans.cover import cover

        for k, origin, members in cover(n, seed):
            yield k, origin, list(members)


class ShapleyExact:
    """``shapley_exact(utilities)``: exact values of a game given by the utilities of its bit masks."""

    def eval(self, utilities: list):
        from fairshare.functions.kernels import exact_by_subsets
        from fairshare.functions.utilities import Table
        from fairshare.plans.model import Game

        table = Table(utilities)
        for i, phi in enumerate(exact_by_subsets(Game(table.n, table))):
            yield i, float(phi)


class ShapleyValues:
    """``shapley(method, kind, weights, m, seed)``: an estimate for a weighted game (vote, ceiling, additive)."""

    def eval(self, method: str, kind: str, weights: list, m: int, seed: int):
        from fairshare.functions import kernels, utilities
        from fairshare.plans.model import Game

        utility = {"vote": utilities.Vote, "ceiling": utilities.Ceiling, "additive": utilities.Additive}[kind](weights)
        for i, phi in enumerate(kernels.METHODS[method](Game(len(weights), utility), m, seed)):
            yield i, float(phi)


def register(spark: SparkSession) -> None:
    ship(spark)
    for name, handler, schema in (("coalition_members", CoalitionMembers, "player_id int"), ("cover_plan", CoverPlan, "k int, origin string, members array<int>"), ("shapley_exact", ShapleyExact, "player_id int, phi double"), ("shapley", ShapleyValues, "player_id int, phi double")):
        spark.udtf.register(name, F.udtf(handler, returnType=schema))

    @F.pandas_udf("double")
    def harmonic_number(n: pd.Series) -> pd.Series:
        return n.map(lambda v: harmonic(int(v)))

    @F.pandas_udf("double")
    def size_weight(n: pd.Series, k: pd.Series) -> pd.Series:
        """The pair law's probability of size k among n players."""
        return pd.Series([int(a) / (2 * harmonic(int(a) - 1) * int(b) * (int(a) - int(b))) for a, b in zip(n, k, strict=True)])

    spark.udf.register("harmonic", harmonic_number)
    spark.udf.register("size_weight", size_weight)


def utility_of(game: Game):
    """The game's utility as an Arrow-batched column function of ``members``."""
    utility, n = game.utility, game.n

    @F.pandas_udf("double")
    def value(members: pd.Series) -> pd.Series:
        import numpy as np

        inside = np.zeros((len(members), n), bool)
        for t, m in enumerate(members):
            inside[t, list(m)] = True
        return pd.Series(utility.batch(inside))

    return value


def gram_agg(n: int):
    """An aggregate of (members, u): the products B'B, B'uB and B'u^2B of a group's draws as one flat array, for small n."""

    @F.pandas_udf("array<double>", PandasUDFType.GROUPED_AGG)
    def products(members, u):
        import numpy as np

        b = np.zeros((len(members), n))
        for t, m in enumerate(members):
            b[t, list(m)] = 1.0
        w = u.to_numpy()
        return np.concatenate([((b * x[:, None]).T @ b).ravel() for x in (np.ones(len(w)), w, w * w)]).tolist()
    return products


def open_views(spark: SparkSession, game: Game, m: int, seed: int = 7) -> None:
    """Temp views ``players``, ``draws``, ``members``, ``evaluations``, ``pair_stats``, ``gaps`` and ``shapley_values`` of one plain run."""
    from fairshare.operators import matrix
    from fairshare.operators.accumulate import pairs_sql
    from fairshare.operators.evaluate import evaluate
    from fairshare.plans.draws import draw_coalitions, members_view

    draws = draw_coalitions(spark, game.n, m, seed)
    evals = evaluate(draws, game)
    stats = pairs_sql(evals, game.n)
    gaps = matrix.gaps_plain(stats)
    for name, df in (("players", game.players(spark)), ("draws", draws), ("members", members_view(draws, game.n)), ("evaluations", evals), ("pair_stats", stats), ("gaps", gaps), ("shapley_values", matrix.recover_full(gaps, game.n, game.total))):
        df.createOrReplaceTempView(name)
