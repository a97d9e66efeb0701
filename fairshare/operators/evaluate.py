"""Utilities of drawn coalitions: a projection where the utility is an expression, Arrow batches where it is a black box."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.functions.utilities import MOST_LITERALS
from fairshare.plans.model import Game
from fairshare.shipping import ship


def matrix_of(lists: pa.Array, n: int) -> np.ndarray:
    """Member lists as a 0/1 matrix."""
    inside = np.zeros((len(lists), n), bool)
    offsets = lists.offsets.to_numpy()
    flat = lists.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]]
    inside[np.repeat(np.arange(len(lists)), np.diff(offsets)), flat] = True
    return inside


def evaluate(draws: DataFrame, game: Game, dedupe: bool = True, players: int | None = None) -> DataFrame:
    """Adds ``u``. A black box is asked once for each distinct coalition, and its answers are joined back, unless ``dedupe`` is off; ``players`` drops members from there on (dummies)."""
    members = F.col("members") if players is None else F.filter("members", lambda i: i < players)
    expression = game.utility.column(members) if game.n <= MOST_LITERALS else None
    if expression is not None:
        return draws.withColumn("u", expression)
    todo = draws.withColumn("_m", members)
    if dedupe:
        key = F.array_join(F.transform("_m", lambda i: i.cast("string")), ",")
        keyed = todo.withColumn("_key", key)
        once = _batches(keyed.dropDuplicates(["_key"]).select("_key", "_m"), game)
        return keyed.join(once.select("_key", "u"), "_key").drop("_key", "_m")
    return _batches(todo, game).drop("_m")


def _batches(rows: DataFrame, game: Game) -> DataFrame:
    ship(rows.sparkSession)
    utility, n = game.utility, game.n
    names = rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                u = utility.batch(matrix_of(part.column(names.index("_m")), n))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(np.asarray(u, float))], names=[*names, "u"])

    schema = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes) + ", u double"
    return rows.mapInArrow(run, schema)


def distinct_evaluations(draws: DataFrame) -> DataFrame:
    """Evaluations by size: all, and distinct ones (``evals``, ``distinct_evals``)."""
    key = F.array_join(F.transform("members", lambda i: i.cast("string")), ",")
    return draws.groupBy("k").agg(F.count(F.lit(1)).alias("evals"), F.countDistinct(key).alias("distinct_evals"))
