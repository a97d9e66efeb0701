"""Exact values: by enumeration, by closed forms, and by dynamic programming. All as DataFrames (player_id, phi)."""

from __future__ import annotations

from math import factorial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.functions.utilities import Vote
from fairshare.operators.evaluate import evaluate
from fairshare.plans.draws import everyone
from fairshare.plans.model import MOST_PLAYERS, Game


def all_coalitions(spark: SparkSession, n: int) -> DataFrame:
    """(mask, k, members) of all 2^n coalitions, n at most 24."""
    if n > 24:
        raise ValueError("enumeration is for at most 24 players")
    members = F.filter(everyone(n), lambda i: F.getbit(F.col("mask"), i) == 1)
    return spark.range(1 << n).withColumnRenamed("id", "mask").withColumn("members", members).withColumn("k", F.size("members"))


def _by_size(values: list[float]):
    return F.get(F.array(*[F.lit(float(v)) for v in values]), F.col("k"))


def by_subsets(spark: SparkSession, game: Game) -> DataFrame:
    """Weighted sum over all coalitions: members' side less the others' side, with no self join."""
    n = game.n
    inside = [0.0] + [factorial(k - 1) * factorial(n - k) / factorial(n) for k in range(1, n + 1)]
    outside = [factorial(k) * factorial(n - k - 1) / factorial(n) for k in range(n)] + [0.0]
    rows = evaluate(all_coalitions(spark, n), game).select("k", "u", "members", F.explode(everyone(n)).alias("player_id"))
    part = F.when(F.array_contains("members", F.col("player_id")), F.col("u") * _by_size(inside)).otherwise(-F.col("u") * _by_size(outside))
    return rows.groupBy("player_id").agg(F.sum(part).alias("phi"))


def by_permutations(spark: SparkSession, game: Game) -> DataFrame:
    """Mean gain over all n! orders, n at most 9."""
    n = game.n
    if n > 9:
        raise ValueError("orders are listed for at most 9 players")
    orders = spark.range(1).select(F.array().cast("array<int>").alias("o"))
    for _ in range(n):
        orders = orders.select("o", F.explode(F.array_except(everyone(n), F.col("o"))).alias("x")).select(F.array_append("o", F.col("x")).alias("o"))
    steps = orders.select("o", F.posexplode("o").alias("pos", "player_id"))
    after = evaluate(steps.withColumn("members", F.slice("o", F.lit(1), F.col("pos") + 1)), game).withColumnRenamed("u", "after").drop("members")
    before = evaluate(after.withColumn("members", F.when(F.col("pos") > 0, F.slice("o", F.lit(1), F.col("pos"))).otherwise(F.array().cast("array<int>"))), game)
    return before.groupBy("player_id").agg(F.avg(F.col("after") - F.col("u")).alias("phi"))


def by_complements(spark: SparkSession, game: Game) -> DataFrame:
    """From each coalition's utility less its complement's."""
    n = game.n
    weight = [0.0] + [factorial(k - 1) * factorial(n - k) / factorial(n) for k in range(1, n + 1)]
    values = evaluate(all_coalitions(spark, n), game)
    other = values.select((F.lit((1 << n) - 1) - F.col("mask")).alias("mask"), F.col("u").alias("w"))
    rows = values.join(other, "mask").select("k", (F.col("u") - F.col("w")).alias("cc"), F.explode("members").alias("player_id"))
    return rows.groupBy("player_id").agg(F.sum(F.col("cc") * _by_size(weight)).alias("phi"))


def by_utilities(spark: SparkSession, game: Game) -> DataFrame:
    """With a dummy player n: only utilities of coalitions that hold a player, less those that hold the dummy; sizes 1..n."""
    n = game.n
    weight = [0.0] + [factorial(k - 1) * factorial(n - k) / factorial(n) for k in range(1, n + 1)] + [0.0]
    values = evaluate(all_coalitions(spark, n + 1), game, players=n).where(F.col("k").between(1, n))
    per = values.select("k", "u", F.explode("members").alias("i")).groupBy("i").agg(F.sum(F.col("u") * _by_size(weight)).alias("s"))
    dummy = per.where(F.col("i") == n).select(F.col("s").alias("d"))
    return per.where(F.col("i") < n).join(F.broadcast(dummy), F.lit(True)).select(F.col("i").alias("player_id"), (F.col("s") - F.col("d")).alias("phi"))  # one row


def gap_matrix(spark: SparkSession, game: Game, form: str = "pair") -> DataFrame:
    """All gaps (i, j, gap). ``pair``: from coalitions that hold one of both; ``strata``: means per size, averaged over sizes."""
    n = game.n
    values = evaluate(all_coalitions(spark, n), game)
    rows = values.select("k", "u", "members", F.explode("members").alias("i")).select("k", "u", "i", F.explode(F.array_except(everyone(n), F.col("members"))).alias("j"))
    if form == "strata":
        side = rows.groupBy("k", "i", "j").agg(F.avg("u").alias("v")).select("i", "j", (F.col("v") / (n - 1)).alias("v"))
    else:
        weight = [0.0] + [factorial(k - 1) * factorial(n - k - 1) / factorial(n - 1) for k in range(1, n)] + [0.0]
        side = rows.select("i", "j", (F.col("u") * _by_size(weight)).alias("v"))
    both = side.unionByName(side.select(F.col("j").alias("i"), F.col("i").alias("j"), (-F.col("v")).alias("v")))
    return both.groupBy("i", "j").agg(F.sum("v").alias("gap"))


def airport(costs: DataFrame) -> DataFrame:
    """Closed form for the largest cost: each step between cost levels is split among the players who reach it. ``costs``: player_id, cost.

    Work is per level: players are only counted and joined back.
    """
    levels = costs.groupBy("cost").agg(F.count(F.lit(1)).alias("c"))
    order = Window.orderBy("cost")  # one row per distinct cost
    reach = F.sum("c").over(Window.orderBy(F.desc("cost")).rowsBetween(Window.unboundedPreceding, 0))
    steps = levels.withColumn("reach", reach).withColumn("step", (F.col("cost") - F.coalesce(F.lag("cost").over(order), F.lit(0))) / F.col("reach"))
    shares = steps.select(F.col("cost").alias("_c"), F.sum("step").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("phi"))
    return costs.join(shares, F.col("cost") == F.col("_c")).select("player_id", F.col("phi").cast("double").alias("phi"))


def swing_values(weights: list[int], quota_twice: int) -> np.ndarray:
    """Voting by counting coalitions per size and weight; a player is taken out of the counts again for its own swings."""
    n, total = len(weights), sum(weights)
    counts = [[0] * (total + 1) for _ in range(n + 1)]
    counts[0][0] = 1
    for w in weights:
        for k in range(n - 1, -1, -1):
            row, up = counts[k], counts[k + 1]
            for s in range(total - w, -1, -1):
                if row[s]:
                    up[s + w] += row[s]
    phi = np.zeros(n)
    for i, w in enumerate(weights):
        held: list[list[int]] = []
        for k in range(n):  # without player i
            last = held[k - 1] if k else [0] * (total + 1)
            held.append([counts[k][s] - (last[s - w] if k and s >= w else 0) for s in range(total + 1)])
        for k in range(n):
            swings = sum(c for s, c in enumerate(held[k]) if c and 2 * s < quota_twice <= 2 * (s + w))
            phi[i] += swings * factorial(k) * factorial(n - k - 1) / factorial(n)
    return phi


def voting(spark: SparkSession, game: Game, exact_cells: int = 2_000_000) -> DataFrame:
    """Exact voting values for any number of players, one task per player when the tables are large."""
    if not isinstance(game.utility, Vote):
        raise TypeError("a voting game is needed")
    weights, n = [int(w) for w in game.utility.weights], game.n
    if n * n * sum(weights) <= exact_cells:
        phi = swing_values(weights, sum(weights))
        return spark.createDataFrame([(i, float(x)) for i, x in enumerate(phi)], "player_id int, phi double")
    import pandas as pd

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"player_id": pdf["player_id"], "phi": [_swing_of(weights, int(i)) for i in pdf["player_id"]]})

    rows = spark.range(n).select(F.col("id").cast("int").alias("player_id"))
    return rows.groupBy("player_id").applyInPandas(one, "player_id int, phi double")


def _swing_of(weights: list[int], i: int) -> float:
    """One player's value: among random coalitions of k others, the share that it swings, averaged over k."""
    n, total, w = len(weights), sum(weights), weights[i]
    share = np.zeros((n, total + 1))
    share[0, 0] = 1.0
    sizes = np.arange(n)[:, None]
    for seen, v in enumerate((v for j, v in enumerate(weights) if j != i), start=1):
        moved = np.zeros_like(share)
        moved[1:, v:] = share[:-1, : total + 1 - v]
        # of k-coalitions of the first ``seen`` others, k / seen hold the last one
        share = share * np.maximum(0, 1 - sizes / seen) + moved * np.minimum(1, sizes / seen)
    sums = np.arange(total + 1)
    return float(share[:, (2 * sums < total) & (2 * (sums + w) >= total)].sum() / n)


def coverage(facts: DataFrame) -> DataFrame:
    """``facts`` (item, owner): each item's unit is split equally among its owners; (owner, phi). Two shuffles of distinct facts."""
    pairs = facts.select("item", "owner").distinct()
    degree = pairs.groupBy("item").agg(F.count(F.lit(1)).alias("d"))
    return pairs.join(degree, "item").groupBy("owner").agg(F.sum(F.lit(1.0) / F.col("d")).alias("phi"))


def sessions(sets: DataFrame) -> DataFrame:
    """``sets`` (owners array, value): each set's value is split equally among its owners; (owner, phi)."""
    return sets.select(F.explode("owners").alias("owner"), (F.col("value") / F.size("owners")).alias("s")).groupBy("owner").agg(F.sum("s").alias("phi"))


def knn(train: DataFrame, valid: DataFrame, k: int = 5) -> DataFrame:
    """Exact values for the share of right labels among the k nearest: (player_id, phi).

    ``train``: player_id, x, y; ``valid``: row_id, x, y; x are arrays of numbers. Each validation row orders the training rows by distance
    (ties by id) and runs the recursion from the farthest as a sum over a window; windows are per validation row.
    """
    v = valid.select("row_id", F.col("x").alias("vx"), F.col("y").alias("vy"))
    pairs = train.crossJoin(v)  # every distance is needed; the smaller side is sent around if it is small
    distance = F.aggregate(F.zip_with("x", "vx", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda acc, d: acc + d)
    rows = pairs.select("row_id", "player_id", distance.alias("d"), (F.col("y") == F.col("vy")).cast("double").alias("hit"))
    order = Window.partitionBy("row_id").orderBy("d", "player_id")
    whole = Window.partitionBy("row_id")
    ranked = rows.select("row_id", "player_id", "hit", F.row_number().over(order).alias("r"), F.lead("hit").over(order).alias("next"), F.count(F.lit(1)).over(whole).alias("n"))
    step = F.when(F.col("next").isNull(), F.col("hit") / k * F.least(F.lit(k), F.col("n")) / F.col("n")).otherwise((F.col("hit") - F.col("next")) / k * F.least(F.lit(k), F.col("r")) / F.col("r"))
    back = Window.partitionBy("row_id").orderBy(F.desc("r")).rowsBetween(Window.unboundedPreceding, 0)
    values = ranked.select("row_id", "player_id", F.sum(step).over(back).alias("s"))
    return values.groupBy("player_id").agg(F.avg("s").alias("phi"))


def knn_whole(train: DataFrame, valid: DataFrame, k: int = 5) -> DataFrame:
    """The values of :func:`knn` for features in whole numbers and many rows: (player_id, phi).

    The training rows, of which the driver takes so many, are sent to all tasks; a task orders them for blocks of its validation rows and
    returns one sum a player, so no row a pair of rows is ever made.
    """
    rows = sorted(train.select("player_id", "x", "y").limit(MOST_PLAYERS + 1).collect())
    m = valid.count()
    if len(rows) > MOST_PLAYERS:
        raise ValueError(f"more than {MOST_PLAYERS} players")
    if not rows or not m:
        return train.select("player_id", F.lit(0.0).alias("phi")).where("false")
    n = len(rows)
    ids, xs, ys = (np.array([r[c] for r in rows], np.int64) for c in ("player_id", "x", "y"))
    data = train.sparkSession.sparkContext.broadcast((ids, xs, ys))

    def run(batches):
        ids, xs, ys = data.value
        place = np.arange(1, n + 1)
        weight = np.minimum(k, place) / place / k
        x, squares, total = xs.astype(float), (xs * xs).sum(1), np.zeros(n)
        for batch in batches:
            vx, vy = np.array(batch.column(0).to_pylist(), np.int64).reshape(-1, xs.shape[1]), batch.column(1).to_numpy()
            for a in range(0, len(vx), 16):
                v = vx[a : a + 16]
                apart = squares + (v * v).sum(1)[:, None] - 2 * (v.astype(float) @ x.T).astype(np.int64)
                if int(apart.max()) >= 2**62 // n:
                    raise ValueError("features too large")
                order = np.sort(apart * n + np.arange(n), axis=1) % n  # ties by id
                hit = (ys[order] == vy[a : a + 16, None]).astype(float)
                step = hit * weight
                step[:, :-1] -= hit[:, 1:] * weight[:-1]
                values = np.cumsum(step[:, ::-1], axis=1)[:, ::-1]
                for o, s in zip(order, values, strict=True):
                    total[o] += s
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(total)], names=["player_id", "phi"])

    # a task a core: each returns all players' sums once
    sums = valid.select("x", "y").repartition(train.sparkSession.sparkContext.defaultParallelism).mapInArrow(run, "player_id bigint, phi double")
    return sums.groupBy("player_id").agg((F.sum("phi") / m).alias("phi"))
