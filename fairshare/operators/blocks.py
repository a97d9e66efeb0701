"""The fast forms: numpy draws keyed by draw id, Gram products in Arrow tasks.

Plain: a task turns a range of draw ids into a 0/1 matrix, evaluates it as a batch and keeps O(n^2) partial products, whatever its number of
draws; what is shuffled is blocks of rows of those matrices.

By size: the budget is dealt over sizes first, so that a task draws coalitions of one size, folds them into n numbers and forgets
the products before it goes on to its next size: O(n^2) at a time, and O(n) leaves it. Only a size with more draws than ``PART_DRAWS`` is
dealt over several tasks, whose products meet once. The anchor forms keep O(n) at a time. A size's start is planned in the task that uses it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.operators.evaluate import matrix_of
from fairshare.plans import cover
from fairshare.plans.model import BudgetError, Game
from fairshare.plans.sizes import cuts, probabilities
from fairshare.shipping import ship

#: Rows of a block, and draws that a task holds at once.
EDGE = 256
TILE = 2_048
#: Memory that a task's three n x n partial products may take.
TASK_BYTES = 2 << 30
#: Draws of one size that one task takes; a size with more is dealt over several.
PART_DRAWS = 1 << 16


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def player_keys(ids: np.ndarray, n: int, seed: int, tag: int = 0) -> np.ndarray:
    """A 64-bit key per draw and player: in their order the players of a draw stand at random."""
    base = _mix(ids.astype(np.uint64) + np.uint64((seed * 0x9E3779B97F4A7C15 + tag * 0xC2B2AE3D27D4EB4F) % 2**64))
    return _mix(base[:, None] + (np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))[None])


def keyed_draws(ids: np.ndarray, n: int, seed: int, law: dict[int, float]) -> np.ndarray:
    """Coalitions of the given draw ids: the same whatever task asks."""
    base = _mix(ids.astype(np.uint64) + np.uint64((seed * 0x9E3779B97F4A7C15) % 2**64))
    parts = cuts(law)
    size = np.array([k for k, _, _ in parts])[np.searchsorted([hi for _, _, hi in parts], base >> np.uint64(32), side="right")]
    keys = player_keys(ids, n, seed)
    last = np.take_along_axis(np.sort(keys, axis=1), size[:, None] - 1, 1)  # 64-bit keys do not tie
    return keys <= last


def _blocks(n: int, gram: np.ndarray, k: int | None) -> list[tuple]:
    return [(k, at, gram[:, :, at : at + EDGE].ravel()) for at in range(0, n, EDGE)]


SCHEMA = "k int, block int, cells array<double>"


def _add(g: np.ndarray, b: np.ndarray, u: np.ndarray) -> None:
    x = b.astype(float)
    for p, w in enumerate((None, u, u * u)):
        g[p] += x.T @ (x if w is None else x * w[:, None])


def _cells(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.list_(pa.float64()))], names=["k", "block", "cells"])


def _partial(n: int, source):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = None
        for b, u in source(batches):
            g = np.zeros((3, n, n)) if g is None else g
            _add(g, b, u)
        if g is not None:
            yield _cells(_blocks(n, g, None))

    return run


def _merge(table: pa.Table) -> pa.Table:
    total = None
    for chunk in table.column("cells").chunks:
        for cell in chunk:
            v = cell.values.to_numpy()
            total = v.copy() if total is None else total + v
    return pa.table({"k": table.column("k").slice(0, 1).combine_chunks(), "block": table.column("block").slice(0, 1).combine_chunks(), "cells": pa.array([total], pa.list_(pa.float64()))})


def _check(n: int) -> None:
    if 3 * 8 * n * n > TASK_BYTES:
        raise BudgetError(f"{n} players: a task would hold {3 * 8 * n * n >> 20} MB of pair products; use an anchor method or gap_plain_linear")


def _tasks(spark: SparkSession, tasks: int | None, most: int) -> int:
    return tasks or max(1, min(spark.sparkContext.defaultParallelism * 2, most))


def gram_blocks(spark: SparkSession, game: Game, m: int, seed: int, law: str | dict[int, float] = "pair", start: int = 0, tasks: int | None = None) -> DataFrame:
    """(k, block, cells): products B'B, B'uB and B'u^2B of all draws, by blocks of columns; k is null."""
    return gram_parts(spark, game, m, seed, law, start, tasks).groupBy("k", "block").applyInArrow(lambda t: _merge(t), SCHEMA)


def gram_parts(spark: SparkSession, game: Game, m: int, seed: int, law: str | dict[int, float] = "pair", start: int = 0, tasks: int | None = None) -> DataFrame:
    """What each task sends of :func:`gram_blocks`."""
    _check(game.n)
    ship(spark)
    sizes = probabilities(game.n, law) if isinstance(law, str) else law
    utility, n = game.utility, game.n

    def source(batches):
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for at in range(0, len(ids), TILE):
                b = keyed_draws(ids[at : at + TILE], n, seed, sizes)
                yield b, np.asarray(utility.batch(b), float)

    ids = spark.range(start, start + m, numPartitions=_tasks(spark, tasks, m // TILE + 1))
    return ids.mapInArrow(_partial(n, source), SCHEMA)


def gram_of(evals: DataFrame, n: int) -> DataFrame:
    """The same from evaluations that exist already (members, u)."""
    _check(n)
    ship(evals.sparkSession)

    def source(batches):
        for batch in batches:
            yield matrix_of(batch.column(0), n), batch.column(1).to_numpy(zero_copy_only=False)

    return evals.select("members", "u").mapInArrow(_partial(n, source), SCHEMA).groupBy("k", "block").applyInArrow(lambda t: _merge(t), SCHEMA)


def pairs_gram(blocks: DataFrame, n: int) -> DataFrame:
    """Pair statistics (k, i, j, cnt, sum, sumsq) from the products, equal to the relational form's."""

    def run(table: pa.Table) -> pa.Table:
        out = []
        for k, at, cells in zip(*(table.column(c).to_pylist() for c in ("k", "block", "cells")), strict=True):
            g = np.array(cells).reshape(3, n, -1)
            own = np.arange(at, at + g.shape[2])
            # i = column of the block: count_ij = G_ii - G_ij
            diff = g[:, own, np.arange(len(own))][:, None, :] - g
            j, c = np.nonzero(diff[0] > 0.5)
            out.append((k, own[c], j, *(diff[p][j, c] for p in range(3))))
        cat = [np.concatenate([o[p] for o in out]) for p in range(1, 6)]
        ks = [o[0] for o in out for _ in range(len(o[1]))]
        return pa.table({"k": pa.array(ks, pa.int32()), "i": pa.array(cat[0].astype(np.int32)), "j": pa.array(cat[1].astype(np.int32)), "cnt": pa.array(np.rint(cat[2]).astype(np.int64)), "sum": pa.array(cat[3]), "sumsq": pa.array(cat[4])})

    return blocks.groupBy("k", "block").applyInArrow(lambda t: run(t), "k int, i int, j int, cnt long, sum double, sumsq double")


def gap_plain_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, tasks: int | None = None) -> DataFrame:
    """The plain method in one Arrow stage and one merge; row means are folded in the task of the blocks, so no pair is listed."""
    n = game.n

    def run(table: pa.Table) -> pa.Table:
        """Row sums of the directed means need G's whole diagonal: the blocks meet here, O(n^2)."""
        return pa.table({"player_id": pa.array(np.arange(n, dtype=np.int32)), "g": pa.array(_fold(_whole(table, n), "zero")[0])})

    rows = gram_blocks(spark, game, m, seed, tasks=tasks).groupBy("k").applyInArrow(lambda t: run(t), "player_id int, g double")
    return rows.select("player_id", ((F.col("g") + F.lit(game.total)) / n).alias("phi"))


#: Players of a block where pairs are worked off block against block.
SIDE = 1_024
#: Bits of draws and players that the driver and a task hold at once.
PACKED_BYTES = 256 << 20


def packed_draws(spark: SparkSession, n: int, m: int, seed: int) -> np.ndarray:
    """The draws of :func:`gap_plain_fast`, a bit each: a row per player. They are drawn in tasks; n m / 8 bytes reach the driver."""
    if n * (m // 8 + 1) > PACKED_BYTES:
        raise BudgetError(f"{m} draws of {n} players take more than {PACKED_BYTES >> 20} MB")
    ship(spark)
    law = probabilities(n)
    step = max(8, (1 << 22) // n // 8 * 8)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batch.column(0).to_pylist():
                b = keyed_draws(np.arange(part * step, min(m, (part + 1) * step)), n, seed, law)
                yield pa.RecordBatch.from_arrays([pa.array([part]), pa.array([np.packbits(b, axis=0).T.tobytes()])], names=["part", "bits"])

    parts = -(-m // step)
    rows = sorted(spark.range(0, parts, numPartitions=_tasks(spark, None, parts)).mapInArrow(run, "part long, bits binary").collect())
    return np.concatenate([np.frombuffer(r["bits"], np.uint8).reshape(n, -1) for r in rows], axis=1)


def gap_plain_packed(spark: SparkSession, packed: np.ndarray, u: np.ndarray, total: float, side: int = SIDE) -> DataFrame:
    """(player_id, phi) of the plain method for any number of players: each task takes two blocks of players, forms their pairs' means and
    sends the sums by player, so that no task holds more than side^2 pairs. A pair never split in a draw counts 0, as in :func:`gap_plain_fast`."""
    ship(spark)
    n, m = len(packed), len(u)
    held = spark.sparkContext.broadcast((packed, np.asarray(u, float)))
    parts = -(-n // side)
    exact = np.float32 if m < 1 << 24 else float  # of counts

    def sums(cnt: np.ndarray, tot: np.ndarray) -> np.ndarray:
        return np.divide(tot, cnt, out=np.zeros_like(tot), where=cnt > 0.5)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, w = held.value
        for batch in batches:
            for i, j in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                a, b = (np.unpackbits(bits[x * side : (x + 1) * side], axis=1, count=m) for x in (i, j))
                both = (a.astype(exact) @ b.astype(exact).T).astype(float)
                worth = (a * w) @ b.astype(float).T
                gap = sums(a.sum(1, dtype=float)[:, None] - both, (a @ w)[:, None] - worth) - sums(b.sum(1, dtype=float)[None] - both, (b @ w)[None] - worth)
                found = [(i, j, gap.sum(1))] + [(j, i, -gap.sum(0))] * (i != j)
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int32()), pa.array([x[1] for x in found], pa.int32()), pa.array([x[2] for x in found], pa.list_(pa.float64()))], names=["block", "other", "cells"])

    def merge(table: pa.Table) -> pa.Table:
        table = table.sort_by("other")  # one order of adding up, whatever task came first
        g = np.sum([c.values.to_numpy() for c in table.column("cells")], axis=0)
        return pa.table({"player_id": pa.array(np.arange(len(g), dtype=np.int32) + side * table.column("block")[0].as_py()), "g": pa.array(g)})

    sides = spark.range(parts).withColumnRenamed("id", "i").select(F.col("i").cast("int").alias("i"), F.explode(F.sequence("i", F.lit(parts - 1).cast("long"))).alias("j"))
    dealt = sides.repartition(min(parts * (parts + 1) // 2, 8 * spark.sparkContext.defaultParallelism))
    rows = dealt.mapInArrow(run, "block int, other int, cells array<double>").groupBy("block").applyInArrow(lambda t: merge(t), "player_id int, g double")
    return rows.select("player_id", ((F.col("g") + F.lit(float(total))) / n).alias("phi"))


def _fold(g: np.ndarray, on_missing: str) -> tuple[np.ndarray, float]:
    """Of one size's products: each player's gaps added up, and the cells' variances added up."""
    n = g.shape[1]
    cnt, tot, sq = (np.diag(x)[:, None] - x for x in g)
    seen = cnt > 0.5
    mean = np.divide(tot, cnt, out=np.zeros_like(tot), where=seen)
    lost = ~seen & ~np.eye(n, dtype=bool)
    if on_missing == "error" and lost.any():
        raise BudgetError("some pairs were never split in some size")
    if on_missing == "stratum_mean" and tot.sum():
        mean[lost] = tot.sum() / cnt.sum()  # draws of one size feed equally many pairs
    many = cnt > 1.5
    spread = np.maximum(sq - np.divide(tot**2, cnt, out=np.zeros_like(tot), where=seen), 0.0)
    var = np.divide(spread, cnt - 1, out=np.zeros_like(tot), where=many).sum()
    pooled = spread[many].sum() / max((cnt[many] - 1).sum(), 1)
    return (mean - mean.T).sum(1), float(var + pooled * (n * (n - 1) - many.sum()))


def _whole(table: pa.Table, n: int) -> np.ndarray:
    g = np.zeros((3, n, n))
    for at, cells in zip(table.column("block").to_pylist(), table.column("cells"), strict=True):
        v = cells.values.to_numpy().reshape(3, n, -1)
        g[:, :, at : at + v.shape[2]] = v
    return g


@dataclass(frozen=True)
class Dealt:
    """Draws by size: how many, from which number on, and how many coalitions of a start come before them."""

    counts: dict[int, int]
    first: dict[int, int] = field(default_factory=dict)
    start: dict[int, int] = field(default_factory=dict)

    def parts(self, k: int) -> int:
        return max(1, -(-self.counts.get(k, 0) // PART_DRAWS))

    def rows(self, shift: dict[int, int]) -> list[tuple[int, int, int, int, int]]:
        """(k, part, first draw, draws, coalitions of the start); parts are numbered from ``shift`` on."""
        out = []
        for k in sorted(set(self.counts) | set(self.start)):
            c, f = self.counts.get(k, 0), self.first.get(k, 0)
            for p in range(self.parts(k)):
                out.append((k, p + shift.get(k, 0), f + p * PART_DRAWS, min(PART_DRAWS, c - p * PART_DRAWS), self.start.get(k, 0) if p == 0 else 0))
        return [r for r in out if r[3] + r[4] > 0]


def dealt(law: dict[int, float], m: int, seed: int, tag: int = 0) -> dict[int, int]:
    """How many of ``m`` draws by the law fall on each size: drawn as a whole, a number per size."""
    counts = np.random.default_rng([seed, tag]).multinomial(max(0, m), np.array(list(law.values())) / sum(law.values()))
    return {k: int(c) for k, c in zip(law, counts, strict=True) if c}


def sized_draws(ids: np.ndarray, k: int, n: int, seed: int) -> np.ndarray:
    """Coalitions of size k with the given numbers: the same whatever task asks."""
    keys = player_keys(ids, n, seed, k)
    return keys <= np.take_along_axis(np.sort(keys, axis=1), np.full((len(ids), 1), k - 1), 1)


def start_of(n: int, k: int, seed: int, fill: str) -> np.ndarray:
    """The coalitions of size k of the stratified start, seed blocks first, as a 0/1 matrix."""
    parts = []
    for found in cover.family(n, min(k, n - k), seed, fill):
        b = np.zeros((len(found), n), bool)
        for t, members in enumerate(found):
            b[t, members] = True
        parts.append(np.concatenate([b, ~b]) if 2 * k == n else b if 2 * k < n else ~b)
    return np.concatenate(parts)


TILES = "k int, part int, rows int, bits binary, fed binary, u array<double>"


def tiles(spark: SparkSession, game: Game, deal: Dealt, seed: int, start, shift: dict[int, int] | None = None, tasks: int | None = None) -> DataFrame:
    """Evaluated coalitions as packed rows of one size each; those of a part follow each other. ``start(k)``: coalitions and masks (or None)."""
    ship(spark)
    utility, n = game.utility, game.n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, part, first, count, begun in sorted(zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True), key=lambda r: (min(r[0], n - r[0]), r[0], r[1])):
                found = []
                if begun:
                    b, fed = start(k)
                    found.append((b[:begun], None if fed is None else fed[:begun]))
                found += [(at, None) for at in range(first, first + count, TILE)]
                for what, fed in found:
                    b = what if isinstance(what, np.ndarray) else sized_draws(np.arange(what, min(what + TILE, first + count)), k, n, seed)
                    u = np.asarray(utility.batch(b), float)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([k], pa.int32()), pa.array([part], pa.int32()), pa.array([len(b)], pa.int32()), pa.array([np.packbits(b).tobytes()], pa.binary()), pa.array([None if fed is None else np.packbits(fed).tobytes()], pa.binary()), pa.array([u], pa.list_(pa.float64()))],
                        names=["k", "part", "rows", "bits", "fed", "u"],
                    )

    rows = deal.rows(shift or {})
    plan = spark.createDataFrame(rows, "k int, part int, first long, count int, begun int")
    # sizes k and n - k share a start: they go to one task
    return plan.repartition(_tasks(spark, tasks and min(tasks, len(rows)), 2 * len(rows)), F.least("k", F.lit(n) - F.col("k")), "part").mapInArrow(run, TILES)


def _unpacked(bits, rows: int, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(bits, np.uint8), count=rows * n).reshape(rows, n).astype(bool)


def _parts_of(n: int, batches: Iterator[pa.RecordBatch]):
    """(k, part, and its tiles as an iterator of members, mask, utilities) of sorted rows."""
    from itertools import groupby

    rows = (row for batch in batches for row in zip(*(batch.column(i) for i in range(6)), strict=True))
    for (k, part), own in groupby(rows, key=lambda r: (r[0].as_py(), r[1].as_py())):
        yield k, part, ((_unpacked(r[3].as_buffer(), r[2].as_py(), n), None if not r[4].is_valid else _unpacked(r[4].as_buffer(), r[2].as_py(), n), r[5].values.to_numpy()) for r in own)


#: Block numbers of folded sizes: gaps added up by player, and the cells' variances.
GAPS, VARIANCE = -1, -2


def folded(found: DataFrame, n: int, parts: dict[int, int], on_missing: str = "zero") -> DataFrame:
    """(k, block, cells): of each size n numbers under ``GAPS`` and one under ``VARIANCE``; products never leave a task but for sizes in several parts."""

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for k, _, own in _parts_of(n, batches):
            g = np.zeros((3, n, n))
            for b, _, u in own:
                _add(g, b, u)
            yield _cells(finished(k, g) if parts.get(k, 1) == 1 else _blocks(n, g, k))

    def finished(k: int, g: np.ndarray) -> list[tuple]:
        gaps, var = _fold(g, on_missing)
        return [(k, GAPS, gaps), (k, VARIANCE, [var])]

    def together(table: pa.Table) -> pa.Table:
        return pa.Table.from_batches([_cells(finished(table.column("k")[0].as_py(), _whole(table, n)))])

    rows = found.mapInArrow(once, SCHEMA)
    if all(p == 1 for p in parts.values()):
        return rows
    rows = rows.persist()
    merged = rows.where("block >= 0").groupBy("k", "block").applyInArrow(lambda t: _merge(t), SCHEMA)
    return rows.where("block < 0").unionByName(merged.groupBy("k").applyInArrow(lambda t: together(t), SCHEMA))


def _values(sizes: DataFrame, game: Game) -> DataFrame:
    """From the gaps of all sizes, each with equal weight."""
    n = game.n
    each = sizes.where(F.col("block") == GAPS).select(F.posexplode("cells").alias("player_id", "g"))
    return each.groupBy("player_id").agg(((F.sum("g") / (n - 1) + F.lit(game.total)) / n).alias("phi"))


def _one(spark: SparkSession, game: Game) -> DataFrame:
    return spark.createDataFrame([(0, float(game.total))], "player_id int, phi double")


def _begun(spark: SparkSession, n: int, m: int, seed: int, fill: str) -> dict[int, int]:
    """How many coalitions of each size the start takes out of ``m``."""
    if fill == "off":
        return {}
    return cover.affordable(cover.cover_counts(spark, n, seed, fill), n, m)


def gap_strat_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, fill: str = "greedy", on_missing: str = "zero", tasks: int | None = None) -> DataFrame:
    """The stratified method: its start (unless ``fill`` is "off"), then draws by the pair law, one size at a time."""
    n = game.n
    if n == 1:
        return _one(spark, game)
    _check(n)
    start = _begun(spark, n, m, seed, fill)
    deal = Dealt(dealt(probabilities(n), m - sum(start.values()), seed), start=start)
    found = tiles(spark, game, deal, seed, lambda k: (start_of(n, k, seed, fill), None), tasks=tasks)
    return _values(folded(found, n, {k: deal.parts(k) for k in range(1, n)}, on_missing), game)


def gap_adaptive_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, m_init: int | None = None, fill: str = "greedy", on_missing: str = "zero", tasks: int | None = None) -> DataFrame:
    """The adaptive method: a stratified pilot, one round trip of a number per size, the rest by what it learned; each coalition is evaluated once."""
    from fairshare.plans import allocate

    n, m_init = game.n, m_init or m // 2
    if n == 1:
        return _one(spark, game)
    _check(n)
    begin = lambda k: (start_of(n, k, seed, fill), None)
    start = _begun(spark, n, m_init, seed, fill)
    pilot = Dealt(dealt(probabilities(n), m_init - sum(start.values()), seed), start=start)
    held = tiles(spark, game, pilot, seed, begin, tasks=tasks).persist()
    seen = folded(held, n, {k: pilot.parts(k) for k in range(1, n)}).where(F.col("block") == VARIANCE).collect()  # one row per size
    weights = allocate.stratum_weights(n, {k: 0.0 for k in range(1, n)} | {r["k"]: r["cells"][0] for r in seen})
    top = max(weights.values(), default=0.0)
    law = probabilities(n, "weights", {k: w if w > 1e-6 * top else 0.0 for k, w in weights.items()})
    main = Dealt(dealt(law, m - m_init, seed, 1), first=pilot.counts)
    single = {k: pilot.parts(k) == main.parts(k) == 1 for k in range(1, n)}
    shift = {k: 0 if one else pilot.parts(k) for k, one in single.items()}
    parts = {k: 1 if one else pilot.parts(k) + main.parts(k) for k, one in single.items()}
    more = tiles(spark, game, main, seed, begin, shift, tasks)
    both = held.unionByName(more).repartition(_tasks(spark, tasks, 2 * n), "k", "part").sortWithinPartitions("k", "part")
    return _values(folded(both, n, parts, on_missing), game)


def anchor_folded(found: DataFrame, n: int, anchor: int) -> DataFrame:
    """(k, block, cells): of each size and part 4 n numbers, counts and sums by the anchor's side and player."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for k, _, own in _parts_of(n, batches):
            s = np.zeros((2, 2, n))
            for b, fed, u in own:
                has = b[:, [anchor]]
                split = (b != has) if fed is None else (b != has) & fed
                for side in (0, 1):
                    w = split & (has == bool(side))
                    s[side, 0] += w.sum(0)
                    s[side, 1] += w.T.astype(float) @ u
            yield _cells([(k, 0, s.ravel())])

    return found.mapInArrow(run, SCHEMA)


def anchor_strat_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, anchor: int = 0, tasks: int | None = None) -> DataFrame:
    """The stratified anchor method: exact end sizes, blocks over the other players, then draws of sizes 2 .. n-2; O(n) state at a time."""
    from fairshare.functions import kernels
    from fairshare.operators import matrix

    n = game.n
    if n < 4:
        from fairshare.operators.exact import by_subsets

        return by_subsets(spark, game)
    start = kernels.anchor_start_sizes(n)
    if m < sum(start.values()):
        raise BudgetError(f"{m} evaluations; the start alone takes {sum(start.values())}")
    deal = Dealt(dealt(probabilities(n, "pair_inner"), m - sum(start.values()), seed), start=start)

    def mean(table: pa.Table) -> pa.Table:
        s = sum(c.values.to_numpy() for c in table.column("cells")).reshape(2, 2, n)
        row = [np.divide(x[1], x[0], out=np.zeros(n), where=x[0] > 0) for x in s]
        return pa.table({"j": pa.array(np.arange(n, dtype=np.int32)), "g": pa.array((row[1] - row[0]) / (n - 1))})

    found = tiles(spark, game, deal, seed, lambda k: kernels.anchor_start_of(n, k, seed, anchor), tasks=tasks)
    rows = anchor_folded(found, n, anchor).groupBy("k").applyInArrow(lambda t: mean(t), "j int, g double")  # a row per size and part
    gaps = rows.where(F.col("j") != anchor).groupBy("j").agg(F.sum("g").alias("gap"))
    return matrix.recover_anchor(gaps, n, game.total, anchor)


def summed(spark: SparkSession, m: int, width: int, add, tasks: int | None = None, start: int = 0) -> DataFrame:
    """One row (cells) of ``width`` sums over draw numbers: ``add(ids, sums)`` is called for tiles of them, and tasks' sums meet once."""
    ship(spark)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = np.zeros(width)
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for at in range(0, len(ids), TILE):
                add(ids[at : at + TILE], s)
        yield _cells([(None, 0, s)])

    ids = spark.range(start, start + m, numPartitions=_tasks(spark, tasks, m // TILE + 1))
    return ids.mapInArrow(run, SCHEMA)


def solved(parts: DataFrame, solve) -> DataFrame:
    """(player_id, phi): the tasks' sums added up, and ``solve`` of them, in one task of as many rows as there were tasks."""

    def run(table: pa.Table) -> pa.Table:
        phi = solve(sum(c.values.to_numpy() for c in table.column("cells")))
        return pa.table({"player_id": pa.array(np.arange(len(phi), dtype=np.int32)), "phi": pa.array(np.asarray(phi, float))})

    return parts.groupBy("block").applyInArrow(lambda t: run(t), "player_id int, phi double")


def anchor_parts(spark: SparkSession, game: Game, m: int, seed: int, anchor: int = 0, tasks: int | None = None) -> DataFrame:
    """What each task sends of :func:`anchor_plain_fast`: counts and sums by side, 4 n numbers."""
    sizes, utility, n = probabilities(game.n), game.utility, game.n

    def add(ids: np.ndarray, s: np.ndarray) -> None:
        s = s.reshape(2, 2, n)
        b = keyed_draws(ids, n, seed, sizes)
        u = np.asarray(utility.batch(b), float)
        has = b[:, anchor]
        for side, w, v in ((1, ~b[has], u[has]), (0, b[~has], u[~has])):
            s[side, 0] += w.sum(0)
            s[side, 1] += w.T.astype(float) @ v

    return summed(spark, m, 4 * n, add, tasks)


def anchor_plain_fast(spark: SparkSession, game: Game, m: int, seed: int = 7, anchor: int = 0, tasks: int | None = None) -> DataFrame:
    """The anchor's row from keyed draws: O(n) state per task."""
    from fairshare.functions import kernels

    n, total = game.n, game.total
    if n == 1:
        return _one(spark, game)

    def solve(s: np.ndarray) -> np.ndarray:
        outside, inside = s.reshape(2, 2, n)
        row = kernels.means(inside[0], inside[1]) - kernels.means(outside[0], outside[1])
        row[anchor] = 0.0
        return kernels.recover_anchor(row, total, anchor)

    return solved(anchor_parts(spark, game, m, seed, anchor, tasks), solve)


def estimate_until(spark: SparkSession, game: Game, se_target: float, step: int = 4096, most: int = 1 << 20, seed: int = 7) -> tuple[DataFrame, int]:
    """Rounds of draws until the mean influence-based standard error reaches the target: (values with se, evaluations).

    A round adds as many draws as there are; those of earlier rounds are kept and not evaluated again.
    """
    from fairshare.operators.evaluate import evaluate
    from fairshare.operators.metrics import influence_se
    from fairshare.plans.draws import draw_coalitions

    held, m, more = None, 0, step
    while True:
        fresh = evaluate(draw_coalitions(spark, game.n, more, seed, start=m), game).persist()
        held = fresh if held is None else held.unionByName(fresh)
        m += more
        out = influence_se(held, game).persist()
        if out.agg(F.avg("se")).first()[0] <= se_target or m >= most:
            return out, m
        out.unpersist()
        more = m
