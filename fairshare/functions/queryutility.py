"""A coalition's worth as the answer of a query over facts, for a tile of draws in one pass.

Draws become bits: each player has a mask with a bit per draw. Facts are aggregated per item by ``bit_or`` of their owners'
masks, so a scan serves a whole tile, and what is shuffled is items, not draws times facts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.shipping import ship

#: Draws of a tile: the bits of a long.
TILE = 62
#: Member rows that a user's SQL gets at once: they are broadcast.
MOST_MEMBERS = 1 << 20


def coverage_of(facts: DataFrame, draws: DataFrame) -> DataFrame:
    """(draw_id, u): distinct items that each draw's members own. ``facts``: item, owner (player ids); ``draws``: draw_id, members."""
    numbered = draws.select("draw_id", F.floor(F.col("draw_id") / TILE).cast("long").alias("tile"), F.pmod("draw_id", F.lit(TILE)).cast("int").alias("bit"), F.explode("members").alias("owner"))
    masks = numbered.groupBy("tile", "owner").agg(F.bit_or(F.expr("shiftleft(1L, bit)")).alias("mask"))
    pairs = facts.select("item", F.col("owner").cast("int").alias("owner")).distinct()
    per_item = pairs.join(masks, "owner").groupBy("tile", "item").agg(F.bit_or("mask").alias("mask"))
    # items with the same mask count together before bits are told apart
    folded = per_item.groupBy("tile", "mask").agg(F.count(F.lit(1)).alias("items"))
    bits = folded.select("tile", "mask", "items", F.explode(F.sequence(F.lit(0), F.lit(TILE - 1))).alias("bit")).where(F.getbit("mask", F.col("bit")) == 1)
    counts = bits.groupBy((F.col("tile") * TILE + F.col("bit")).alias("_d")).agg(F.sum("items").alias("u"))
    return draws.select("draw_id").join(counts, F.col("draw_id") == F.col("_d"), "left").select("draw_id", F.coalesce("u", F.lit(0)).cast("double").alias("u"))


def sql_utility(spark, draws: DataFrame, n: int, text: str) -> DataFrame:
    """(draw_id, u) from the user's SQL, which reads a view ``member`` (draw_id, player_id) and groups by draw_id.

    The text is run once for all draws, or, where they have more than ``MOST_MEMBERS`` members, once for each part of the draws, one part after
    the other; draws that it gives no row are worth 0.
    """
    parts = -(-n * draws.count() // MOST_MEMBERS)
    if parts <= 1:
        answer = _answer(spark, draws, text)
    else:
        rows = [r for p in range(parts) for r in _answer(spark, draws.where(F.pmod("draw_id", F.lit(parts)) == p), text).collect()]  # one per draw
        answer = spark.createDataFrame(rows, "_d long, u double")
    return draws.select("draw_id").join(answer, F.col("draw_id") == F.col("_d"), "left").select("draw_id", F.coalesce("u", F.lit(0)).cast("double").alias("u"))


def _answer(spark, draws: DataFrame, text: str) -> DataFrame:
    F.broadcast(draws.select("draw_id", F.explode("members").alias("player_id"))).createOrReplaceTempView("member")
    return spark.sql(text).toDF("_d", "u").select(F.col("_d").cast("long").alias("_d"), F.col("u").cast("double").alias("u"))


def coverage_of_packed(facts: DataFrame, packed: np.ndarray, m: int) -> tuple[np.ndarray, int]:
    """How many distinct items the members of each of ``m`` draws own, and how many all players do. ``facts``: item, player_id, none null;
    ``packed``: a row of bits per player, one per draw (see ``blocks.packed_draws``). The driver sees m + 1 numbers a partition."""
    spark = facts.sparkSession
    ship(spark)
    held = spark.sparkContext.broadcast(packed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        masks = held.value
        counts, items = np.zeros(m, np.int64), 0
        last, mask = None, None  # the item that may go on in the next batch

        def count(found: np.ndarray) -> None:
            for at in range(0, len(found), 512):
                counts[:] += np.unpackbits(found[at : at + 512], axis=1, count=m).sum(0, dtype=np.int64)

        for batch in batches:
            item, owner = (batch.column(c).to_numpy() for c in range(2))
            for at in range(0, len(item), 8192):
                own = item[at : at + 8192]
                first = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
                found = np.bitwise_or.reduceat(masks[owner[at : at + 8192]], first, axis=0)
                if last is not None and own[0] == last:
                    found[0] |= mask
                elif last is not None:
                    count(mask[None])
                count(found[:-1])
                items += len(first) - (last is not None and own[0] == last)
                last, mask = own[-1], found[-1].copy()
        if last is not None:
            count(mask[None])
            yield pa.RecordBatch.from_arrays([pa.array([counts]), pa.array([items], pa.int64())], names=["counts", "items"])

    dealt = facts.select("item", F.col("player_id").cast("int").alias("player_id")).repartition("item").sortWithinPartitions("item")
    total, items = np.zeros(m, np.int64), 0
    for r in dealt.mapInArrow(run, "counts array<long>, items long").collect():  # one row a partition
        total += np.array(r["counts"])
        items += r["items"]
    held.unpersist()
    return total, items
