"""A data source of random coalitions: ``spark.read.format("coalitions").options(n=..., m=..., law=..., seed=...)``, batch and stream.

Partitions are ranges of draw ids, so a lost task draws the same coalitions again.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "draw_id long, k int, members array<int>"


class Range(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        self.first, self.last = first, last


def _batch(options: dict, first: int, last: int) -> pa.RecordBatch:
    from fairshare.operators.blocks import keyed_draws
    from fairshare.plans.sizes import probabilities

    n = int(options["n"])
    ids = np.arange(first, last)
    b = keyed_draws(ids, n, int(options.get("seed", 7)), probabilities(n, options.get("law", "pair")))
    k = b.sum(1).astype(np.int32)
    offsets = np.concatenate([[0], np.cumsum(k)]).astype(np.int32)
    members = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.nonzero(b)[1].astype(np.int32)))
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(k), members], names=["draw_id", "k", "members"])


class CoalitionReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.options = options

    def partitions(self) -> list[Range]:
        m, tasks = int(self.options["m"]), int(self.options.get("tasks", 8))
        step = max(1, -(-m // tasks))
        return [Range(a, min(m, a + step)) for a in range(0, m, step)]

    def read(self, partition: Range) -> Iterator[pa.RecordBatch]:
        for a in range(partition.first, partition.last, 4096):
            yield _batch(self.options, a, min(partition.last, a + 4096))


class CoalitionStream(SimpleDataSourceStreamReader):
    """``per_batch`` draws a micro-batch, until ``m`` are given."""

    def __init__(self, options: dict) -> None:
        self.options = options

    def initialOffset(self) -> dict:
        return {"draw": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(int(self.options["m"]), start["draw"] + int(self.options.get("per_batch", 1000)))
        return self._rows(start["draw"], end), {"draw": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return self._rows(start["draw"], end["draw"])

    def _rows(self, first: int, last: int) -> Iterator[tuple]:
        if first >= last:
            return iter(())
        batch = _batch(self.options, first, last)
        return iter([tuple(c[i].as_py() for c in batch.columns) for i in range(batch.num_rows)])

    def commit(self, end: dict) -> None:
        pass


class CoalitionSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "coalitions"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> CoalitionReader:
        return CoalitionReader(dict(self.options))

    def simpleStreamReader(self, schema) -> CoalitionStream:
        return CoalitionStream(dict(self.options))


def register(spark: SparkSession) -> None:
    from fairshare.shipping import ship

    ship(spark)
    spark.dataSource.register(CoalitionSource)
