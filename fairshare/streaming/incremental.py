"""Running estimates from a stream of draws: pair state is kept by Spark, values are written after each micro-batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.operators import matrix
from fairshare.operators.accumulate import pairs_sql
from fairshare.operators.evaluate import evaluate
from fairshare.plans.model import Game
from fairshare.sources.coalitions import register


def coalition_stream(spark: SparkSession, n: int, m: int, seed: int = 7, per_batch: int = 1000) -> DataFrame:
    register(spark)
    return spark.readStream.format("coalitions").options(n=n, m=m, seed=seed, per_batch=per_batch).load()


def stream_values(draws: DataFrame, game: Game, path: str, checkpoint: str):
    """Starts the query: (batch_id, player_id, phi) under ``path``; a batch that runs again replaces its own rows."""
    stats = pairs_sql(evaluate(draws, game), game.n)

    def write(batch: DataFrame, batch_id: int) -> None:
        phi = matrix.recover_full(matrix.gaps_plain(batch), game.n, game.total)
        phi.write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")

    return stats.writeStream.outputMode("complete").foreachBatch(write).option("checkpointLocation", checkpoint).start()


def latest_values(spark: SparkSession, path: str) -> DataFrame:
    rows = spark.read.parquet(path)
    last = rows.agg(F.max("batch_id")).first()[0]
    return rows.where(F.col("batch_id") == last).select("player_id", "phi")
