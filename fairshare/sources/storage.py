"""Reading player, fact and utility tables in common formats, and writing results and evaluation caches so that reruns are safe."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fairshare.operators.evaluate import evaluate
from fairshare.plans.model import Game


def load(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None) -> DataFrame:
    """Parquet and ORC carry their schemas; CSV and JSON need one, as inference would read all data twice."""
    reader = spark.read
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"a schema is needed to read {kind}")
    if schema is not None:
        reader = reader.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_values(values: DataFrame, path: str, game_id: str, estimator: str, m: int, seed: int) -> None:
    """One folder per run: a rerun replaces its own rows only."""
    run = {"game_id": F.lit(game_id), "estimator": F.lit(estimator), "m": F.lit(m), "seed": F.lit(seed)}
    (values.withColumns(run).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("game_id", "estimator", "m", "seed").parquet(path))


def write_evaluations(evals: DataFrame, path: str, fingerprint: str) -> None:
    """The evaluation cache: by game and size, so that a run reads the strata that it needs."""
    keyed = evals.select(F.array_join(F.transform("members", lambda i: i.cast("string")), ",").alias("mask"), "k", "u").dropDuplicates(["mask"])
    keyed.withColumn("game", F.lit(fingerprint)).write.mode("append").partitionBy("game", "k").parquet(path)


def cached_evaluate(spark: SparkSession, draws: DataFrame, game: Game, path: str) -> DataFrame:
    """Evaluates only coalitions that the cache lacks, and adds them to it."""
    mask = F.array_join(F.transform("members", lambda i: i.cast("string")), ",")
    keyed = draws.withColumn("mask", mask)
    name = game.utility.fingerprint()
    try:
        held = spark.read.schema("mask string, u double, game string, k int").parquet(path).where(F.col("game") == name).select("mask", "u").dropDuplicates(["mask"])
        new = keyed.join(held, "mask", "left_anti")
    except Exception as problem:
        if "PATH_NOT_FOUND" not in str(problem):
            raise
        new = keyed
    fresh = evaluate(new.dropDuplicates(["mask"]).select("draw_id", "k", "members"), game)
    write_evaluations(fresh, path, name)
    held = spark.read.schema("mask string, u double, game string, k int").parquet(path).where(F.col("game") == name).select("mask", "u").dropDuplicates(["mask"])
    return keyed.join(held, "mask").select(*draws.columns, "u")
