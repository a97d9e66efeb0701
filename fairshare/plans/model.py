"""Games, run settings, schemas, and the errors that estimators raise."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

#: Players are known to the driver one by one (their weights, ids); more than this are refused.
MOST_PLAYERS = 200_000


class BudgetError(ValueError):
    """The budget does not reach what a method needs before it can begin."""


class SchemaError(TypeError):
    """A table lacks columns, or they have other types."""


PLAYERS = T.StructType([T.StructField("game_id", T.StringType()), T.StructField("player_id", T.IntegerType()), T.StructField("player_key", T.StringType())])
DRAWS = T.StructType([T.StructField("draw_id", T.LongType()), T.StructField("k", T.IntegerType()), T.StructField("members", T.ArrayType(T.IntegerType()))])
EVALUATIONS = T.StructType([*DRAWS.fields, T.StructField("u", T.DoubleType())])
PAIR_STATS = T.StructType([T.StructField("i", T.IntegerType()), T.StructField("j", T.IntegerType()), T.StructField("cnt", T.LongType()), T.StructField("sum", T.DoubleType()), T.StructField("sumsq", T.DoubleType())])
VALUES = T.StructType([T.StructField("player_id", T.IntegerType()), T.StructField("phi", T.DoubleType())])


def require_schema(df: DataFrame, schema: T.StructType) -> DataFrame:
    """``df`` if it has the schema's columns and types, in any order and among others."""
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f"{f.name}: {f.dataType.simpleString()}" for f in schema if f.name not in have or have[f.name].simpleString() != f.dataType.simpleString()]
    if wrong:
        raise SchemaError(f"needed, with these types: {', '.join(wrong)}")
    return df


@dataclass(frozen=True)
class Game:
    """``n`` players 0 .. n-1 and a utility of their coalitions (see ``fairshare.functions.utilities``)."""

    n: int
    utility: object
    game_id: str = "game"
    keys: tuple[str, ...] = ()

    def __post_init__(self) -> None:
        if not 1 <= self.n <= MOST_PLAYERS:
            raise ValueError(f"between 1 and {MOST_PLAYERS} players, not {self.n}")

    @property
    def empty(self) -> float:
        return self.utility.at([])

    @property
    def grand(self) -> float:
        return self.utility.at(range(self.n))

    @property
    def total(self) -> float:
        """What the values add up to."""
        return self.grand - self.empty

    def players(self, spark: SparkSession) -> DataFrame:
        keys = self.keys or tuple(str(i) for i in range(self.n))
        return spark.createDataFrame([(self.game_id, i, k) for i, k in enumerate(keys)], PLAYERS)


@dataclass(frozen=True)
class RunSpec:
    """Budget in evaluations, seed, and options by name; ``with_options`` gives a changed copy."""

    m: int
    seed: int = 7
    options: dict = field(default_factory=dict)

    def with_options(self, **more) -> RunSpec:
        return replace(self, options={**self.options, **more})
