"""Queries whose players, draws or numbers come from a given table, read by Spark."""

import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from fairshare import queries as engine
from fairshare.operators import theory

READ = [
    "bias_random6",
    "error_curves_random6",
    "success_rate_random6",
    "shared_matrix_random6",
    "constraint_demo",
    "cover_cost",
    "eval_counts_vote12",
    "functions_array_draws",
    "functions_bit_masks",
    "functions_map_options",
    "source_coalitions",
    "sql_table_functions",
]


@pytest.mark.parametrize("name", READ)
def test_reads_a_given_table(spark, tmp_path, name):
    """Without the tables there is nothing to work on."""
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        engine.queries()[name](spark, str(tmp_path)).collect()


def test_constraint_of_a_tables_values(spark):
    """Independent values show the same variances as drawn ones, whatever their scale."""
    rows = spark.range(60_000).select(F.col("id").alias("key"), (F.randn(3) * 40 + 7).alias("v"))
    r = {x["form"]: x["variance"] for x in theory.constraint_of_values(rows, 10, 1.0, 30).collect()}
    assert abs(r["direct"] - 1) < 0.1 and abs(r["gaps"] / theory.gap_variance(10, 1.0) - 1) < 0.1
