"""The maps as SQL functions."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: Name, signature and body of each function.
FUNCTIONS = (
    ("gamma_map", "x DOUBLE, g DOUBLE", "pow(x, g)"),
    ("loglike_map", "x DOUBLE, t DOUBLE", "log1p(pow(10D, t) * x) / log1p(pow(10D, t))"),
    ("inverse_loglike_map", "y DOUBLE, t DOUBLE", "expm1(y * log1p(pow(10D, t))) / pow(10D, t)"),
)


def register(spark: SparkSession) -> None:
    """Make the functions of FUNCTIONS available to spark.sql in this session."""
    for name, arguments, body in FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS DOUBLE RETURN {body}")
