"""Vector functions for SQL text, written as SQL expressions where those can say it."""

from __future__ import annotations

from pyspark.sql import SparkSession

_DOUBLES = "ARRAY<DOUBLE>"
FUNCTIONS = {
    "gl_dot": (f"x {_DOUBLES}, y {_DOUBLES}", "DOUBLE", "aggregate(zip_with(x, y, (u, v) -> u * v), CAST(0 AS DOUBLE), (s, t) -> s + t)"),
    "gl_axpy": (f"k DOUBLE, x {_DOUBLES}, y {_DOUBLES}", _DOUBLES, "zip_with(x, y, (u, v) -> k * u + v)"),
    "gl_relu": (f"x {_DOUBLES}", _DOUBLES, "transform(x, v -> greatest(v, CAST(0 AS DOUBLE)))"),
    "gl_leaky": (f"x {_DOUBLES}, slope DOUBLE", _DOUBLES, "transform(x, v -> if(v > 0, v, slope * v))"),
    "gl_softmax": (f"x {_DOUBLES}", _DOUBLES, "transform(x, v -> exp(v - array_max(x)) / aggregate(x, CAST(0 AS DOUBLE), (s, t) -> s + exp(t - array_max(x))))"),
}


def register(spark: SparkSession) -> list[str]:
    """Make the functions known to the session's SQL; their names."""
    for name, (takes, gives, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({takes}) RETURNS {gives} RETURN {body}")
    return list(FUNCTIONS)
