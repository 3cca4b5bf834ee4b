"""The vector functions as SQL functions of the session."""

from __future__ import annotations

from pyspark.sql import SparkSession

_BODIES = {
    "vec_hadamard": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "zip_with(a, b, (x, y) -> x * y)"),
    "vec_dot": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)"),
    "vec_cp3": (
        "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, c ARRAY<DOUBLE>", "DOUBLE",
        "aggregate(zip_with(zip_with(a, b, (x, y) -> x * y), c, (x, y) -> x * y), 0D, (s, x) -> s + x)",
    ),
    "vec_norm": ("a ARRAY<DOUBLE>, p DOUBLE", "DOUBLE", "pow(aggregate(transform(a, x -> pow(abs(x), p)), 0D, (s, x) -> s + x), 1 / p)"),
    "vec_softplus": ("x DOUBLE", "DOUBLE", "greatest(x, 0D) + log1p(exp(-abs(x)))"),
    "vec_sigmoid": ("x DOUBLE", "DOUBLE", "1 / (1 + exp(-x))"),
    "vec_relu": ("x DOUBLE", "DOUBLE", "greatest(x, 0D)"),
}


def register_functions(spark: SparkSession) -> list[str]:
    """Create (or replace) the temporary SQL functions; returns their names."""
    for name, (args, kind, body) in _BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    return list(_BODIES)
