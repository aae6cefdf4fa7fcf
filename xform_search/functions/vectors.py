"""Vector functions as columns, and the same by name for SQL."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def numbers(values) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def total(array: Column) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda acc, v: acc + v)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x * y))


def squared_norm(a: Column) -> Column:
    return total(F.transform(a, lambda x: x * x))


def norm(a: Column) -> Column:
    return F.sqrt(squared_norm(a))


def squared_l2(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)))


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(squared_l2(a, b))


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / (norm(a) * norm(b))


def weighted_l2(a: Column, b: Column, weights: Column) -> Column:
    return F.sqrt(total(F.zip_with(F.zip_with(a, b, lambda x, y: x - y), weights, lambda x, w: (w * x) * (w * x))))


def matvec(rows: Column, x: Column) -> Column:
    """An array of rows times a vector."""
    return F.transform(rows, lambda r: dot(r, x))


def transformed_distance(rows: Column, x: Column, q: Column) -> Column:
    """The length of Mx - q, M as an array of rows."""
    return l2(matvec(rows, x), q)


def quadratic(rows: Column, x: Column) -> Column:
    """x' Z x, Z as an array of rows."""
    return dot(matvec(rows, x), x)


#: name -> (parameters, body) of the SQL functions.
SQL_FUNCTIONS = {
    "vec_dot": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, v) -> s + v)"),
    "vec_norm": ("a ARRAY<DOUBLE>", "sqrt(aggregate(a, 0D, (s, v) -> s + v * v))"),
    "vec_l2": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v))"),
    "vec_cosine": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, v) -> s + v) / sqrt(aggregate(a, 0D, (s, v) -> s + v * v) * aggregate(b, 0D, (s, v) -> s + v * v))"),
    "vec_transformed": ("m ARRAY<ARRAY<DOUBLE>>, x ARRAY<DOUBLE>, q ARRAY<DOUBLE>", "sqrt(aggregate(zip_with(transform(m, r -> aggregate(zip_with(r, x, (u, v) -> u * v), 0D, (s, w) -> s + w)), q, (u, v) -> (u - v) * (u - v)), 0D, (s, w) -> s + w))"),
}


def register(spark: SparkSession) -> None:
    for name, (parameters, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS DOUBLE RETURN {body}")
