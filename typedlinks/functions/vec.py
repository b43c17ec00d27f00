"""K-wide arithmetic as scalar columns (in generated code) and as arrays (for any length)."""

from __future__ import annotations

from functools import reduce
from operator import add

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def names(k: int, stem: str = "p") -> list[str]:
    return [f"{stem}{i}" for i in range(k)]


def total(cols: list[Column]) -> Column:
    return reduce(add, cols)


def dot(a: list[Column], b: list[Column]) -> Column:
    return total([x * y for x, y in zip(a, b, strict=True)])


def cosine_distance(a: list[Column], b: list[Column]) -> Column:
    """1 minus the cosine; 1 if either vector is zero."""
    size = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(size > 0, 1 - dot(a, b) / size).otherwise(1.0)


def to_rows(df: DataFrame, key: str, k: int, stem: str = "p", value: str = "score", digits: int | None = 6) -> DataFrame:
    """K columns as rows (key, k, value)."""
    parts = F.array(*(F.struct(F.lit(i).alias("k"), F.col(n).alias("v")) for i, n in enumerate(names(k, stem))))
    out = df.select(key, F.explode(parts).alias("e")).select(key, F.col("e.k").alias("k"), F.col("e.v").alias(value))
    return out if digits is None else out.withColumn(value, F.round(value, digits))


def to_columns(df: DataFrame, key: str, k: int, stem: str = "p", value: str = "score") -> DataFrame:
    """Rows (key, k, value) as K columns; what has no row is 0."""
    return df.groupBy(key).agg(*(F.sum(F.when(F.col("k") == i, F.col(value)).otherwise(0.0)).alias(n) for i, n in enumerate(names(k, stem))))


def array_dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)


def array_norm(a: Column) -> Column:
    return F.sqrt(array_dot(a, a))


def array_cosine_distance(a: Column, b: Column) -> Column:
    size = array_norm(a) * array_norm(b)
    return F.when(size > 0, 1 - array_dot(a, b) / size).otherwise(1.0)


def array_normalised(a: Column) -> Column:
    s = F.aggregate(a, F.lit(0.0), lambda s, v: s + v)
    return F.when(s > 0, F.transform(a, lambda v: v / s)).otherwise(a)
