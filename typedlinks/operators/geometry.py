"""Clusters in the space of membership coefficients: centres, cosine distances, assignment."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vec import cosine_distance

#: Distances are rounded before ties go to the lowest cluster.
TIE_DIGITS = 9


def dims(coef: DataFrame) -> list[str]:
    return [c for c in coef.columns if c != "x"]


def centres(coef: DataFrame, labels: DataFrame) -> DataFrame:
    """(k, m*): the mean coefficients of each cluster's members, each counted once."""
    return coef.join(labels.select("x", "k"), "x").groupBy("k").agg(*(F.avg(c).alias(f"m{i}") for i, c in enumerate(dims(coef))))


def distances(coef: DataFrame, centre: DataFrame) -> DataFrame:
    """(x, k, distance): K rows of centres go to every task."""
    own = dims(coef)
    d = cosine_distance([F.col(c) for c in own], [F.col(f"m{i}") for i in range(len(own))])
    return coef.crossJoin(F.broadcast(centre)).select("x", "k", d.alias("distance"))


def assign(dist: DataFrame) -> DataFrame:
    """(x, k) of the nearest centre; the lowest k of equally near ones."""
    near = F.min(F.struct(F.round("distance", TIE_DIGITS).alias("d"), F.col("k"))).alias("near")
    return dist.groupBy("x").agg(near).select("x", F.col("near.k").alias("k"))


def reseeded(labels: DataFrame, dist: DataFrame, k: int) -> DataFrame:
    """``labels`` with each empty cluster given a target: those farthest from their own centres, the first by id of equals."""
    empty = sorted(set(range(k)) - {r["k"] for r in labels.select("k").distinct().collect()})
    if not empty:
        return labels
    own = dist.join(labels, ["x", "k"]).orderBy(F.desc(F.round("distance", 6)), "x").limit(len(empty)).collect()
    moved = F.coalesce(*(F.when(F.col("x") == F.lit(r["x"]), F.lit(i)) for i, r in zip(empty, own, strict=False)), F.col("k"))
    return labels.select("x", moved.cast("int").alias("k"))


def assign_by_coefficient(coef: DataFrame) -> DataFrame:
    """(x, k) of the largest coefficient; the lowest k of equally large ones."""
    own = dims(coef)
    rows = F.array(*(F.struct((-F.round(c, TIE_DIGITS)).alias("v"), F.lit(i).alias("k")) for i, c in enumerate(own)))
    return coef.select("x", F.array_min(rows)["k"].alias("k"))


def coefficient_frame(coef: DataFrame, truth: DataFrame) -> DataFrame:
    """(x, c*, t): coefficients beside the true class, to be drawn; targets without a class have none."""
    return coef.join(truth.select("x", "t"), "x", "left")


def change_ratio(old: DataFrame, new: DataFrame) -> DataFrame:
    """One row: the share of targets whose label differs."""
    both = old.select("x", F.col("k").alias("o")).join(new.select("x", "k"), "x")
    return both.agg(F.avg(F.when(F.col("o") != F.col("k"), 1.0).otherwise(0.0)).alias("change_ratio"))


def empty_clusters(labels: DataFrame, k: int) -> DataFrame:
    """(k) of clusters without a member."""
    return labels.sparkSession.range(k).select(F.col("id").cast("int").alias("k")).join(labels.select("k").distinct(), "k", "left_anti")


def concatenated(parts: list[DataFrame], weights: list[float] | None = None) -> DataFrame:
    """Coefficients of several attribute types side by side, each block times its weight.

    A target that a type doesn't know gets equal coefficients there.
    """
    weights = weights or [1.0] * len(parts)
    blocks = []
    for b, (part, w) in enumerate(zip(parts, weights, strict=True)):
        blocks.append(part.select("x", *((F.col(c) * w).alias(f"b{b}_{i}") for i, c in enumerate(dims(part)))))
    out = reduce(lambda p, q: p.join(q, "x", "full"), blocks)
    fill = {c: weights[int(c[1:].split("_")[0])] / len(dims(parts[int(c[1:].split("_")[0])])) for c in out.columns if c != "x"}
    return out.na.fill(fill)
