"""Accuracy measures of labels and rankings."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def contingency(a: DataFrame, b: DataFrame, x: str = "x", la: str = "k", lb: str = "t") -> DataFrame:
    """(i, j, n): objects by the label each labelling gives them; objects with one label only don't count."""
    return a.select(x, F.col(la).alias("i")).join(b.select(x, F.col(lb).alias("j")), x).groupBy("i", "j").agg(F.count(F.lit(1)).alias("n"))


def contingency_cube(a: DataFrame, b: DataFrame, x: str = "x", la: str = "k", lb: str = "t") -> DataFrame:
    """Cells, both margins and the total in one pass; ``level`` tells them apart."""
    both = a.select(x, F.col(la).alias("i")).join(b.select(x, F.col(lb).alias("j")), x)
    return both.cube("i", "j").agg(F.count(F.lit(1)).alias("n"), F.grouping_id("i", "j").cast("int").alias("level"))


def nmi(cells: DataFrame) -> DataFrame:
    """One row, ``nmi``: mutual information over the root of the entropies' product, from cells (i, j, n).

    1 if both labellings have one label, 0 if only one of them has.
    """
    total = cells.agg(F.sum("n").alias("all"))
    rows = cells.groupBy("i").agg(F.sum("n").alias("ni"))
    cols = cells.groupBy("j").agg(F.sum("n").alias("nj"))
    p = cells.join(F.broadcast(rows), "i").join(F.broadcast(cols), "j").crossJoin(F.broadcast(total))
    mutual = p.agg(F.sum(F.col("n") / F.col("all") * F.log(F.col("n") * F.col("all") / (F.col("ni") * F.col("nj")))).alias("mi"))
    h1 = rows.crossJoin(F.broadcast(total)).agg((-F.sum(F.col("ni") / F.col("all") * F.log(F.col("ni") / F.col("all")))).alias("h1"), F.count(F.lit(1)).alias("n1"))
    h2 = cols.crossJoin(F.broadcast(total)).agg((-F.sum(F.col("nj") / F.col("all") * F.log(F.col("nj") / F.col("all")))).alias("h2"), F.count(F.lit(1)).alias("n2"))
    both = mutual.crossJoin(h1).crossJoin(h2)
    value = F.when((F.col("n1") == 1) & (F.col("n2") == 1), 1.0).when((F.col("n1") == 1) | (F.col("n2") == 1), 0.0).otherwise(F.col("mi") / F.sqrt(F.col("h1") * F.col("h2")))
    return both.select(value.alias("nmi"))


def nmi_of(a: DataFrame, b: DataFrame, la: str = "k", lb: str = "t") -> float:
    return nmi(contingency(a, b, la=la, lb=lb)).first()[0]


def purity(cells: DataFrame) -> DataFrame:
    """One row: the share of objects that carry their cluster's most common truth."""
    best = cells.groupBy("i").agg(F.max("n").alias("m"), F.sum("n").alias("s"))
    return best.agg((F.sum("m") / F.sum("s")).alias("purity"))


def head_mix(rank: DataFrame, truth: DataFrame, n: int, key: str = "x") -> DataFrame:
    """(t, share): truth classes among the ``n`` best of a ranking (key, score)."""
    head = rank.orderBy(F.desc(F.round("score", 9)), key).limit(n).join(truth.select(key, "t"), key)
    counts = head.groupBy("t").agg(F.count(F.lit(1)).alias("c"))
    return counts.crossJoin(F.broadcast(counts.agg(F.sum("c").alias("s")))).select("t", (F.col("c") / F.col("s")).alias("share"))


def rank_overlap(a: DataFrame, b: DataFrame, n: int, key: str) -> DataFrame:
    """One row: the share of the ``n`` best that two rankings have in common."""
    best = lambda r: r.orderBy(F.desc(F.round("score", 9)), key).limit(n).select(key)
    return best(a).intersect(best(b)).agg((F.count(F.lit(1)) / n).alias("overlap"))


def spearman(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """One row: correlation of the places that two rankings give; equal scores share the mean of their places.

    Places come from counts of equal scores, summed over at most as many distinct scores as the first ranking has.
    """

    def places(r: DataFrame, name: str) -> DataFrame:
        tied = r.groupBy(F.round("score", 12).alias("s")).agg(F.count(F.lit(1)).alias("c"))
        upto = tied.withColumn("upto", F.sum("c").over(Window.orderBy("s")))
        return r.withColumn("s", F.round("score", 12)).join(upto, "s").select(key, (F.col("upto") - (F.col("c") - 1) / 2).alias(name))

    return places(a, "pa").join(places(b, "pb"), key).agg(F.corr("pa", "pb").alias("spearman"))
