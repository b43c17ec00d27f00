"""The mixture over links: how much of the observed weight each cluster explains, by EM with frozen rankings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vec import names, total
from ..sources.store import cut, small
from .network import Network


def joint(net: Network, pkx: DataFrame, pky: DataFrame, k: int) -> DataFrame:
    """(x, y, w, a*): each link with the product of its ends' conditional ranks in each cluster."""
    right = pkx.withColumnsRenamed({c: f"x_{c}" for c in names(k)})
    both = net.links.join(pky, "y").join(small(right, net.m(), k), "x")
    return both.select("x", "y", F.col("w").cast("double").alias("w"), *((F.col(c) * F.col(f"x_{c}")).alias(f"a{i}") for i, c in enumerate(names(k))))


def prior_row(df: DataFrame, prior: list[float]) -> DataFrame:
    """The prior as a row beside every link, so that each round runs the same generated code."""
    return df.crossJoin(F.broadcast(df.sparkSession.createDataFrame([tuple(float(p) for p in prior)], ", ".join(f"u{i} double" for i in range(len(prior))))))


def mass_of(k: int):
    return total([F.col(f"u{i}") * F.col(f"a{i}") for i in range(k)])


def link_posterior(net: Network, pkx: DataFrame, pky: DataFrame, prior: list[float]) -> DataFrame:
    """(x, y, w, p*): share of each cluster in each link; links without mass in any cluster are left out."""
    k = len(prior)
    rows = prior_row(joint(net, pkx, pky, k), prior).withColumn("z", mass_of(k)).filter("z > 0")
    return rows.select("x", "y", "w", *((F.col(f"u{i}") * F.col(f"a{i}") / F.col("z")).alias(f"p{i}") for i in range(k)))


def em_round(links: DataFrame, prior: list[float]) -> tuple[list[float], float, float]:
    """New prior, log-likelihood of the old one, and the weight of links without mass: one row comes to the driver."""
    k = len(prior)
    rows = prior_row(links, prior).withColumn("z", mass_of(k))
    on = F.col("z") > 0
    sums = [F.sum(F.when(on, F.col("w") * F.col(f"u{i}") * F.col(f"a{i}") / F.col("z"))).alias(f"s{i}") for i in range(k)]
    row = rows.agg(*sums, F.sum(F.when(on, F.col("w") * F.log("z"))).alias("ll"), F.sum(F.when(~on, F.col("w"))).alias("lost"), F.sum(F.when(on, F.col("w"))).alias("kept")).first()
    if not row["kept"]:
        return prior, float("-inf"), row["lost"] or 0.0
    return [(row[f"s{i}"] or 0.0) / row["kept"] for i in range(k)], row["ll"], row["lost"] or 0.0


def collapsed(links: DataFrame, k: int) -> DataFrame:
    """The same links for EM with those that only one cluster can explain summed to a row for each such cluster.

    Their posterior is one-hot for any positive prior, so only their weight counts in the prior; their log-likelihood
    needs the weighted log of a, kept as ``c``.
    """
    alive = total([F.when(F.col(f"a{i}") > 0, 1).otherwise(0) for i in range(k)])
    only = F.coalesce(*(F.when(F.col(f"a{i}") > 0, F.lit(i)) for i in range(k)))
    value = F.coalesce(*(F.when(F.col(f"a{i}") > 0, F.col(f"a{i}")) for i in range(k)))
    decided = links.withColumn("alive", alive).filter("alive = 1").groupBy(only.alias("only")).agg(F.sum("w").alias("w"), F.sum(F.col("w") * F.log(value)).alias("c"))
    one = decided.select("w", "c", *(F.when(F.col("only") == i, 1.0).otherwise(0.0).alias(f"a{i}") for i in range(k)))
    rest = links.withColumn("alive", alive).filter("alive <> 1").select("w", F.lit(0.0).alias("c"), *(f"a{i}" for i in range(k)))
    return rest.unionByName(one)


def fit_prior(net: Network, pkx: DataFrame, pky: DataFrame, k: int, rounds: int = 5, tol: float = 0.0, start: list[float] | None = None, shortcut: bool = True) -> tuple[list[float], list[float]]:
    """Prior after ``rounds`` of EM from ``start`` (uniform), and the log-likelihood before each round and after the last."""
    prior = [1.0 / k] * k if start is None else [float(p) / sum(start) for p in start]
    if rounds == 0:
        return prior, []
    links = joint(net, pkx, pky, k)
    links = cut(collapsed(links, k) if shortcut else links.withColumn("c", F.lit(0.0)), "joint")
    bonus = links.agg(F.sum("c")).first()[0] or 0.0
    trace = []
    for _ in range(rounds):
        new, ll, _ = em_round(links, prior)
        trace.append(ll + bonus)
        moved = max(abs(a - b) for a, b in zip(new, prior, strict=True))
        prior = new
        if tol > 0 and moved <= tol:
            break
    trace.append(em_round(links, prior)[1] + bonus)
    return prior, trace


def coefficients(pkx: DataFrame, prior: list[float]) -> DataFrame:
    """(x, c*): membership coefficients; uniform for a target that no cluster ranks."""
    k = len(prior)
    parts = [F.col(c) * float(u) for c, u in zip(names(k), prior, strict=True)]
    z = total(parts)
    return pkx.select("x", *(F.when(z > 0, p / z).otherwise(1.0 / k).alias(f"c{i}") for i, p in enumerate(parts)))


def log_likelihood(net: Network, pkx: DataFrame, pky: DataFrame, prior: list[float]) -> float:
    return em_round(joint(net, pkx, pky, len(prior)), prior)[1]


def q_value(net: Network, pkx: DataFrame, pky: DataFrame, old: list[float], new: list[float]) -> float:
    """Expected complete-data log-likelihood of prior ``new`` under the posteriors of ``old``."""
    k = len(old)
    rows = prior_row(joint(net, pkx, pky, k), old).withColumn("z", mass_of(k)).filter("z > 0")
    part = total([F.when((F.col(f"a{i}") > 0) & (F.lit(float(new[i])) > 0), F.col("w") * F.col(f"u{i}") * F.col(f"a{i}") / F.col("z") * (F.log(F.lit(float(new[i]))) + F.log(f"a{i}"))).otherwise(0.0) for i in range(k)])
    return rows.agg(F.sum(part)).first()[0] or 0.0


def explain(coef: DataFrame, pky: DataFrame, x, k: int) -> DataFrame:
    """(y, score): the attribute distribution that the mixture gives target ``x``."""
    own = coef.filter(F.col("x") == F.lit(x)).select(*(f"c{i}" for i in range(k)))
    return pky.crossJoin(F.broadcast(own)).select("y", total([F.col(f"c{i}") * F.col(c) for i, c in enumerate(names(k))]).alias("score"))
