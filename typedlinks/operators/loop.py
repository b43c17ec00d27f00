"""Mutual refinement: rank each cluster, explain the links, move targets to the nearest centre, repeat."""

from __future__ import annotations

import logging
import time
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.vec import names
from ..sources.store import cleared, cut, load_parts, save_parts, shelf
from . import blocks
from .geometry import assign, assign_by_coefficient, centres, concatenated, distances, reseeded
from .mixture import coefficients, fit_prior
from .network import Network
from .rank import Ranker, Ranks, SimpleRanker, propagate

log = logging.getLogger(__name__)


class EmptyCluster(RuntimeError):
    """A cluster lost its last target in every start that was tried."""


@dataclass(frozen=True)
class Fit:
    """Labels and all that belongs to them; lists hold one entry for each attribute type."""

    k: int
    labels: DataFrame
    ranks: list[Ranks]
    pkx: list[DataFrame]
    coef: DataFrame
    prior: list[list[float]]
    centre: DataFrame
    history: list[dict] = field(default_factory=list)
    sizes: dict = field(default_factory=dict)

    @property
    def rin(self) -> DataFrame:
        return self.ranks[0].rin

    @property
    def pky(self) -> DataFrame:
        return self.ranks[0].pky

    @property
    def n_iter(self) -> int:
        return len(self.history)

    def top(self, n: int = 10, of: str = "attribute") -> DataFrame:
        """(k, place, id, score) of the ``n`` best targets by rank in their cluster, or attributes by conditional rank."""
        if of == "target":
            rows = self.rin.select("k", F.col("x").alias("id"), "score")
        else:
            parts = F.array(*(F.struct(F.lit(i).alias("k"), F.col(c).alias("score")) for i, c in enumerate(names(self.k))))
            rows = self.pky.select(F.col("y").alias("id"), F.explode(parts).alias("e")).select("e.k", "id", "e.score")
        best = Window.partitionBy("k").orderBy(F.desc(F.round("score", 9)), "id")
        return rows.withColumn("place", F.row_number().over(best)).filter(F.col("place") <= n).select("k", "place", "id", "score")

    def predict(self, new: Network) -> DataFrame:
        """(x, k, c*) of targets the fit hasn't seen, from their links alone; rankings, prior and centres stay frozen.

        Scores are divided by the fitted totals, so a target of the fit gets its own coefficients back.
        """
        k = self.k
        sums = self.sizes["propagated"]
        scored = new.links.join(self.pky, "y").groupBy("x").agg(*(F.sum(F.col("w") * F.col(c)).alias(c) for c in names(k)))
        every = new.links.select("x").distinct().join(scored, "x", "left").na.fill(0.0, names(k))
        scaled = every.select("x", *((F.col(c) / s if s else F.lit(0.0)).alias(c) for c, s in zip(names(k), sums, strict=True)))
        coef = coefficients(scaled, self.prior[0])
        return assign(distances(coef, self.centre)).join(coef, "x")

    def cost(self) -> dict:
        """Counts of the cost formula t(t1 E + t2(KE + K + mK) + mK²) and its value."""
        t, t1, t2 = self.n_iter, self.sizes["rank_rounds"], self.sizes["em_rounds"]
        e, m, k = self.sizes["links"], self.sizes["m"], self.k
        return {"t": t, "t1": t1, "t2": t2, "k": k, "m": m, "links": e, "operations": t * (t1 * e + t2 * (k * e + k + m * k) + m * k * k)}

    def save(self, path: str) -> None:
        save_parts({"labels": self.labels, "rin": self.rin, "pky": self.pky, "pkx": self.pkx[0], "coef": self.coef, "centre": self.centre}, {"k": self.k, "prior": self.prior, "history": self.history, "sizes": self.sizes}, path)

    @classmethod
    def load(cls, spark, path: str) -> Fit:
        p, q = load_parts(spark, path, ("labels", "rin", "pky", "pkx", "coef", "centre"))
        return cls(q["k"], p["labels"], [Ranks(p["rin"], p["pky"], q["k"])], [p["pkx"]], p["coef"], q["prior"], p["centre"], q["history"], q["sizes"])


def initial_labels(net: Network, k: int, init: str | DataFrame = "random", seed: int = 0) -> DataFrame:
    """(x, k) to start with: by a seeded hash, by id modulo K, or as given; seeds label their nearest targets."""
    targets = net.links.select("x").distinct()
    if isinstance(init, str):
        if init == "modulo":
            return targets.select("x", F.pmod(F.col("x").cast("long"), F.lit(k)).cast("int").alias("k"))
        return targets.select("x", F.pmod(F.xxhash64("x", F.lit(seed)), F.lit(k)).cast("int").alias("k"))
    return init.select("x", F.col("k").cast("int").alias("k"))


def seeded_labels(net: Network, seeds: DataFrame, k: int, ranker: Ranker | None = None) -> DataFrame:
    """(x, k) of all targets from a few ``seeds`` (x, k): seed clusters are ranked, others take the best coefficient."""
    ranks = (ranker or SimpleRanker()).rank(net, seeds, k)
    coef = coefficients(propagate(net, ranks.pky, k), [1.0 / k] * k)
    near = assign(distances(coef, centres(coef, seeds)))
    own = seeds.select("x", F.col("k").alias("own"))
    return near.join(own, "x", "left").select("x", F.coalesce("own", "k").cast("int").alias("k"))


@dataclass(frozen=True)
class MutualRefiner:
    """The full loop over one network, or over several that share their targets (one for each attribute type).

    Stops when no more than ``eps`` of the targets change their label, when labels come back that were there before, or
    after ``max_iter`` rounds; all rounds are run if ``eps`` is negative. A cluster that runs empty restarts it from random labels by the next seed, whatever the
    first start was, ``max_restarts`` times. A ranker whose ``start`` is "previous" goes on from the last round's ranks.
    With ``on_empty`` "reseed" an empty cluster takes the target farthest from its own centre instead, and the loop goes
    on; with "keep" it goes on with an empty cluster, which has no rank, no centre and a prior of 0. State of rounds that
    nothing reads any more is freed on the way. A network laid out by attribute is scanned in place of joins.
    """

    k: int
    ranker: Ranker = SimpleRanker()
    em_rounds: int = 5
    max_iter: int = 20
    eps: float = 0.0
    init: str | DataFrame = "random"
    seed: int = 0
    max_restarts: int = 5
    on_empty: str = "restart"
    assign_by: str = "centre"
    prior: str = "em"
    block_weights: list[float] | None = None
    final_rank: bool = True
    allow_large_target: bool = False

    def fit(self, net: Network | list[Network]) -> Fit:
        nets = [n.counted() for n in (net if isinstance(net, list) else [net])]
        n_attr = nets[0].links.select("y").distinct().count() if nets[0].blocks is None else nets[0].blocks.n
        if nets[0].m() > n_attr and not self.allow_large_target:
            log.warning("%d targets but %d attributes: the smaller type converges faster as the target", nets[0].m(), n_attr)
        for tried in range(self.max_restarts + 1):
            fit = self.run(nets, self.seed + tried, self.init if tried == 0 else "random")
            if fit is not None:
                return fit
            log.info("a cluster ran empty; start %d is random", tried + 1)
        raise EmptyCluster(f"a cluster of {self.k} ran empty in {tried + 1} starts")

    def step(self, nets: list[Network], labels: DataFrame, last: list[Ranks] | None = None) -> tuple[list[Ranks], list[DataFrame], list[list[float]], DataFrame, DataFrame, list[list[float]]]:
        ranks, pkxs, priors, coefs, traces = [], [], [], [], []
        for i, net in enumerate(nets):
            ranker = replace(self.ranker, previous=last[i].pky) if last and getattr(self.ranker, "start", None) == "previous" else self.ranker
            r = ranker.rank(net, labels, self.k)
            r = replace(r, pky=cut(r.pky, "pky"))
            pkx = cut(propagate(net, r.pky, self.k), "pkx")
            prior, trace = fit_prior(net, pkx, r.pky, self.k, 0 if self.prior == "uniform" else self.em_rounds)
            ranks.append(r)
            pkxs.append(pkx)
            priors.append(prior)
            coefs.append(coefficients(pkx, prior))
            traces.append(trace)
        coef = coefs[0] if len(coefs) == 1 else concatenated(coefs, self.block_weights)
        coef = cut(coef, "coef")
        return ranks, pkxs, priors, coef, cut(centres(coef, labels), "centres"), traces

    def run(self, nets: list[Network], seed: int, init: str | DataFrame) -> Fit | None:
        spark = nets[0].links.sparkSession
        labels = cut(initial_labels(nets[0], self.k, init, seed), "labels")
        if len(nets) == 1 and blocks.can_rank(nets[0], self.ranker, self.k):
            return blocks.run(nets[0], self, labels)
        history: list[dict] = []
        before: set[int] = set()
        ranks, shelves = None, []
        for _ in range(self.max_iter):
            if self.on_empty != "keep" and labels.select("k").distinct().count() < self.k:
                return None
            began = time.time()
            with shelf(spark) as place:
                ranks, pkxs, priors, coef, centre, traces = self.step(nets, labels, ranks)
                dist = distances(coef, centre)
                new = cut(assign_by_coefficient(coef) if self.assign_by == "coefficient" else assign(dist), "labels")
                if self.on_empty == "reseed":
                    new = cut(reseeded(new, dist, self.k), "labels")
            shelves.append(place)
            if len(shelves) > 2:  # the last round's labels and ranks are still read
                cleared(spark, shelves.pop(0))
            row = new.join(labels.select("x", F.col("k").alias("o")), "x").agg(F.avg(F.when(F.col("o") != F.col("k"), 1.0).otherwise(0.0)).alias("changed"), F.bit_xor(F.xxhash64("x", "k")).alias("state")).first()
            history.append({"iter": len(history) + 1, "changed": row["changed"], "loglik": traces[0][-1] if traces[0] else None, "loglik_by_round": traces[0], "prior": priors[0], "rank_rounds": ranks[0].rounds, "seconds": time.time() - began})
            labels = new
            if self.eps >= 0 and (row["changed"] <= self.eps or row["state"] in before):
                break
            before.add(row["state"])
        if self.on_empty != "keep" and labels.select("k").distinct().count() < self.k:
            return None
        if self.final_rank and history and history[-1]["changed"] > 0:
            ranks, pkxs, priors, coef, centre, _ = self.step(nets, labels, ranks)
        net = nets[0]
        scored = net.links.join(ranks[0].pky, "y").agg(*(F.sum(F.col("w") * F.col(c)).alias(c) for c in names(self.k))).first()
        rounds = getattr(self.ranker, "rounds", 1)
        sizes = {"propagated": [scored[c] or 0.0 for c in names(self.k)], "links": sum(n.links.count() for n in nets), "m": net.m(), "rank_rounds": rounds, "em_rounds": self.em_rounds}
        return Fit(self.k, labels, ranks, pkxs, coef, priors, centre, history, sizes)


def best_of(net: Network, refiner: MutualRefiner, runs: int) -> Fit:
    """The run with the highest log-likelihood of several seeds; runs that end with an empty cluster don't count."""
    best = None
    for i in range(runs):
        try:
            fit = replace(refiner, seed=refiner.seed + 1000 * i).fit(net)
        except EmptyCluster:
            continue
        score = fit.history[-1]["loglik"]
        if best is None or (score or 0) > (best.history[-1]["loglik"] or 0):
            best = fit
    if best is None:
        raise EmptyCluster(f"no run of {runs} kept {refiner.k} clusters")
    return best


def two_stage(net: Network, labels: DataFrame, k: int, ranker: Ranker | None = None) -> Ranks:
    """Cluster first, rank afterwards: the ranking of given clusters, without refinement."""
    return (ranker or SimpleRanker()).rank(net, labels, k)


def cluster_overlap(pky: DataFrame, k: int) -> DataFrame:
    """(i, j, cosine) of each two clusters' attribute rankings: how distinct they are."""
    c = names(k)
    pairs = [(i, j) for i in range(k) for j in range(i + 1, k)]
    sums = pky.agg(*(F.sum(F.col(a) * F.col(a)).alias(f"s{i}") for i, a in enumerate(c)), *(F.sum(F.col(c[i]) * F.col(c[j])).alias(f"d{i}_{j}") for i, j in pairs))
    rows = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), (F.col(f"d{i}_{j}") / F.sqrt(F.col(f"s{i}") * F.col(f"s{j}"))).alias("cosine")) for i, j in pairs))
    return sums.select(F.explode(rows).alias("e")).select("e.*")


