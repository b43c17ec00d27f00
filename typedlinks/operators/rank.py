"""Ranking functions: all K clusters in one job, K scalar columns p0..p(K-1) for each object."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vec import names
from ..sources.store import cut, small
from .network import Network


@dataclass(frozen=True)
class Ranks:
    """``rin`` (x, k, score) inside its own cluster; ``pky`` (y, p*) given each cluster; K."""

    rin: DataFrame
    pky: DataFrame
    k: int
    rounds: int = 1


class Ranker(Protocol):
    def rank(self, net: Network, labels: DataFrame, k: int) -> Ranks: ...


def one_cluster(net: Network) -> DataFrame:
    return net.links.select("x").distinct().withColumn("k", F.lit(0))


def normalised(df: DataFrame, cols: list[str]) -> DataFrame:
    """Each of ``cols`` over its sum; one row of sums goes to every task, the rows don't move."""
    sums = df.agg(*(F.sum(c).alias(f"_t_{c}") for c in cols))
    parts = {c: F.when(F.col(f"_t_{c}") > 0, F.col(c) / F.col(f"_t_{c}")).otherwise(0.0) for c in cols}
    return df.crossJoin(F.broadcast(sums)).withColumns(parts).drop(*(f"_t_{c}" for c in cols))


def within(scored: DataFrame) -> DataFrame:
    """(x, k, score) normalised in each k; sums of a few rows come back by a join on k."""
    sums = scored.groupBy("k").agg(F.sum("score").alias("_t"))
    return scored.join(F.broadcast(sums), "k").select("x", "k", F.when(F.col("_t") > 0, F.col("score") / F.col("_t")).otherwise(0.0).alias("score"))


def by_cluster(k: int, value: str = "w") -> list:
    return [F.sum(F.when(F.col("k") == i, F.col(value)).otherwise(0.0)).alias(n) for i, n in enumerate(names(k))]


@dataclass(frozen=True)
class SimpleRanker:
    """Shares of link weight: of a cluster's weight for its targets, of the weight each attribute has with it."""

    def rank(self, net: Network, labels: DataFrame, k: int) -> Ranks:
        linked = net.labelled(labels)
        pky = normalised(linked.groupBy("y").agg(*by_cluster(k)), names(k))
        rin = within(linked.groupBy("x", "k").agg(F.sum("w").cast("double").alias("score")))
        return Ranks(rin, pky, k)


@dataclass(frozen=True)
class AuthorityRanker:
    """Good attributes have links with good targets and with good attributes; a reconstruction, see README.

    A round scores each target by its links' attributes, then each attribute by ``alpha`` times its links' targets plus
    (1 - alpha) times its peers, both normalised. alpha = 1 needs no peers. Stops after ``rounds``, or before if no
    cluster's scores move by over ``tol`` in all (0: never). ``block_norm`` scales links and peers to weight 1 each.
    """

    alpha: float = 0.95
    rounds: int = 10
    tol: float = 0.0
    start: str = "uniform"
    block_norm: bool = False
    previous: DataFrame | None = None

    def rank(self, net: Network, labels: DataFrame, k: int) -> Ranks:
        cols = names(k)
        linked = net.labelled(labels)
        if self.block_norm:
            linked = linked.crossJoin(F.broadcast(net.links.agg(F.sum("w").alias("_w")))).withColumn("w", F.col("w") / F.col("_w")).drop("_w")
        peers = net.peers if self.alpha < 1 else None
        if peers is not None and self.block_norm:
            peers = peers.crossJoin(F.broadcast(peers.agg(F.sum("w").alias("_w")))).withColumn("w", F.col("w") / F.col("_w")).drop("_w")
        if self.start == "previous" and self.previous is not None:
            state = self.previous
        elif self.start == "simple":
            state = SimpleRanker().rank(net, labels, k).pky
        else:
            state = normalised(net.links.select("y").distinct().withColumns({c: F.lit(1.0) for c in cols}), cols)
        state, rin, done = cut(state, "authority"), None, 0
        for done in range(1, self.rounds + 1):  # noqa: B007
            own = F.expr("CASE " + " ".join(f"WHEN k = {i} THEN {c}" for i, c in enumerate(cols)) + " END")
            rin = within(linked.join(state, "y").groupBy("x", "k").agg(F.sum(F.col("w") * own).alias("score")))
            scored = linked.join(small(rin.select("x", "score"), net.m(), 2), "x").withColumn("v", F.col("w") * F.col("score"))
            new = scored.groupBy("y").agg(*by_cluster(k, "v"))
            if peers is not None:
                inflow = peers.join(state.withColumnRenamed("y", "y2"), "y2").groupBy(F.col("y1").alias("y")).agg(*(F.sum(F.col("w") * F.col(c)).alias(f"q{i}") for i, c in enumerate(cols)))
                new = new.join(inflow, "y", "full").select("y", *((self.alpha * F.coalesce(c, F.lit(0.0)) + (1 - self.alpha) * F.coalesce(f"q{i}", F.lit(0.0))).alias(c) for i, c in enumerate(cols)))
            nxt = cut(normalised(new, cols), "authority")
            if self.tol > 0:
                old = state.withColumnsRenamed({c: f"o{c}" for c in cols})
                gap = nxt.join(old, "y", "full").agg(F.greatest(F.lit(0.0), *(F.sum(F.abs(F.coalesce(c, F.lit(0.0)) - F.coalesce(f"o{c}", F.lit(0.0)))) for c in cols))).first()[0]
                if gap is not None and gap <= self.tol:
                    state = nxt
                    break
            state = nxt
        return Ranks(SimpleRanker().rank(net, labels, k).rin if rin is None else rin, state, k, done)


def propagate(net: Network, pky: DataFrame, k: int) -> DataFrame:
    """(x, p*): each cluster's attribute ranking pushed back over all targets, normalised over them."""
    scored = net.links.join(pky, "y").groupBy("x").agg(*(F.sum(F.col("w") * F.col(c)).alias(c) for c in names(k)))
    every = net.links.select("x").distinct().join(scored, "x", "left").na.fill(0.0, names(k))
    return normalised(every, names(k))


@dataclass(frozen=True)
class WalkRanker:
    """Random-walk ranking of one type: a restart share plus damped inflow by link weight; dangling mass is spread."""

    damping: float = 0.85
    rounds: int = 20
    seeds: DataFrame | None = None

    def scores(self, edges: DataFrame) -> DataFrame:
        """(id, score) from edges (src, dst, w). With ``seeds`` (id) the restart goes to them alone, a trusted start."""
        out = edges.groupBy("src").agg(F.sum("w").alias("out"))
        share = cut(edges.join(out, "src").select("src", "dst", (F.col("w") / F.col("out")).alias("s")), "share")
        nodes = cut(edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct(), "nodes")
        if self.seeds is None:
            jump = normalised(nodes.withColumn("jump", F.lit(1.0)), ["jump"])
        else:
            marked = nodes.join(self.seeds.select("id").distinct().withColumn("jump", F.lit(1.0)), "id", "left").na.fill(0.0, ["jump"])
            jump = normalised(marked, ["jump"])
        jump = cut(jump, "jump")
        state = jump.select("id", F.col("jump").alias("score"))
        for _ in range(self.rounds):
            live = state.filter("score > 0")  # the others send nothing
            inflow = cut(share.join(live, F.col("src") == F.col("id")).groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("s") * F.col("score")).alias("inflow")), "inflow")
            moved = inflow.agg(F.coalesce(F.sum("inflow"), F.lit(0.0)).alias("moved"))
            rest = 1 - self.damping * F.col("moved")
            state = cut(jump.join(inflow, "id", "left").crossJoin(F.broadcast(moved)).select("id", (self.damping * F.coalesce("inflow", F.lit(0.0)) + rest * F.col("jump")).alias("score")), "walk")
        return state


@dataclass(frozen=True)
class HubAuthorityRanker:
    """Two score vectors, each the weighted sum of the other; 1- or 2-norm."""

    rounds: int = 10
    norm: int = 1

    def scores(self, net: Network) -> tuple[DataFrame, DataFrame]:
        def scaled(df: DataFrame) -> DataFrame:
            size = df.agg((F.sum("score") if self.norm == 1 else F.sqrt(F.sum(F.col("score") * F.col("score")))).alias("_n"))
            return df.crossJoin(F.broadcast(size)).withColumn("score", F.col("score") / F.col("_n")).drop("_n")

        ry = cut(scaled(net.links.select("y").distinct().withColumn("score", F.lit(1.0))), "hub")
        rx = None
        for _ in range(self.rounds):
            rx = scaled(net.links.join(ry, "y").groupBy("x").agg(F.sum(F.col("w") * F.col("score")).alias("score")))
            ry = cut(scaled(net.links.join(rx, "x").groupBy("y").agg(F.sum(F.col("w") * F.col("score")).alias("score"))), "hub")
        return scaled(net.links.join(ry, "y").groupBy("x").agg(F.sum(F.col("w") * F.col("score")).alias("score"))) if rx is None else rx, ry


@dataclass(frozen=True)
class TypedPopularityRanker:
    """Popularity over typed links (src_type, src, dst_type, dst, w): inflow of block (a, b) weighs ``factors[a, b]``."""

    factors: dict[tuple[str, str], float]
    rounds: int = 5

    def scores(self, typed: DataFrame) -> DataFrame:
        spark = typed.sparkSession
        table = spark.createDataFrame([(a, b, float(f)) for (a, b), f in self.factors.items()], "src_type string, dst_type string, factor double")
        out = typed.groupBy("src_type", "src", "dst_type").agg(F.sum("w").alias("out"))
        share = typed.join(out, ["src_type", "src", "dst_type"]).join(F.broadcast(table), ["src_type", "dst_type"]).select("src_type", "src", "dst_type", "dst", (F.col("factor") * F.col("w") / F.col("out")).alias("s"))
        ids = typed.select(F.col("src_type").alias("type"), F.col("src").alias("id")).union(typed.select("dst_type", "dst")).distinct()
        state = cut(self.by_type(ids.withColumn("score", F.lit(1.0))), "typed")
        for _ in range(self.rounds):
            inflow = share.join(state, (F.col("src_type") == F.col("type")) & (F.col("src") == F.col("id"))).groupBy(F.col("dst_type").alias("type"), F.col("dst").alias("id")).agg(F.sum(F.col("s") * F.col("score")).alias("score"))
            state = cut(self.by_type(ids.join(inflow, ["type", "id"], "left").na.fill(0.0, ["score"])), "typed")
        return state

    @staticmethod
    def by_type(df: DataFrame) -> DataFrame:
        sums = df.groupBy("type").agg(F.sum("score").alias("_t"))
        return df.join(F.broadcast(sums), "type").select("type", "id", (F.col("score") / F.col("_t")).alias("score"))


@dataclass(frozen=True)
class CustomRanker:
    """A user's function (net, labels, k) -> Ranks, held to the contract of a ranking."""

    function: object

    def rank(self, net: Network, labels: DataFrame, k: int) -> Ranks:
        ranks = self.function(net, labels, k)
        assert_ranking(ranks)
        return ranks


def assert_ranking(ranks: Ranks, slack: float = 1e-6) -> None:
    """Scores aren't negative and sum to 1 in each cluster (or to 0, in one without links)."""
    row = ranks.pky.agg(*(F.sum(c).alias(c) for c in names(ranks.k)), F.min(F.least(*names(ranks.k), F.lit(0.0))).alias("low")).first()
    sums = [row[c] for c in names(ranks.k)]
    if row["low"] < 0 or any(abs(s - 1) > slack and abs(s) > slack for s in sums):
        raise ValueError(f"not a ranking: least score {row['low']}, sums {sums}")


def global_shares(net: Network, role: str) -> DataFrame:
    """Simple ranking over the whole network: (role, score)."""
    return normalised(net.links.groupBy(role).agg(F.sum("w").cast("double").alias("score")), ["score"])


