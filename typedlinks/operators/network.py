"""Weighted links between a target type (x) and an attribute type (y), with peer links among attributes."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.store import small


@dataclass(frozen=True)
class Network:
    """``links`` (x, y, w), one row for each pair; ``peers`` (y1, y2, w), each pair both ways, if any.

    ``blocks``: the same links laid out by attribute, see ``blocks.by_attribute``.
    """

    links: DataFrame
    peers: DataFrame | None = None
    targets: int | None = None
    blocks: object | None = None

    @classmethod
    def from_observations(cls, df: DataFrame, x: str, y: str, weight: Column | None = None) -> Network:
        """Observations summed to links: their number, or the sum of ``weight``. Null ends are dropped."""
        rows = df.select(F.col(x).alias("x"), F.col(y).alias("y"), (F.lit(1).cast("long") if weight is None else weight).alias("w"))
        return cls(rows.filter(F.col("x").isNotNull() & F.col("y").isNotNull()).groupBy("x", "y").agg(F.sum("w").alias("w")))

    @staticmethod
    def co_occurrence(df: DataFrame, event: str, obj: str, max_event_size: int | None = None) -> DataFrame:
        """(y1, y2, w): in how many events two different objects meet, each pair both ways."""
        seen = df.select(F.col(event).alias("e"), F.col(obj).alias("o")).distinct()
        if max_event_size is not None:
            seen = seen.join(seen.groupBy("e").count().filter(F.col("count") <= max_event_size).select("e"), "e", "left_semi")
        other = seen.select("e", F.col("o").alias("y2"))
        return seen.select("e", F.col("o").alias("y1")).join(other, "e").filter(F.col("y1") != F.col("y2")).groupBy("y1", "y2").agg(F.count(F.lit(1)).alias("w"))

    @classmethod
    def one_type(cls, edges: DataFrame) -> Network:
        """A network of one type: the attribute role is a copy of the target role."""
        return cls(edges.select(F.col("y1").alias("x"), F.col("y2").alias("y"), "w"))

    def with_peers(self, peers: DataFrame) -> Network:
        return replace(self, peers=peers)

    def transpose(self) -> Network:
        return Network(self.links.select(F.col("y").alias("x"), F.col("x").alias("y"), "w"))

    def m(self) -> int:
        return self.targets if self.targets is not None else self.links.select("x").distinct().count()

    def counted(self) -> Network:
        """With the number of targets counted once; broadcasts are decided by it."""
        return replace(self, targets=self.m())

    def labelled(self, labels: DataFrame) -> DataFrame:
        """All clusters' sub-networks in one pass: clusters are disjoint, so a link has one label."""
        return self.links.join(small(labels.select("x", "k"), self.m(), 2), "x")

    def induced(self, labels: DataFrame, k: int) -> Network:
        own = labels.filter(F.col("k") == k).select("x")
        return Network(self.links.join(small(own, self.m(), 1), "x", "left_semi"), self.peers)

    def top_attributes(self, n: int) -> Network:
        """Only the ``n`` attributes with most link weight, ties by id."""
        top = self.links.groupBy("y").agg(F.sum("w").alias("d")).orderBy(F.desc("d"), "y").limit(n).select("y")
        peers = None if self.peers is None else self.peers.join(top.select(F.col("y").alias("y1")), "y1", "left_semi").join(top.select(F.col("y").alias("y2")), "y2", "left_semi")
        return Network(self.links.join(small(top, n, 1), "y", "left_semi"), peers)

    def prune_attributes(self, quantile: float, accuracy: int = 10000) -> Network:
        """Without the attributes whose global share lies below the given quantile of shares."""
        share = self.links.groupBy("y").agg(F.sum("w").alias("d"))
        cut = share.agg(F.percentile_approx("d", quantile, accuracy).alias("cut"))
        kept = share.join(F.broadcast(cut), F.col("d") >= F.col("cut")).select("y")
        return Network(self.links.join(kept, "y", "left_semi"), self.peers)

    def reweight(self, factor: Column | None = None, rule: DataFrame | None = None) -> Network:
        """Weights times an expression, or times ``rule`` (x, factor), 1 where it has no row."""
        if rule is None:
            return replace(self, links=self.links.select("x", "y", (F.col("w") * factor).alias("w")), blocks=None)
        by = self.links.join(small(rule, self.m(), 2), "x", "left")
        return replace(self, links=by.select("x", "y", (F.col("w") * F.coalesce("factor", F.lit(1.0))).alias("w")), blocks=None)

    def between(self, obs: DataFrame, ts: str, lo: str, hi: str) -> DataFrame:
        return between(obs, ts, lo, hi)

    def degrees(self, role: str) -> DataFrame:
        return self.links.groupBy(role).agg(F.sum("w").alias("degree"), F.count(F.lit(1)).alias("n_links"))

    def stats(self) -> DataFrame:
        s = self.links.agg(F.countDistinct("x").alias("m"), F.countDistinct("y").alias("n"), F.count(F.lit(1)).alias("links"), F.sum("w").alias("weight"))
        return s.withColumns({"links_per_target": F.col("links") / F.col("m"), "weight_per_target": F.col("weight") / F.col("m"), "density": F.col("links") / (F.col("m") * F.col("n"))})

    def check(self) -> Network:
        """Raises if a weight is null, NaN, negative or zero, or a pair has two rows."""
        w = F.col("w").cast("double")
        bad = self.links.agg(F.count(F.when(w.isNull() | F.isnan(w) | (w <= 0), 1)).alias("weights"), (F.count(F.lit(1)) - F.countDistinct("x", "y")).alias("pairs")).first()
        if bad["weights"] or bad["pairs"]:
            raise ValueError(f"{bad['weights']} links without a positive weight, {bad['pairs']} repeated pairs")
        return self

    def adjacency(self, chunk: int = 1 << 14) -> DataFrame:
        """(y, chunk, adj): links by attribute; an attribute with many links is cut into chunks by a hash of x."""
        sizes = self.links.groupBy("y").agg(F.ceil(F.count(F.lit(1)) / chunk).cast("int").alias("chunks"))
        cut = self.links.join(sizes, "y").withColumn("chunk", F.pmod(F.xxhash64("x"), F.col("chunks")).cast("int"))
        return cut.groupBy("y", "chunk").agg(F.sort_array(F.collect_list(F.struct("x", "w"))).alias("adj"))


def between(obs: DataFrame, ts: str, lo: str, hi: str) -> DataFrame:
    """Observations from ``lo`` up to, not including, ``hi``: a filter that the scan gets."""
    return obs.filter((F.col(ts) >= F.lit(lo).cast("timestamp")) & (F.col(ts) < F.lit(hi).cast("timestamp")))


def choose_target(df: DataFrame, a: str, b: str, approx: bool = False) -> DataFrame:
    """The type with fewer distinct values is the target (ties: the first)."""
    count = (lambda c: F.approx_count_distinct(c)) if approx else (lambda c: F.countDistinct(c))
    s = df.agg(count(a).alias("n_a"), count(b).alias("n_b"))
    return s.select(F.lit(a).alias("a"), F.lit(b).alias("b"), "n_a", "n_b", F.when(F.col("n_b") < F.col("n_a"), b).otherwise(a).alias("target"))
