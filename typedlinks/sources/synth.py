"""Planted networks: clusters of targets and attributes with Zipf popularity and a transition matrix between clusters."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Rows of the transition matrices of the five settings, by separation.
MEDIUM = ((0.80, 0.05, 0.15), (0.10, 0.80, 0.10), (0.10, 0.05, 0.85))
HIGH = ((0.90, 0.05, 0.05), (0.05, 0.90, 0.05), (0.10, 0.05, 0.85))
POOR = ((0.70, 0.15, 0.15), (0.15, 0.70, 0.15), (0.15, 0.15, 0.70))
#: Zipf exponents of targets and attributes.
S_X, S_Y = 1.01, 0.95


@dataclass(frozen=True)
class Planted:
    """K clusters of ``nx`` targets and ``ny`` attributes; each sends ``density`` links for each of its targets."""

    transition: tuple[tuple[float, ...], ...] = MEDIUM
    density: int = 150
    nx: int = 20
    ny: int = 600
    s_x: float = S_X
    s_y: float = S_Y

    @property
    def k(self) -> int:
        return len(self.transition)

    @property
    def links(self) -> int:
        return self.density * self.nx

    def grown(self, factor: int) -> Planted:
        return Planted(self.transition, self.density, self.nx * factor, self.ny * factor, self.s_x, self.s_y)


SETTINGS = {1: Planted(MEDIUM, 150), 2: Planted(MEDIUM, 80), 3: Planted(MEDIUM, 300), 4: Planted(HIGH, 150), 5: Planted(POOR, 150)}


@dataclass(frozen=True)
class Varied:
    """A planted network whose clusters differ in size: targets and attributes of each, and the links of a target."""

    transition: tuple[tuple[float, ...], ...] = MEDIUM
    density: int = 70
    targets: tuple[int, ...] = (10, 20, 15)
    attributes: tuple[int, ...] = (500, 800, 700)
    s_x: float = S_X
    s_y: float = S_Y

    def grown(self, factor: int) -> Varied:
        return Varied(self.transition, self.density, tuple(n * factor for n in self.targets), tuple(n * factor for n in self.attributes), self.s_x, self.s_y)


GRID_SETTINGS = {1: Varied(MEDIUM, 70), 2: Varied(MEDIUM, 45), 3: Varied(MEDIUM, 140), 4: Varied(HIGH, 70), 5: Varied(POOR, 70)}


def sampled_arrays(p: Varied, seed: int, density: int | None = None, given: list[tuple] | None = None):
    """Sampled links as numpy arrays x, y, w, and a function that gives the clusters of target ids.

    ``given`` has for each cluster the popularity of its targets and of its attributes, both falling, in place of Zipf's:
    targets at even steps of the former, the first of the latter, as many as ``p`` has or as there are.
    """
    import numpy as np

    rng = np.random.default_rng(seed)
    mass = lambda n, s: (v := 1 / np.arange(1, n + 1) ** s) / v.sum()
    share = lambda v: np.asarray(v, dtype=float) / np.sum(v)
    if given is None:
        mx, my = [mass(n, p.s_x) for n in p.targets], [mass(n, p.s_y) for n in p.attributes]
    else:
        steps = [np.arange(min(n, len(v))) * len(v) // min(n, len(v)) for n, (v, _) in zip(p.targets, given, strict=True)]
        mx, my = [share(np.asarray(v)[at]) for at, (v, _) in zip(steps, given, strict=True)], [share(v[:n]) for n, (_, v) in zip(p.attributes, given, strict=True)]
    xs, ys = [], []
    for i, row in enumerate(p.transition):
        links = (density or p.density) * len(mx[i])
        xs.append(i * 1000000 + rng.choice(len(mx[i]), links, p=mx[i]))
        to, y = rng.choice(len(row), links, p=row), np.empty(links, dtype=np.int64)
        for j in range(len(row)):
            own = to == j
            y[own] = j * 1000000 + rng.choice(len(my[j]), int(own.sum()), p=my[j])
        ys.append(y)
    pairs, w = np.unique(np.stack((np.concatenate(xs), np.concatenate(ys))), axis=1, return_counts=True)
    return pairs[0], pairs[1], w, lambda ids: ids // 1000000


def zipf_mass(n: int, s: float) -> float:
    return sum(1 / i**s for i in range(1, n + 1))


def truth_x(spark: SparkSession, p: Planted) -> DataFrame:
    """(x, t): x is cluster * 1000000 + rank."""
    r = spark.range(p.k * p.nx)
    return r.select((F.floor(F.col("id") / p.nx) * 1000000 + F.col("id") % p.nx + 1).cast("long").alias("x"), F.floor(F.col("id") / p.nx).cast("int").alias("t"))


def expected_links(spark: SparkSession, p: Planted) -> DataFrame:
    """(x, y, w) without chance: each cell's expected number of links, rounded, where that is 1 at least."""
    zx, zy = zipf_mass(p.nx, p.s_x), zipf_mass(p.ny, p.s_y)
    xs = spark.range(p.k).select(F.col("id").alias("i")).crossJoin(spark.range(1, p.nx + 1).select(F.col("id").alias("a")))
    ys = spark.range(p.k).select(F.col("id").alias("j")).crossJoin(spark.range(1, p.ny + 1).select(F.col("id").alias("b")))
    t = F.expr("CASE " + " ".join(f"WHEN i = {i} AND j = {j} THEN CAST({v} AS DOUBLE)" for i, row in enumerate(p.transition) for j, v in enumerate(row)) + " END")
    w = F.round(F.lit(float(p.links)) * t / (F.pow(F.col("a").cast("double"), F.lit(p.s_x)) * zx) / (F.pow(F.col("b").cast("double"), F.lit(p.s_y)) * zy), 0).cast("long")
    cells = xs.crossJoin(F.broadcast(ys)).select((F.col("i") * 1000000 + F.col("a")).alias("x"), (F.col("j") * 1000000 + F.col("b")).alias("y"), w.alias("w"))
    return cells.filter(F.col("w") > 0)


def uniform(slot: Column, seed: int, draw: int) -> Column:
    """In [0, 1): 53 bits of a hash of the slot, the seed and the number of the draw."""
    return F.pmod(F.xxhash64(slot, F.lit(seed), F.lit(draw)), F.lit(1 << 53)) / F.lit(float(1 << 53))


def zipf_rank(u: Column, n: int, s: float) -> Column:
    """The rank whose cumulative Zipf share first exceeds ``u``, found in a sorted array of n shares."""
    upto, acc, z = [], 0.0, zipf_mass(n, s)
    for i in range(1, n + 1):
        acc += 1 / i**s / z
        upto.append(acc)
    grid = [0]  # where to start for each hundredth of u, so that the filter below looks at few ranks
    for step in range(1, 100):
        grid.append(next(i for i, v in enumerate(upto) if v > step / 100))
    part = F.floor(u * 100).cast("int")
    shares, begin = F.array(*map(F.lit, upto)), F.array(*map(F.lit, grid))
    lo = F.element_at(begin, part + 1)
    hi = F.when(part >= 99, n).otherwise(F.element_at(begin, F.least(part + 2, F.lit(100))) + 1)
    return F.least(F.lit(n), lo + F.size(F.filter(F.slice(shares, lo + 1, hi - lo), lambda v: v <= u)) + 1).cast("long")


def sampled_links(spark: SparkSession, p: Planted, seed: int = 1, slots: DataFrame | None = None) -> DataFrame:
    """(x, y, w) by chance: a link for each slot (``slots`` has a long ``slot``), repeated pairs add weight."""
    rows = spark.range(p.k * p.links).select(F.col("id").alias("slot")) if slots is None else slots
    rows = rows.withColumn("i", F.pmod(F.col("slot"), F.lit(p.k)))
    u = uniform(F.col("slot"), seed, 1)
    cases = []
    for i, row in enumerate(p.transition):
        acc = 0.0
        for j, v in enumerate(row):
            acc += v
            cases.append(f"WHEN i = {i} AND u < {acc if j < len(row) - 1 else 2.0} THEN {j}")
    out = rows.withColumn("u", u).withColumn("j", F.expr("CASE " + " ".join(cases) + " END").cast("long"))
    x = F.col("i") * 1000000 + zipf_rank(uniform(F.col("slot"), seed, 2), p.nx, p.s_x)
    y = F.col("j") * 1000000 + zipf_rank(uniform(F.col("slot"), seed, 3), p.ny, p.s_y)
    return out.select(x.alias("x"), y.alias("y")).groupBy("x", "y").agg(F.count(F.lit(1)).alias("w"))


def planted_source():
    """A Python data source ``planted``: option ``setting`` (1 to 5), ``seed`` and ``partitions``; batch and stream."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

    def draws(p: Planted, seed: int, lo: int, hi: int):
        import bisect
        import random

        def upto(n: int, s: float) -> list[float]:
            acc, out, z = 0.0, [], zipf_mass(n, s)
            for i in range(1, n + 1):
                acc += 1 / i**s / z
                out.append(acc)
            return out

        cx, cy = upto(p.nx, p.s_x), upto(p.ny, p.s_y)
        for slot in range(lo, hi):
            r = random.Random(seed * 1_000_003 + slot)
            i = slot % p.k
            j = min(p.k - 1, bisect.bisect_right([sum(p.transition[i][: c + 1]) for c in range(p.k)], r.random()))
            yield i * 1000000 + min(p.nx, bisect.bisect_right(cx, r.random()) + 1), j * 1000000 + min(p.ny, bisect.bisect_right(cy, r.random()) + 1), 1

    class Batch(DataSourceReader):
        def __init__(self, options):
            self.p, self.seed, self.n = SETTINGS[int(options.get("setting", 1))], int(options.get("seed", 1)), int(options.get("partitions", 4))

        def partitions(self):
            total = self.p.k * self.p.links
            return [InputPartition((total * i // self.n, total * (i + 1) // self.n)) for i in range(self.n)]

        def read(self, partition):
            yield from draws(self.p, self.seed, *partition.value)

    class Stream(SimpleDataSourceStreamReader):
        def __init__(self, options):
            self.p, self.seed, self.lot = SETTINGS[int(options.get("setting", 1))], int(options.get("seed", 1)), int(options.get("lot", 1000))

        def initialOffset(self):
            return {"slot": 0}

        def read(self, start):
            end = min(start["slot"] + self.lot, self.p.k * self.p.links)
            return iter(list(draws(self.p, self.seed, start["slot"], end))), {"slot": end}

        def readBetweenOffsets(self, start, end):
            return draws(self.p, self.seed, start["slot"], end["slot"])

    class PlantedSource(DataSource):
        @classmethod
        def name(cls):
            return "planted"

        def schema(self):
            return "x long, y long, w long"

        def reader(self, schema):
            return Batch(self.options)

        def simpleStreamReader(self, schema):
            return Stream(self.options)

    return PlantedSource
