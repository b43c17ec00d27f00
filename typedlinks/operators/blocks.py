"""Links laid out once by attribute, for networks whose targets fit a task's memory: a round is one scan without a shuffle.

A task holds all links of an attribute, so what an attribute's state needs is the targets' side alone: labels and scores,
which every task gets. Same formulas as the joins; tests hold the two against each other.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vec import names
from ..sources.store import BROADCAST_BYTES, cut
from .geometry import TIE_DIGITS
from .network import Network
from .rank import AuthorityRanker, Ranks, SimpleRanker

#: Links of a block, attributes' links are never split; doubles of a piece of a sum over targets; bytes of sums that come to the driver unsummed.
BLOCK, PIECE, DIRECT_BYTES = 1 << 18, 1 << 16, 8 << 20
#: Columns for each target that count for the bound: K scores and two more.
MORE = 2


@dataclass(frozen=True)
class Block:
    """Links of some attributes: how many links each has, and the links' targets and weights."""

    counts: np.ndarray
    x: np.ndarray
    w: np.ndarray

    @classmethod
    def opened(cls, batch: pa.RecordBatch) -> Iterator[Block]:
        col = {c: batch.column(batch.schema.get_field_index(c)) for c in ("counts", "x", "w", "kind")}
        for i in range(batch.num_rows):
            raw = {c: col[c][i].as_py() for c in col}
            yield cls(np.frombuffer(raw["counts"], np.int32), np.frombuffer(raw["x"], np.int32), np.frombuffer(raw["w"], raw["kind"]).astype(float))

    def state(self, own: np.ndarray | None, score: np.ndarray | None, whole: np.ndarray, n: int) -> np.ndarray:
        """A row for each cluster, a column for each attribute: weight of its links with the cluster's targets times their scores, over the ``whole``."""
        k, a = len(whole), len(self.counts)
        if own is None:
            return np.full((k, a), 1.0 / n)
        place = np.repeat(np.arange(a), self.counts) + own[self.x] * a
        return np.bincount(place, self.w * score[self.x], a * k).reshape(k, a) / np.where(whole > 0, whole, np.inf)[:, None]


@dataclass(frozen=True)
class State:
    """Attributes' ranks by what makes them: each target's cluster and score (none: equal ranks); ``sums`` (k, m) is what targets get back."""

    own: np.ndarray | None
    score: np.ndarray | None
    whole: np.ndarray
    sums: np.ndarray | None = None


@dataclass(frozen=True)
class Blocks:
    table: DataFrame
    ids: pa.Array
    degree: np.ndarray
    n: int
    links: int
    files: int

    @property
    def m(self) -> int:
        return len(self.ids)

    @classmethod
    def of(cls, net: Network) -> Blocks:
        spark = net.links.sparkSession
        sums = net.links.groupBy("x").agg(F.sum("w").cast("double").alias("degree"), F.count(F.lit(1)).alias("n")).orderBy("x").toArrow().combine_chunks()
        ids, links = sums.column("x"), int(np.sum(sums.column("n").to_numpy()))
        ids = ids.combine_chunks() if isinstance(ids, pa.ChunkedArray) else ids
        numbers = spark.createDataFrame(pa.table({"x": ids, "i": pa.array(np.arange(len(ids), dtype=np.int32))}))
        files = max(-(-links // (4 * BLOCK)), min(spark.sparkContext.defaultParallelism, -(-links // (1 << 16))), 1)

        def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own = [b for b in batches if b.num_rows]
            if not own:
                return
            rows = pa.Table.from_batches(own)
            y = rows.column("y").combine_chunks()
            y = (y.combine_chunks() if isinstance(y, pa.ChunkedArray) else y).dictionary_encode()
            code, x, w = y.indices.to_numpy(zero_copy_only=False), rows.column("i").to_numpy(), rows.column("w").to_numpy()
            order = np.lexsort((x, code))
            counts, x, w = np.bincount(code).astype(np.int32), x[order].astype(np.int32), w[order]
            ends, lo = np.cumsum(counts), 0
            while lo < len(counts):
                a = ends[lo - 1] if lo else 0
                hi = max(lo + 1, int(np.searchsorted(ends, a + BLOCK, "right")))
                v = w[a : ends[hi - 1]]
                kind = next(t for t in ("u1", "u2", "i4", "f8") if t == "f8" or (v == v.astype(t)).all())
                yield pa.RecordBatch.from_arrays([pa.array([y.dictionary[lo:hi].to_pylist()], pa.list_(y.dictionary.type)), *(pa.array([b.tobytes()], pa.binary()) for b in (counts[lo:hi], x[a : ends[hi - 1]], v.astype(kind))), pa.array([kind])], ["y", "counts", "x", "w", "kind"])
                lo = hi

        rows = net.links.join(F.broadcast(numbers), "x").select("i", "y", F.col("w").cast("double").alias("w")).repartition(files, "y")
        kind = net.links.schema["y"].dataType.simpleString()
        table = cut(rows.mapInArrow(packed, f"y array<{kind}>, counts binary, x binary, w binary, kind string"), "blocks")
        n = table.agg(F.sum(F.size("y"))).first()[0]
        return cls(table, ids, sums.column("degree").to_numpy(), n, links, files)

    def total(self, fold: Callable[[np.ndarray, Block], None], length: int) -> np.ndarray:
        """The sum of ``length`` numbers to which ``fold`` adds each block's share; long ones are summed in tasks, piece by piece."""

        def told(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            from pyspark import TaskContext

            acc, part = np.zeros(length), TaskContext.get().partitionId()
            for batch in batches:
                for block in Block.opened(batch):
                    fold(acc, block)
            for i in range(0, length, PIECE):
                yield row(i // PIECE, part, acc[i : i + PIECE])

        def row(piece: int, part: int, v: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([piece], pa.int32()), pa.array([part], pa.int32()), pa.array([v.tobytes()], pa.binary())], ["piece", "part", "v"])

        def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            at = acc = None
            for batch in batches:
                for i in range(batch.num_rows):
                    piece, v = batch.column(0)[i].as_py(), np.frombuffer(batch.column(2)[i].as_py())
                    if piece != at:
                        if at is not None:
                            yield row(at, 0, acc)
                        at, acc = piece, np.zeros(len(v))
                    acc += v
            if at is not None:
                yield row(at, 0, acc)

        schema = "piece int, part int, v binary"
        rows = self.table.select("counts", "x", "w", "kind").mapInArrow(told, schema)
        if 8 * length * self.files > DIRECT_BYTES:
            rows = rows.repartition(-(-length // PIECE), "piece").sortWithinPartitions("piece", "part").mapInArrow(summed, schema)
        out = np.zeros(length)
        for r in sorted(rows.collect(), key=lambda r: (r["piece"], r["part"])):
            out[r["piece"] * PIECE :][:PIECE] += np.frombuffer(r["v"])
        return out

    def of_scores(self, own: np.ndarray, score: np.ndarray, k: int) -> State:
        return State(own.astype(np.int32), score, np.bincount(own, score * self.degree, k))

    def pushed(self, state: State, old: State | None = None) -> tuple[State, np.ndarray]:
        """``state`` with its sums: for each target the weighted ranks of its attributes in each cluster; and by cluster how far it is from ``old``."""
        k, m, n = len(state.whole), self.m, self.n
        if state.own is None:
            return replace(state, sums=np.tile(self.degree / n, (k, 1))), np.zeros(k)
        given = self.table.sparkSession.sparkContext.broadcast((state.own, state.score, state.whole, *((old.own, old.score, old.whole) if old else ())))

        def fold(acc: np.ndarray, block: Block) -> None:
            own, score, whole, *more = given.value
            s = block.state(own, score, whole, n)
            if more:
                acc[k * m :] += np.abs(s - block.state(*more, n)).sum(axis=1)
            for i in range(k):
                acc[i * m : (i + 1) * m] += np.bincount(block.x, block.w * np.repeat(s[i], block.counts), m)

        out = self.total(fold, k * m + k)
        given.unpersist()
        return replace(state, sums=out[: k * m].reshape(k, m)), out[k * m :]

    def rank(self, ranker: SimpleRanker | AuthorityRanker, label: np.ndarray, k: int, last: State | None) -> tuple[State, np.ndarray, int]:
        """Attributes' state with its sums, the targets' scores inside their clusters, and the rounds made."""

        def within(score: np.ndarray) -> np.ndarray:
            whole = np.bincount(label, score, k)
            return score / np.where(whole > 0, whole, np.inf)[label]

        simple = self.of_scores(label, np.ones(self.m), k)
        if isinstance(ranker, SimpleRanker):
            return self.pushed(simple)[0], within(self.degree), 1
        if ranker.start == "previous" and last is not None:
            state = last
        else:
            state = simple if ranker.start == "simple" else State(None, None, np.ones(k))
        state = state if state.sums is not None else self.pushed(state)[0]
        rin, done = within(self.degree), 0
        for done in range(1, ranker.rounds + 1):  # noqa: B007
            rin = within(state.sums[label, np.arange(self.m)])
            state, gap = self.pushed(self.of_scores(label, rin, k), state)
            if ranker.tol > 0 and gap.max() <= ranker.tol:
                break
        return state, rin, done

    def prior(self, state: State, pkx: np.ndarray, rounds: int) -> tuple[list[float], list[float]]:
        """Prior after ``rounds`` of EM, and the log-likelihood before each round and after the last."""
        k, n = len(pkx), self.n
        prior, trace = np.full(k, 1.0 / k), []
        if not rounds:
            return prior.tolist(), trace
        given = self.table.sparkSession.sparkContext.broadcast((state.own, state.score, state.whole, pkx))
        for i in range(rounds + 1):

            def fold(acc: np.ndarray, block: Block, prior=prior) -> None:
                *made, right = given.value
                a = [np.repeat(s, block.counts) * r[block.x] for s, r in zip(block.state(*made, n), right, strict=True)]
                z = sum(p * v for p, v in zip(prior, a, strict=True))
                on = z > 0
                if not on.all():
                    a, z, w = [v[on] for v in a], z[on], block.w[on]
                else:
                    w = block.w
                share = w / z
                acc[:k] += [p * (share * v).sum() for p, v in zip(prior, a, strict=True)]
                acc[k] += (w * np.log(z)).sum()
                acc[k + 1] += w.sum()

            *share, ll, kept = self.total(fold, k + 2)
            trace.append(float(ll) if kept else float("-inf"))
            if kept and i < rounds:
                prior = np.array(share) / kept
        given.unpersist()
        return prior.tolist(), trace

    def frame(self, name: str, **columns: np.ndarray) -> DataFrame:
        """(x, ...) of all targets, as a table."""
        spark = self.table.sparkSession
        return cut(spark.createDataFrame(pa.table({"x": self.ids, **{c: pa.array(v) for c, v in columns.items()}})), name)

    def attributes(self, state: State) -> DataFrame:
        """(y, p*) of all attributes, made by a scan when it is read."""
        k, n = len(state.whole), self.n
        given = self.table.sparkSession.sparkContext.broadcast((state.own, state.score, state.whole))

        def told(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                y = batch.column(batch.schema.get_field_index("y"))
                for i, block in enumerate(Block.opened(batch)):
                    s = block.state(*given.value, n)
                    yield pa.RecordBatch.from_arrays([y.slice(i, 1).flatten(), *(pa.array(s[j]) for j in range(k))], ["y", *names(k)])

        kind = self.table.schema["y"].dataType.elementType.simpleString()
        return self.table.mapInArrow(told, f"y {kind}, " + ", ".join(f"{c} double" for c in names(k)))


def by_attribute(net: Network, k: int) -> Network:
    """``net`` with its links laid out by attribute if its counted targets fit in memory with K scores each; else as it is."""
    net = net.counted()
    return replace(net, blocks=Blocks.of(net)) if 0 < net.m() * (16 + 8 * (k + MORE)) <= BROADCAST_BYTES else net


def can_rank(net: Network, ranker: object, k: int) -> bool:
    """Whether this layout serves the ranker: simple shares, or authority without peers and block weights."""
    if net.blocks is None or net.m() * (16 + 8 * (k + MORE)) > BROADCAST_BYTES:
        return False
    return isinstance(ranker, SimpleRanker) or isinstance(ranker, AuthorityRanker) and not ranker.block_norm and ranker.previous is None and (ranker.alpha >= 1 or net.peers is None)


@dataclass(frozen=True)
class Round:
    state: State
    rin: np.ndarray
    rounds: int
    pkx: np.ndarray
    prior: list[float]
    trace: list[float]
    coef: np.ndarray
    centre: np.ndarray


def step(blocks: Blocks, refiner, label: np.ndarray, last: State | None) -> Round:
    k = refiner.k
    state, rin, rounds = blocks.rank(refiner.ranker, label, k, last)
    whole = state.sums.sum(axis=1, keepdims=True)
    pkx = state.sums / np.where(whole > 0, whole, np.inf)
    prior, trace = blocks.prior(state, pkx, 0 if refiner.prior == "uniform" else refiner.em_rounds)
    part = (pkx * np.array(prior)[:, None]).T
    z = part.sum(axis=1, keepdims=True)
    coef = np.divide(part, z, out=np.full_like(part, 1.0 / k), where=z > 0)
    sizes = np.bincount(label, minlength=k)[:, None]
    sums = np.array([np.bincount(label, c, k) for c in coef.T]).T
    centre = np.divide(sums, sizes, out=np.full((k, k), np.nan), where=sizes > 0)
    return Round(state, rin, rounds, pkx, prior, trace, coef, centre)


def moved(r: Round, refiner) -> np.ndarray:
    """New labels: the nearest centre or largest coefficient, the lowest of equals; empty clusters reseeded if the refiner says so."""
    size = np.sqrt((r.coef**2).sum(axis=1))[:, None] * np.sqrt((r.centre**2).sum(axis=1))[None]
    dist = 1 - np.divide(r.coef @ r.centre.T, size, out=np.zeros_like(size), where=size > 0)
    dist = np.where(np.isnan(r.centre).any(axis=1)[None], np.inf, dist)
    near = -np.round(r.coef, TIE_DIGITS) if refiner.assign_by == "coefficient" else np.round(dist, TIE_DIGITS)
    label = near.argmin(axis=1)
    empty = np.setdiff1d(np.arange(refiner.k), label)
    if refiner.on_empty == "reseed" and len(empty):
        far = np.argsort(-np.round(dist[np.arange(len(label)), label], 6), kind="stable")[: len(empty)]
        label[far] = empty[: len(far)]
    return label


def run(net: Network, refiner, start: DataFrame):
    """The loop of ``MutualRefiner`` from labels ``start`` on a laid out network; none if a cluster runs empty."""
    from .loop import Fit

    blocks, k = net.blocks, refiner.k
    given = start.select("x", "k").orderBy("x").toArrow()
    if not given.column("x").combine_chunks().equals(blocks.ids):
        raise ValueError("a laid out network needs one start label for each target")
    label = given.column("k").to_numpy().astype(np.int64)
    history, before, r = [], set(), None
    lost = lambda: refiner.on_empty != "keep" and len(np.unique(label)) < k
    for _ in range(refiner.max_iter):
        if lost():
            return None
        began = time.time()
        ranked = label
        r = step(blocks, refiner, label, r.state if r else None)
        label = moved(r, refiner)
        changed = float((label != ranked).mean())
        history.append({"iter": len(history) + 1, "changed": changed, "loglik": r.trace[-1] if r.trace else None, "loglik_by_round": r.trace, "prior": r.prior, "rank_rounds": r.rounds, "seconds": time.time() - began})
        now = label.astype(np.int32).tobytes()
        if refiner.eps >= 0 and (changed <= refiner.eps or now in before):
            break
        before.add(now)
    if lost():
        return None
    if refiner.final_rank and history and history[-1]["changed"] > 0:
        ranked = label
        r = step(blocks, refiner, label, r.state)
    spark = net.links.sparkSession
    ranks = Ranks(blocks.frame("rin", k=ranked.astype(np.int32), score=r.rin), blocks.attributes(r.state), k, r.rounds)
    centre = spark.createDataFrame([(i, *map(float, c)) for i, c in enumerate(r.centre) if not np.isnan(c).any()], "k int, " + ", ".join(f"m{i} double" for i in range(k)))
    sizes = {"propagated": r.state.sums.sum(axis=1).tolist(), "links": blocks.links, "m": blocks.m, "rank_rounds": getattr(refiner.ranker, "rounds", 1), "em_rounds": refiner.em_rounds}
    labels = blocks.frame("labels", k=label.astype(np.int32))
    return Fit(k, labels, [ranks], [blocks.frame("pkx", **dict(zip(names(k), r.pkx, strict=True)))], blocks.frame("coef", **{f"c{i}": c for i, c in enumerate(r.coef.T)}), [r.prior], centre, history, sizes)
