"""Windows that occur more than once, in any two places of a corpus: what the byte and the word operators share.

A unit is a byte or a word, a window a fixed number of units. Two equal windows have the same least-hashed gram at the
same place (their anchor), so windows are gathered in runs that share an anchor, and a run whose anchor's gram occurs
nowhere else holds no repeated window. What is left is cut at fixed distances from the anchor, so that all windows of a
cut contain one core of units: cuts with equal contents are repeated as they stand, and only cuts that share a core with
other contents are compared in full, by the method of the operator, in groups of bounded size.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import scratch_path, text_key, text_or_empty, written

U = np.uint64
#: Units that are hashed at a time; longer texts are taken in overlapping stretches.
STRETCH = 1 << 19
#: Contents that are compared with each other in one group; larger groups are dealt out and meet by window hashes.
GROUP = 500
BASES = (U(0x9E3779B97F4A7C15), U(0xD6E8FEB86659FD93))


@lru_cache(maxsize=1)
def powers() -> list[tuple[np.ndarray, np.ndarray]]:
    """Powers of each base and of its inverse modulo 2**64."""
    out = []
    for b in BASES:
        inverse = U(pow(int(b), -1, 1 << 64))
        for x in (b, inverse):
            p = np.full(2 * STRETCH + 1, x, dtype=U)
            p[0] = 1
            out.append(np.cumprod(p, dtype=U))
    return [(out[0], out[1]), (out[2], out[3])]


@lru_cache(maxsize=1)
def byte_values() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240607)
    return tuple(rng.integers(1, 1 << 63, 256, dtype=U) * U(2) + U(1) for _ in BASES)


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> U(32))) * U(0xD6E8FEB86659FD93)
    return h ^ (h >> U(29))


class Sums:
    """Running polynomial sums of a stretch of unit values; ``of`` hashes any range of it in one step."""

    def __init__(self, values: np.ndarray, base: int):
        up, self.down = powers()[base]
        self.run = np.zeros(len(values) + 1, dtype=U)
        np.cumsum(values * up[: len(values)], out=self.run[1:])

    def of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return mix((self.run[b] - self.run[a]) * self.down[a])


@dataclass(frozen=True)
class Shape:
    """Units of a window, of the gram that anchors it, and how many distances from the anchor share a core."""

    window: int
    gram: int
    step: int
    words: bool

    @property
    def width(self) -> int:
        return self.window - self.gram + 1


BYTES = Shape(400, 160, 41, False)
WORDS = Shape(35, 8, 14, True)


def word_bounds(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Where the words of UTF-8 bytes start and end."""
    raw = np.frombuffer(data, dtype=np.uint8)
    gap = (raw == 32) | ((raw >= 9) & (raw <= 13))
    edge = np.diff(np.concatenate(([1], gap.astype(np.int8), [1])))
    return np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)


def unit_values(shape: Shape, data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit values for each unit of a text's bytes: of a byte by table, of a word by hash."""
    raw = np.frombuffer(data, dtype=np.uint8)
    if not shape.words:
        return tuple(t[raw] for t in byte_values())
    start, end = word_bounds(data)
    out = []
    for base, table in enumerate(byte_values()):
        own = np.empty(len(start), dtype=U)
        k = 0
        while k < len(start):  # words that lie in one stretch of bytes
            e = int(np.searchsorted(end, start[k] + STRETCH, side="right"))
            if e == k:  # a word longer than a stretch: folded stretch by stretch
                h = U(0)
                for i in range(int(start[k]), int(end[k]), STRETCH):
                    piece = table[raw[i : min(i + STRETCH, int(end[k]))]]
                    h = mix(Sums(piece, base).of(np.array([0]), np.array([len(piece)])) + h * BASES[0])[0]
                own[k] = h
                k += 1
                continue
            a = int(start[k])
            s = Sums(table[raw[a : int(end[e - 1])]], base)
            own[k:e] = s.of(start[k:e] - a, end[k:e] - a)
            k = e
        out.append(own)
    return tuple(out)


@dataclass
class Cuts:
    """Runs of windows of one text: first window, number of windows, gram of their anchor, and (cut) core and content."""

    start: np.ndarray
    count: np.ndarray
    gram: np.ndarray
    core: np.ndarray | None = None
    content: tuple[np.ndarray, np.ndarray] | None = None


def least_places(key: np.ndarray, width: int) -> np.ndarray:
    """The least of each ``width`` values in a row, by doubling."""
    have, span = key, 1
    while 2 * span <= width:
        have = np.minimum(have[:-span], have[span:])
        span *= 2
    return np.minimum(have[: len(key) - width + 1], have[width - span : width - span + len(key) - width + 1]) if span < width else have


def stretches(shape: Shape, texts: list[bytes]) -> Iterator[tuple[list[int], np.ndarray, np.ndarray, tuple[np.ndarray, np.ndarray]]]:
    """Texts in lots of about STRETCH units: (text, first unit, offset in the lot) with the lot's unit values.

    A longer text comes in stretches that overlap by a window less one unit, so each window lies in one stretch whole.
    """
    who, first, parts, size = [], [], [], 0

    def lot():
        at = np.cumsum([0] + [len(p[0]) for p in parts])
        return who, np.array(first), at, tuple(np.concatenate([p[i] for p in parts]) for i in range(2))

    for i, data in enumerate(texts):
        if len(data) < (shape.window if not shape.words else 2 * shape.window - 1):
            continue
        values = unit_values(shape, data)
        for k in range(0, max(1, len(values[0]) - shape.window + 1), STRETCH - shape.window + 1):
            piece = tuple(v[k : k + STRETCH] for v in values)
            if len(piece[0]) < shape.window:
                continue
            if size + len(piece[0]) > 2 * STRETCH - 1 and parts:
                yield lot()
                who, first, parts, size = [], [], [], 0
            who.append(i)
            first.append(k)
            parts.append(piece)
            size += len(piece[0])
    if parts:
        yield lot()


def runs_of(shape: Shape, texts: list[bytes], cores: bool, wanted: list[np.ndarray | None] | None = None) -> Iterator[tuple[np.ndarray, Cuts]]:
    """For lots of texts, the text of each run and the runs; with ``cores``, runs cut and hashed, of ``wanted`` grams only."""
    for who, first, at, values in stretches(shape, texts):
        n = int(at[-1])
        one = Sums(values[0], 0)
        g = np.arange(n - shape.gram + 1)
        gram = one.of(g, g + shape.gram)
        place = (gram & ~U((1 << 22) - 1)) | g.astype(U)
        anchor = (least_places(place, shape.width) & U((1 << 22) - 1)).astype(np.int64)
        part = np.repeat(np.arange(len(who)), np.diff(at))
        windows = len(anchor)
        owner = part[:windows]
        valid = np.arange(windows) + shape.window <= at[1:][owner]
        keys = [anchor, owner]
        if cores:
            block = (anchor - np.arange(windows)) // shape.step
            keys.append(block)
        new = np.ones(windows, dtype=bool)
        new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys]) | (valid[1:] & ~valid[:-1])
        start = np.flatnonzero(new & valid)
        stop = np.flatnonzero(valid & np.append(new[1:] | ~valid[1:], True)) + 1
        own, a = owner[start], anchor[start]
        text = np.array(who)[own]
        cuts = Cuts(start - at[own] + first[own], stop - start, gram[a])
        if cores:
            if wanted is not None:
                keep = np.zeros(len(start), dtype=bool)
                for p in np.unique(own):
                    want = wanted[who[p]]
                    rows = slice(*np.searchsorted(own, [p, p + 1]))
                    keep[rows] = True if want is None else np.isin(cuts.gram[rows], want)
                start, stop, own, a, text = start[keep], stop[keep], own[keep], a[keep], text[keep]
                cuts = Cuts(cuts.start[keep], cuts.count[keep], cuts.gram[keep])
            block = (a - start) // shape.step
            lo = a - shape.step * block
            cuts.core = mix(one.of(lo, lo - shape.step + 1 + shape.window) + block.astype(U))
            two = Sums(values[1], 1)
            cuts.content = one.of(start, stop - 1 + shape.window), two.of(start, stop - 1 + shape.window)
        yield text, cuts


Compare = Callable[[list[bytes], list[int]], list[np.ndarray]]


def compare_hashes(shape: Shape, data: bytes, count: int) -> tuple[np.ndarray, np.ndarray]:
    """Two hashes of each window of a content."""
    values = unit_values(shape, data)
    at = np.arange(count)
    return tuple(Sums(v, i).of(at, at + shape.window).view(np.int64) for i, v in enumerate(values))


def distinct_texts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """One row for each distinct text: its key (h1, h2), itself, and whether it occurs once (1) or more often (2).

    A table in the shared folder, bucketed by the key, so that later joins on it don't shuffle texts again.
    """
    spark = docs.sparkSession
    text = text_or_empty(text_col)
    h1, h2 = text_key(text)
    rows = docs.select(h1.alias("h1"), h2.alias("h2"), text.alias("text")).groupBy("h1", "h2").agg(F.first("text").alias("text"), F.least(F.count(F.lit(1)), F.lit(2)).cast("int").alias("n"))
    name = f"texts_{uuid.uuid4().hex}"
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows.write.bucketBy(buckets, "h1", "h2").option("path", scratch_path(spark, "texts")).option("compression", "zstd").saveAsTable(name)
    return spark.table(name)


def repeated_windows(texts: DataFrame, shape: Shape, compare: Compare, group: int = GROUP) -> DataFrame:
    """(h1, h2, marks): for each text that has repeated windows, the runs (first window, number) of them, in no order.

    ``compare`` gets contents and their numbers of windows, and says for each which windows occur more than once among
    them. Groups of more than ``group`` contents are dealt out at random; windows that meet no equal in their part are
    looked up by 128-bit hashes in the others.
    """
    cut_schema = "core long, c1 long, c2 long, h1 long, h2 long, start long, count int, n int"

    def grams(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            data = [t.encode("utf-8", "surrogatepass") for t in batch["text"]]
            h1, h2, n = (batch[c].to_numpy() for c in ("h1", "h2", "n"))
            for text, cuts in runs_of(shape, data, False):  # a gram counts once for a text of the lot, as often as it occurs
                order = np.lexsort((cuts.gram, text))
                gram, text = cuts.gram[order], text[order]
                first = np.flatnonzero(np.concatenate(([True], (gram[1:] != gram[:-1]) | (text[1:] != text[:-1]))))
                times = np.diff(np.append(first, len(gram))) * n[text[first]]
                gram, text = gram[first], text[first]
                yield pd.DataFrame({"gram": gram.view(np.int64), "h1": h1[text], "h2": h2[text], "n": np.minimum(times, 2).astype(np.int32)})

    seen = written(texts.mapInPandas(grams, "gram long, h1 long, h2 long, n int"), "grams")
    often = seen.groupBy("gram").agg(F.sum("n").alias("n")).filter(F.col("n") > 1).select("gram")
    wanted = seen.join(often, "gram", "left_semi").groupBy("h1", "h2").agg(F.collect_set("gram").alias("grams"))

    def cuts_of(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            data = [t.encode("utf-8", "surrogatepass") for t in batch["text"]]
            h1, h2, n = (batch[c].to_numpy() for c in ("h1", "h2", "n"))
            want = [np.asarray(g, dtype=np.int64).view(U) for g in batch["grams"]]
            for text, cuts in runs_of(shape, data, True, want):
                yield pd.DataFrame({
                    "core": cuts.core.view(np.int64), "c1": cuts.content[0].view(np.int64), "c2": cuts.content[1].view(np.int64), "h1": h1[text], "h2": h2[text],
                    "start": cuts.start, "count": cuts.count.astype(np.int32), "n": n[text],
                })

    cuts = written(texts.join(wanted, ["h1", "h2"]).mapInPandas(cuts_of, cut_schema), "cuts")
    place = F.struct("h1", "h2", "start", "count")
    contents = cuts.groupBy("core", "c1", "c2").agg(F.sum("n").alias("n"), F.min(place).alias("at"))
    contents = written(contents, "contents")
    same = contents.groupBy("core").agg(F.count(F.lit(1)).alias("k"), F.max(F.when(F.col("n") == 1, 1).otherwise(0)).alias("open"))
    unclear = contents.join(same.filter((F.col("k") > 1) & (F.col("open") == 1)), "core")
    asked = unclear.withColumn("part", F.pmod(F.xxhash64("c1", "c2"), F.ceil(F.col("k") / group)).cast("int"))
    fetch = asked.groupBy("at.h1", "at.h2").agg(F.collect_list(F.struct("core", "part", "c1", "c2", F.least("n", F.lit(2)).cast("int").alias("n"), (F.col("k") > group).alias("dealt"), "at.start", "at.count")).alias("asked"))

    def slices(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for text, rows in zip(batch["text"], batch["asked"], strict=True):
                data = text.encode("utf-8", "surrogatepass")
                bounds = word_bounds(data) if shape.words else None
                out = []
                for r in rows:
                    a, b = r["start"], r["start"] + r["count"] - 1 + shape.window
                    body = b" ".join(data[s:e] for s, e in zip(bounds[0][a:b].tolist(), bounds[1][a:b].tolist(), strict=True)) if shape.words else data[a:b]
                    out.append((r["core"], r["part"], r["c1"], r["c2"], r["n"], r["dealt"], r["count"], body))
                yield pd.DataFrame(out, columns=["core", "part", "c1", "c2", "n", "dealt", "count", "body"])

    bodies = texts.join(fetch, ["h1", "h2"]).select("text", "asked").mapInPandas(slices, "core long, part int, c1 long, c2 long, n int, dealt boolean, count int, body binary")

    def compared(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for rows in lots(batches):
            body, count, ns, c1s, c2s, dealt = (rows[c].tolist() for c in ("body", "count", "n", "c1", "c2", "dealt"))
            out = []
            for i, hit in enumerate(compare(body, count)):
                one, c1, c2 = ns[i] == 1, c1s[i], c2s[i]
                edge = np.diff(np.concatenate(([0], hit.astype(np.int8), [0])))
                if one:
                    out += [(c1, c2, int(a), int(b - a), None, None, 0) for a, b in zip(np.flatnonzero(edge == 1), np.flatnonzero(edge == -1), strict=True)]
                if dealt[i]:
                    w1, w2 = compare_hashes(shape, body[i], count[i])
                    out += [(c1, c2, k, 1, int(w1[k]), int(w2[k]), 2 if hit[k] or not one else 1) for k in range(count[i])]
            if out:
                yield pd.DataFrame(out, columns=["c1", "c2", "from", "windows", "w1", "w2", "n"]).astype({"w1": "Int64", "w2": "Int64"})

    found = written(bodies.repartition("core", "part").sortWithinPartitions("core", "part").mapInPandas(compared, "c1 long, c2 long, from long, windows long, w1 long, w2 long, n int"), "compared")
    loose = found.filter(F.col("w1").isNotNull())
    again = loose.groupBy("w1", "w2").agg(F.sum("n").alias("all")).filter(F.col("all") > 1).select("w1", "w2")
    late = loose.filter(F.col("n") == 1).join(again, ["w1", "w2"]).select("c1", "c2", "from", "windows")
    near = found.filter(F.col("w1").isNull()).select("c1", "c2", "from", "windows").unionByName(late)
    inside = near.groupBy("c1", "c2").agg(F.collect_list(F.struct("from", "windows")).alias("runs"))
    whole = contents.filter(F.col("n") > 1).select("c1", "c2", F.array(F.struct(F.lit(0).cast("long").alias("from"), F.col("at.count").cast("long").alias("windows"))).alias("runs"))
    marked = cuts.select("c1", "c2", "h1", "h2", "start").join(whole.unionByName(inside), ["c1", "c2"])
    shifted = F.transform("runs", lambda r: F.struct((F.col("start") + r["from"]).alias("at"), r["windows"].alias("n")))
    return marked.select("h1", "h2", shifted.alias("runs")).groupBy("h1", "h2").agg(F.flatten(F.collect_list("runs")).alias("marks"))


def lots(batches: Iterator[pd.DataFrame], size: int = 200_000) -> Iterator[pd.DataFrame]:
    """Rows sorted by group, in lots of whole groups of about ``size`` bytes of content at least."""
    rest: pd.DataFrame | None = None
    for batch in batches:
        rows = batch if rest is None else pd.concat([rest, batch], ignore_index=True)
        core, part = rows["core"].to_numpy(), rows["part"].to_numpy()
        first = np.flatnonzero(np.concatenate(([True], (core[1:] != core[:-1]) | (part[1:] != part[:-1]))))
        upto = np.concatenate(([0], np.cumsum(rows["body"].map(len).to_numpy())))
        begin = 0
        for f in first[1:].tolist():
            if upto[f] - upto[begin] >= size:
                yield rows.iloc[begin:f].reset_index(drop=True)
                begin = f
        rest = rows.iloc[begin:]
    if rest is not None and len(rest):
        yield rest.reset_index(drop=True)


def covered(marks: list, window: int, units: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of units that the marked windows cover: where they start and end."""
    edge = np.zeros(units + 1, dtype=np.int64)
    for m in marks:
        edge[m["at"]] += 1
        edge[m["at"] + m["n"] - 1 + window] -= 1
    inside = np.concatenate(([0], (np.cumsum(edge[:-1]) > 0).astype(np.int8), [0]))
    change = np.diff(inside)
    return np.flatnonzero(change == 1), np.flatnonzero(change == -1)
