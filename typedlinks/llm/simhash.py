"""SimHash near-duplicates: binary trie self-join of fingerprints within a Hamming budget."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import PREFIX, with_answers, written
from .components import components

P = PREFIX
SEED = 42
#: Shingles hashed at a time, and node pairs held at a time.
LOT, FRONT = 1 << 16, 1 << 18
#: Fingerprints that one task compares within one group; larger groups are dealt out in pairs of chunks.
CHUNK = 1024
#: Texts whose shingles are counted to find frequent ones, and the most of these that are held.
SAMPLE, FREQUENT = 32_000, 100_000
#: Columns of a set's parities, 64 buckets each.
PARITIES = [f"odd{i}" for i in range(8)]
#: Rows of two or three longs that may go to every task: some 5 MB.
FEW = 100_000
#: Laid-out fingerprints for a task of the join.
TASK = 150_000


def sketch(text: str | None, words: int = 4, more: int = 0) -> list[int]:
    """The fingerprint, and ``more`` further ones over rehashed shingles.

    Bit i of the fingerprint is 1 if it is set in over half of the XXH64 values of the text's word shingles, repeats
    included. A-Z are lower-cased; a text of fewer words is one shingle; one without words has fingerprint 0.
    """
    from xxhash import xxh64_intdigest

    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return [0] * (1 + more)
    line = b" ".join(parts)
    ends = np.cumsum(np.fromiter(map(len, parts), dtype=np.int64, count=len(parts)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    n = max(1, len(parts) - words + 1)
    lo, hi = starts[:n].tolist(), (ends[words - 1 :] if len(parts) >= words else ends[-1:]).tolist()
    set_bits = np.zeros((1 + more, 64), dtype=np.int64)
    for k in range(0, n, LOT):
        h = np.array([xxh64_intdigest(line[a:b], SEED) for a, b in zip(lo[k : k + LOT], hi[k : k + LOT], strict=True)], dtype="<u8")
        for i in range(1 + more):
            if i:
                h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(0x9E3779B97F4A7C15)
                h ^= h >> np.uint64(32)
            set_bits[i] += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return [int(sum(1 << i for i in np.flatnonzero(2 * own > n).tolist())) for own in set_bits]


def fingerprint(text: str | None, words: int = 4) -> int:
    return sketch(text, words)[0]


def fingerprints(docs: DataFrame, words: int = 4, more: int = 0) -> DataFrame:
    """``docs`` without its text, with the fingerprint ``fp`` (a signed long) and ``more`` others; nothing is shuffled."""

    def run(texts: list[str | None]) -> list[np.ndarray]:
        made = np.array([sketch(t, words, more) for t in texts], dtype=np.uint64).reshape(len(texts), 1 + more)
        return [np.ascontiguousarray(made[:, i]).view(np.int64) for i in range(1 + more)]

    return with_answers(docs, "text", {"fp" if not i else f"fp{i}": "long" for i in range(1 + more)}, run)


class Cover:
    """Which bits two fingerprints within the budget must share: of ``blocks`` runs of bits, ``blocks - budget`` whole ones.

    Each way to choose that many runs is a layout: the chosen runs come first, the others after them, so that a group
    that shares a layout's leading bits is a subtree of the binary trie in that layout.
    """

    def __init__(self, budget: int, blocks: int):
        cut = [64 * i // blocks for i in range(blocks + 1)]
        runs = list(zip(cut, cut[1:]))
        self.layouts: list[tuple[list[tuple[int, int]], int]] = []
        for chosen in combinations(range(blocks), blocks - budget):
            order = [runs[i] for i in chosen] + [runs[i] for i in range(blocks) if i not in chosen]
            self.layouts.append((order, sum(b - a for a, b in (runs[i] for i in chosen))))

    def lead(self) -> int:
        return min(k for _, k in self.layouts)

    def code(self, fp: np.ndarray, layout: int) -> np.ndarray:
        out = np.zeros_like(fp)
        for a, b in self.layouts[layout][0]:
            out = (out << np.uint64(b - a)) | ((fp >> np.uint64(64 - b)) & np.uint64((1 << (b - a)) - 1))
        return out

    def back(self, code: np.ndarray, layout: int) -> np.ndarray:
        out, left = np.zeros_like(code), 64
        for a, b in self.layouts[layout][0]:
            left -= b - a
            out |= ((code >> np.uint64(left)) & np.uint64((1 << (b - a)) - 1)) << np.uint64(64 - b)
        return out


def cover_for(n: int, budget: int) -> Cover:
    """The cover with fewest layouts that leaves few fingerprints to a group, of ``n`` spread evenly."""
    for blocks in range(budget + 1, budget + 5):
        cover = Cover(budget, blocks)
        if n / 2 ** cover.lead() <= 64:
            break
    return cover


def merge(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Joins the sets of i and j; ``label`` holds for each element the least element of its set."""
    while True:
        a, b = label[i], label[j]
        apart = a != b
        if not apart.any():
            return
        np.minimum.at(label, np.maximum(a, b)[apart], np.minimum(a, b)[apart])
        while True:
            up = label[label]
            if (up == label).all():
                break
            label[:] = up


def trie_join(codes: np.ndarray, group: np.ndarray, lead: int, budget: int) -> np.ndarray:
    """For each code the least index of those linked to it, directly or through others, within its group.

    ``codes`` are sorted within ``group``, which is sorted, and share the first ``lead`` bits in it. Pairs of trie nodes
    go down together, level by level; each holds the bits in which the nodes differ so far, and is dropped beyond the
    budget, or when both nodes lie in one component already. At most FRONT pairs are open at once; the others wait.
    """
    n = len(codes)
    label = np.arange(n)
    first = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
    last = np.append(first[1:], n)
    ones: dict[int, np.ndarray] = {}

    def upto(bit: int) -> np.ndarray:
        if bit not in ones:
            ones[bit] = np.concatenate(([0], np.cumsum((codes >> np.uint64(bit)) & np.uint64(1)))).astype(np.int64)
        return ones[bit]

    wait = [(lead, first, last, first, last, np.zeros(len(first), dtype=np.int64))]
    while wait:
        depth, a, b, c, d, diff = wait.pop()
        own = (a == c) & (b == d)
        drop = own & (b - a == 1)
        changes = np.concatenate(([0], np.cumsum(label[1:] != label[:-1])))
        drop |= (changes[b - 1] == changes[a]) & (changes[d - 1] == changes[c]) & (label[a] == label[c])
        if drop.any():
            keep = ~drop
            a, b, c, d, diff, own = a[keep], b[keep], c[keep], d[keep], diff[keep], own[keep]
        lone = ~own & (b - a == 1) & (d - c == 1)
        if lone.any():
            i, j = a[lone], c[lone]
            near = np.bitwise_count(codes[i] ^ codes[j]) <= budget
            merge(label, i[near], j[near])
            a, b, c, d, diff, own = (x[~lone] for x in (a, b, c, d, diff, own))
        if not len(a):
            continue
        if depth == 64:  # equal codes, or codes whose differences are all counted
            merge(label, a, c)
            continue
        if len(a) > FRONT:
            half = len(a) // 2
            wait += [(depth, *(x[half:] for x in (a, b, c, d, diff))), (depth, *(x[:half] for x in (a, b, c, d, diff)))]
            continue
        bits = upto(63 - depth)
        m, k = a + (b - a) - (bits[b] - bits[a]), c + (d - c) - (bits[d] - bits[c])
        cross = ~own
        parts = [(a, m, c, k, diff), (m, b, k, d, diff), (a, m, k, d, diff + 1), (m[cross], b[cross], c[cross], k[cross], diff[cross] + 1)]
        a, b, c, d, diff = (np.concatenate(x) for x in zip(*parts, strict=True))
        ok = (b > a) & (d > c) & (diff <= budget)
        wait.append((depth + 1, a[ok], b[ok], c[ok], d[ok], diff[ok]))
    return label


def near_links(nodes: DataFrame, budget: int = 4, chunk: int = CHUNK) -> DataFrame:
    """Links (a, b) of distinct fingerprints ``fp``, enough of them to join all that are within ``budget`` bits.

    Each task returns a row at most for each fingerprint it got. A group of over ``chunk`` fingerprints is dealt out in
    chunks by a hash, each pair of chunks as a task's group, so that no task gets more than two chunks of a group.
    """
    n = nodes.count()
    cover = cover_for(n, budget)
    lead = cover.lead()
    tasks = max(int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")), n * len(cover.layouts) // TASK)

    def lay(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            fp = batch["fp"].to_numpy(np.int64).view(np.uint64)
            for k in range(len(cover.layouts)):
                code = cover.code(fp, k)
                yield pd.DataFrame({"k": k, "top": (code >> np.uint64(64 - lead)).astype(np.int64), "code": code.view(np.int64)})

    laid = nodes.select("fp").mapInPandas(lay, "k int, top long, code long")
    large = laid.groupBy("k", "top").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > chunk).select("k", "top", F.ceil(F.col("n") / chunk).cast("int").alias("parts"))
    dealt = laid.join(large, ["k", "top"], "left").withColumn("parts", F.coalesce("parts", F.lit(1))).withColumn("own", F.pmod(F.xxhash64("code"), F.col("parts")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    paired = dealt.select("k", "top", "code", "own", other.alias("other")).select("k", "top", "code", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"))

    def join(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lots = list(batches)
        if not lots:
            return
        rows = pd.concat(lots, ignore_index=True)
        rows["code"] = rows["code"].to_numpy(np.int64).view(np.uint64)
        rows = rows.sort_values(["k", "x", "y", "top", "code"], kind="stable")
        same = (rows[["k", "x", "y", "top"]] == rows[["k", "x", "y", "top"]].shift()).all(axis=1)
        codes, k = rows["code"].to_numpy(np.uint64), rows["k"].to_numpy()
        root = trie_join(codes, np.cumsum(~same.to_numpy()), lead, budget)
        linked = np.flatnonzero(root != np.arange(len(root)))
        for layout in np.unique(k[linked]):
            i = linked[k[linked] == layout]
            yield pd.DataFrame({"a": cover.back(codes[i], layout).view(np.int64), "b": cover.back(codes[root[i]], layout).view(np.int64)})

    return paired.repartition(tasks, "k", "top", "x", "y").mapInPandas(join, "a long, b long")


def near_groups(docs: DataFrame, budget: int = 4, words: int = 4, chunk: int = CHUNK) -> DataFrame:
    """doc_id, fp and component_id: the smallest doc_id reachable over fingerprints within ``budget`` bits.

    Rows with equal fingerprints are one node; a component's rows come back by a join, never as pairs. Null, empty and
    wordless texts have fingerprint 0 and link like others; null ids are never a component_id unless all are null;
    an empty table gives no rows.
    """
    rows = written(fingerprints(docs.select("doc_id", "text"), words), "fingerprints")
    return rows.join(component_ids(rows, budget, chunk), "fp").select("doc_id", "fp", "component_id")


def component_ids(rows: DataFrame, budget: int, chunk: int = CHUNK) -> DataFrame:
    """fp and component_id for each fingerprint of ``rows``, as a written table."""
    nodes = rows.groupBy("fp").agg(F.min("doc_id").alias("least"))
    member = components(near_links(nodes.select("fp"), budget, chunk)).select(F.col("node").alias("fp"), "root")
    placed = nodes.join(member, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    return written(placed.join(least, "root").select("fp", "component_id", "root"), "components")


def near_digest(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits) and component_id of every row."""
    out = near_groups(docs)
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """The XXH64 values of a text's distinct word shingles, as signed longs in order; empty for a text without words."""
    from xxhash import xxh64_intdigest

    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return np.empty(0, dtype=np.int64)
    line = b" ".join(parts)
    ends = np.cumsum(np.fromiter(map(len, parts), dtype=np.int64, count=len(parts)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    n = max(1, len(parts) - words + 1)
    spans = zip(starts[:n].tolist(), (ends[words - 1 :] if len(parts) >= words else ends[-1:]).tolist(), strict=True)
    return np.unique(np.fromiter((xxh64_intdigest(line[a:b], SEED) for a, b in spans), dtype=np.uint64, count=n).view(np.int64))


def beside(pairs: DataFrame, key: str, other: str, known: DataFrame, columns: dict[str, str], share: int = 200) -> DataFrame:
    """``pairs`` with ``columns`` (theirs: ours) of ``known``, one row for each ``node``, by the pairs' column ``key``.

    A node that is asked for by many pairs is copied once for each ``share`` of them, and its pairs are dealt out by
    their ``other`` node, so that no task gets all pairs of a node.
    """
    asked = pairs.groupBy(key).agg(F.ceil(F.count(F.lit(1)) / share).cast("int").alias(P + "parts"))
    many = asked.filter(F.col(P + "parts") > 1)
    left = pairs.join(F.broadcast(many) if many.count() < FEW else many, key, "left").withColumn(P + "part", F.pmod(F.hash(other), F.coalesce(P + "parts", F.lit(1)))).drop(P + "parts")
    right = known.select(F.col("node").alias(key), *(F.col(c).alias(n) for c, n in columns.items())).join(asked, key)
    right = right.withColumn(P + "part", F.explode(F.sequence(F.lit(0), F.col(P + "parts") - 1))).drop(P + "parts")
    return left.join(right, [key, P + "part"]).drop(P + "part")


def with_both(pairs: DataFrame, known: DataFrame, column: str, few: int | None = None) -> DataFrame:
    """``pairs`` (u and v, each pair once) with ``column`` of ``known`` for both, as ``ours`` and ``theirs``.

    Up to ``few`` pairs go to every task, so that only what they ask for moves, dealt out by pairs.
    """
    if pairs.count() > (FEW if few is None else few):
        return beside(beside(pairs, "u", "v", known, {column: "ours"}), "v", "u", known, {column: "theirs"})
    ours = known.select(F.col("node").alias("u"), F.col(column).alias("ours")).join(F.broadcast(pairs), "u")
    theirs = known.select(F.col("node").alias("v"), F.col(column).alias("theirs")).join(F.broadcast(pairs.select("u", "v")), "v")
    return ours.join(theirs, ["u", "v"])


def alike(pairs: DataFrame, known: DataFrame, similarity: float) -> DataFrame:
    """The ``pairs`` (u, v) whose shingle sets have ``similarity`` or more; ``known`` has (node, grams) once for each node."""
    shared = F.size(F.array_intersect("ours", "theirs"))
    enough = shared >= similarity * (F.size("ours") + F.size("theirs") - shared) - 1e-9
    return with_both(pairs, known, "grams").filter(enough).select("u", "v")


def frequent_shingles(rows: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that recur in about SAMPLE distinct texts (column P + "h1" is their hash), in order, and their counts.

    They only order the shingles of a text; results are the same for any order.
    """
    thin = max(1, rows.count() // SAMPLE)
    some = rows.filter(F.pmod(P + "h1", F.lit(thin)) == 0).dropDuplicates([P + "h1"]).select("text")
    grams = with_answers(some, "text", {"grams": "longs"}, lambda texts: [[shingle_set(t, words) for t in texts]])
    counts = grams.select(F.explode("grams").alias("gram")).groupBy("gram").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= 3)
    top = counts.orderBy(F.desc("n"), "gram").limit(FREQUENT).toPandas().sort_values("gram")
    return top["gram"].to_numpy(np.int64), top["n"].to_numpy(np.int64)


def odd_buckets(grams: np.ndarray, buckets: int) -> np.ndarray:
    """Which of ``buckets`` (a power of two) hold an odd number of a set's shingles, by their lowest bits, as longs."""
    held = np.bincount(grams & (buckets - 1), minlength=buckets) & 1
    return np.packbits(held.astype(np.uint8)).view(np.int64)


def majority(grams: np.ndarray) -> int:
    """The fingerprint of a set of shingle hashes: a bit is 1 if it is set in over half of them; 0 for none."""
    set_bits = np.zeros(64, dtype=np.int64)
    for k in range(0, len(grams), LOT):
        set_bits += np.unpackbits(grams[k : k + LOT].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * set_bits > len(grams), bitorder="little").view(np.int64)[0])


def prefixes(rows: DataFrame, words: int, similarity: float) -> DataFrame:
    """``rows`` less its text, with ``node`` (a hash of its set of shingles) and what is known of the set.

    That is its fingerprint ``fp``, its ``size``, its ``prefix`` and its parities: which of 512 buckets (PARITIES) and
    which of four times its size or more (``odd``) hold an odd number of it. Sets of ``similarity`` share that part of
    the larger one at least, so with the shingles of all sets in one order, what is over in a set beyond that part, and
    one more, meets the like of the other. Frequent shingles come last.
    """
    shared = rows.sparkSession.sparkContext.broadcast(frequent_shingles(rows, words))

    def run(texts: list[str | None]) -> list:
        from xxhash import xxh64_intdigest

        known, often = shared.value
        node, fp, size, prefix, own = np.empty(len(texts), dtype=np.uint64), np.empty(len(texts), dtype=np.int64), np.empty(len(texts), dtype=np.int64), [], []
        odd = np.empty((len(texts), len(PARITIES)), dtype=np.int64)
        for i, t in enumerate(texts):
            grams = shingle_set(t, words)
            node[i], size[i], fp[i] = xxh64_intdigest(grams.tobytes(), SEED), len(grams), majority(grams)
            odd[i] = odd_buckets(grams, 64 * len(PARITIES))
            own.append(odd_buckets(grams, max(64 * len(PARITIES), 1 << (4 * len(grams)).bit_length())))
            if len(known):
                at = np.minimum(np.searchsorted(known, grams), len(known) - 1)
                grams = grams[np.argsort(np.where(known[at] == grams, often[at], 0), kind="stable")]
            prefix.append(grams[: len(grams) - math.ceil(similarity * len(grams) - 1e-9) + 1])
        return [node.view(np.int64), fp, size, *np.ascontiguousarray(odd.T), own, prefix]

    return with_answers(rows, "text", {"node": "long", "fp": "long", "size": "long"} | dict.fromkeys(PARITIES, "long") | {"odd": "longs", "prefix": "longs"}, run)


def may_be_alike(similarity: float, a: str, b: str) -> Column:
    """Whether two sets with a shared shingle at ``pos`` can be alike by their sizes, if it is the first that they share."""
    size, pos = (lambda x: F.col(f"{x}size")), (lambda x: F.col(f"{x}pos"))
    part = F.least(size(a) - pos(a), size(b) - pos(b)) >= similarity / (1 + similarity) * (size(a) + size(b)) - 1e-6
    return part & (F.least(size(a), size(b)) >= similarity * F.greatest(size(a), size(b)) - 1e-6)


def odd_bound(similarity: float, u: str, v: str) -> Column:
    """In how many buckets the parities of two sets of ``similarity`` may differ: those that only one of them has shingles in."""
    return (1 - similarity) / (1 + similarity) * (F.col(u) + F.col(v)) + 1e-6


def odd_apart(u: str, v: str) -> Column:
    return reduce(Column.__add__, (F.bit_count(F.col(u + p).bitwiseXOR(F.col(v + p))) for p in PARITIES))


def not_too_odd(pairs: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """``pairs`` (u, v) less those whose sizes or 512 parities forbid ``similarity``."""
    for c in ("u", "v"):
        pairs = pairs.join(nodes.select(F.col("node").alias(c), F.col("size").alias(c + "size"), *(F.col(p).alias(c + p) for p in PARITIES)), c)
    near = F.least("usize", "vsize") >= similarity * F.greatest("usize", "vsize") - 1e-6
    return pairs.filter(near & (odd_apart("u", "v") <= odd_bound(similarity, "usize", "vsize"))).select("u", "v")


def not_too_odd_by_size(pairs: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """``pairs`` (u, v) of like sizes less those whose parities, in buckets by the size of their sets, forbid ``similarity``.

    The buckets of the larger set, if twice as many, are folded to those of the smaller one.
    """
    both = with_both(pairs, nodes.select("node", F.struct("size", "odd").alias("own")), "own")
    few = F.least(F.size("ours.odd"), F.size("theirs.odd"))
    fold = lambda c: F.when(F.size(c) > few, F.zip_with(F.slice(c, F.lit(1), few), F.slice(c, few + 1, few), lambda x, y: x.bitwiseXOR(y))).otherwise(F.col(c))
    apart = F.aggregate(F.zip_with(fold("ours.odd"), fold("theirs.odd"), lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda n, x: n + x)
    return both.filter(apart <= odd_bound(similarity, "ours.size", "theirs.size")).select("u", "v")


def fingerprint_pairs(nodes: DataFrame, budget: int = 4, chunk: int = CHUNK) -> DataFrame:
    """(u, v) of nodes whose fingerprints are within ``budget`` bits, directly or through others, as the trie join gives them."""
    first = written(nodes.groupBy("fp").agg(F.min("node").alias("node")), "fingerprints")
    links = near_links(first.select("fp"), budget, chunk)
    for c in ("a", "b"):
        links = links.join(first.select(F.col("fp").alias(c), F.col("node").alias(c + "node")), c)
    same = nodes.select("fp", F.col("node").alias("anode")).join(first.select("fp", F.col("node").alias("bnode")), "fp").filter("anode <> bnode")
    both = links.select("anode", "bnode").unionByName(same.select("anode", "bnode"))
    return both.select(F.greatest("anode", "bnode").alias("u"), F.least("anode", "bnode").alias("v")).distinct()


def near_roots(nodes: DataFrame, sets: Callable[[DataFrame], DataFrame], similarity: float, chunk: int = CHUNK, stars: int = 6, ample: tuple[int, int] = (8, 64)) -> DataFrame:
    """(node, root) of each of ``nodes`` that is alike to another, over links of ``similarity`` or more.

    ``sets`` gives (node, grams) of some nodes. The trie join of fingerprints names pairs, those that are alike by their
    sets are linked. Sets in different groups then meet by the shingles of their prefixes. While all pairs of a shingle
    would be over ``ample`` times the sets (first before any round, then after one) and rounds still link many, each set is
    compared with one of them, in rounds, so that large groups are joined by few pairs.
    At last all pairs of sets that share a shingle and are in different groups are compared. So each pair that may be
    alike is compared by its sets, or its groups are joined already.
    """

    def linked(few: DataFrame) -> DataFrame:
        few = written(few, "few")
        open_ = written(not_too_odd_by_size(few, nodes, similarity), "open")
        known = written(sets(open_.select(F.explode(F.array("u", "v")).alias("node"))), "shingles")
        return written(alike(open_, known, similarity).select(F.col("u").alias("a"), F.col("v").alias("b")), "near")

    links = linked(not_too_odd(fingerprint_pairs(nodes, chunk=chunk), nodes, similarity))
    roots = written(components(links), "roots")
    own = Window.partitionBy("gram")
    shared, found = nodes.select("node", "size", F.posexplode("prefix").alias("pos", "gram")), None
    for k in range(stars + 1):
        now = shared.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
        apart = now.withColumns({"lo": F.min("root").over(own), "hi": F.max("root").over(own)}).filter(F.col("lo") != F.col("hi"))
        now = written(apart.select("gram", "node", "size", F.col("pos").cast("int").alias("pos"), "root"), "meeting")
        shared = now.drop("root")
        groups = now.groupBy("gram").agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct("root").alias("roots"))
        n, squared, apart = groups.agg(F.sum("n"), F.sum(F.col("n") * F.col("n")), F.max("roots")).first()
        last = k == stars or (n or 0) * ample[k > 0] >= (squared or 0) or (found is not None and found * 8 < apart)
        if last:
            held = now.join(nodes.select("node", *PARITIES), "node")
            a, b = (held.select("gram", *(F.col(c).alias(side + c) for c in ("node", "size", "pos", "root", *PARITIES))) for side in ("a", "b"))
            near = a.join(b, (a["gram"] == b["gram"]) & (F.col("aroot") < F.col("broot")) & may_be_alike(similarity, "a", "b") & (odd_apart("a", "b") <= odd_bound(similarity, "asize", "bsize")))
            met = near.select(F.greatest("anode", "bnode").alias("u"), F.least("anode", "bnode").alias("v")).distinct()
        else:
            one = F.struct(F.xxhash64("node", F.lit(k)), *(F.col(c).alias("b" + c) for c in ("node", "size", "pos", "root")))
            near = now.select("gram", *(F.col(c).alias("a" + c) for c in ("node", "size", "pos", "root")), F.min(one).over(own).alias("b")).select("*", "b.*")
            met = near.filter((F.col("aroot") != F.col("broot")) & may_be_alike(similarity, "a", "b")).select(F.greatest("anode", "bnode").alias("u"), F.least("anode", "bnode").alias("v")).distinct()
            met = not_too_odd(met, nodes, similarity)
        new = linked(met)
        found, links = new.count(), links.unionByName(new)
        roots = written(components(links), "roots")
        if last:
            return roots


def one_of_each(docs: DataFrame, words: int = 5, similarity: float = 0.8, chunk: int = CHUNK) -> DataFrame:
    """``docs`` less its near-duplicates: of each group the row with the smallest doc_id stays.

    Texts are near-duplicates if the Jaccard similarity of their sets of ``words``-word shingles is ``similarity`` or
    more, repeats within a text aside; groups are the connected components over all such pairs. Repeated rows (equal id
    and text) become one. Texts without words are copies of each other, null ids come last, an empty table gives no
    rows. Columns are those of ``docs``. Shingles and sets stand as 64-bit hashes. Ids may be of any orderable type.
    """
    keys = [P + "id", P + "h1", P + "h2"]
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    # an empty text counts as the null one; ids that are null come last, and equal each other
    ident = F.struct(F.col("doc_id").isNull().alias("none"), F.coalesce("doc_id", F.lit(0).cast(docs.schema["doc_id"].dataType)).alias("id"))
    own = {P + "id": ident, P + "h1": F.xxhash64(text), P + "h2": F.xxhash64(F.lit("second"), text)}
    rows = prefixes(docs.select("doc_id", "text").withColumns(own).select(*keys, "text"), words, similarity)
    nodes = written(rows.groupBy("node").agg(F.min(F.struct(*keys)).alias("least"), *(F.first(c).alias(c) for c in ("fp", "size", *PARITIES, "odd", "prefix"))), "nodes")

    def sets(some: DataFrame) -> DataFrame:
        some = F.broadcast(some) if some.count() <= 2 * FEW else some
        need = written(nodes.select("node", F.col("least.*")).join(some, "node", "left_semi"), "need")
        need = F.broadcast(need) if need.count() <= 2 * FEW else need
        texts = docs.withColumns(own).select(*keys, text.alias("text")).join(need, keys).select("node", "text").dropDuplicates(["node"])
        return with_answers(texts, "text", {"grams": "longs"}, lambda lot: [[shingle_set(t, words) for t in lot]])

    placed = nodes.select("node", "least").join(near_roots(nodes, sets, similarity, chunk), "node", "left")
    grouped = placed.groupBy(F.coalesce("root", "node").alias("group")).agg(F.min("least").alias("least"))
    kept = written(grouped.select("least.*"), "kept")
    return docs.withColumns(own).join(kept, keys, "left_semi").dropDuplicates(keys).select(*docs.columns)
