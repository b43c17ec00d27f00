"""Mixing sources to target weights: Sainte-Laguë quotas of equal-token blocks, then seeded block selection."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import PREFIX, SPACES, text_or_empty, with_stream_position, written

P = PREFIX
#: Weights that sources take in turn, by code point.
WEIGHT_CYCLE = (5.0, 2.0, 1.0)


def word_count(text: Column) -> Column:
    """Words are runs of characters other than space and U+0009 to U+000D; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(f"[^{SPACES}]++")), F.lit(0)).cast("long")


def capped_targets(sizes: list[int], weights: list[float], repeat: float = 3.0) -> list[float]:
    """Shares of sum(sizes) by weight; a share stops at ``repeat`` times its size and its excess is reshared."""
    left, out, open_ = float(sum(sizes)), [0.0] * len(sizes), [i for i, s in enumerate(sizes) if s > 0]
    while open_:
        whole = sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] / whole > repeat * sizes[i]]
        if not over:
            for i in open_:
                out[i] = left * weights[i] / whole
            break
        for i in over:
            out[i] = repeat * sizes[i]
        left -= sum(out[i] for i in over)
        open_ = [i for i in open_ if i not in set(over)]
    return out


def highest_quotient_seats(shares: list[float], seats: int, most: list[int]) -> list[int]:
    """Seats by highest quotient share/(2k+1), k seats held, ties by position; nobody gets over ``most``.

    A quotient at which no more than ``seats`` quotients are as high is found by halving. All of those win, so the draw
    starts from them, less one for each share against rounding, and the last few seats are drawn one by one.
    """

    def as_high(q: float) -> list[int]:
        return [min(m, int(s / (2 * q) + 0.5)) if s > 0 else 0 for s, m in zip(shares, most, strict=True)]

    low, high = 0.0, max(shares, default=0.0) * 2 + 1e-300
    if high <= 1e-300 or seats <= 0:
        return [0] * len(shares)
    for _ in range(200):
        mid = (low + high) / 2
        if mid in (low, high):
            break
        low, high = (low, mid) if sum(as_high(mid)) <= seats else (mid, high)
    won = [max(0, n - 1) for n in as_high(high)]
    queue = [(-s / (2 * k + 1), i) for i, (s, k, m) in enumerate(zip(shares, won, most, strict=True)) if s > 0 and k < m]
    heapq.heapify(queue)
    for _ in range(seats - sum(won)):
        if not queue:
            break
        _, i = heapq.heappop(queue)
        won[i] += 1
        if won[i] < most[i]:
            heapq.heappush(queue, (-shares[i] / (2 * won[i] + 1), i))
    return won


def shard_quotas(shares: list[float], seats: int, most: list[int], shards: int) -> list[list[int]]:
    """For each shard the blocks of each source: shard after shard draws its part of ``seats`` by highest quotients.

    A draw of more seats only adds to one of fewer, so a shard's quotas are what its seats add, and sum to the whole draw.
    """
    upto = [highest_quotient_seats(shares, seats * (j + 1) // shards, most) for j in range(shards)]
    return [[n - (upto[j - 1][i] if j else 0) for i, n in enumerate(own)] for j, own in enumerate(upto)]


@dataclass(frozen=True)
class Plan:
    """What the driver decides: for each source (as its key) its words, target, quota in words and blocks for each shard."""

    keys: list[str]
    sizes: list[int]
    targets: list[float]
    block: int
    quotas: list[list[int]]

    def rows(self, repeat: float = 3.0) -> list[tuple[int, int, int]]:
        """For each source the words it gives, in whole passes over it and in part of one."""
        out = []
        for i, z in enumerate(self.sizes):
            n = min(sum(q[i] for q in self.quotas) * self.block, int(repeat * z))
            out.append((n, n // z if z else 0, n % z if z else 0))
        return out


def source_key(source: str = "source") -> Column:
    """Sources as keys that aren't null: "0" for null, else "1" and the name."""
    return F.concat(F.when(F.col(source).isNull(), "0").otherwise("1"), F.coalesce(F.col(source).cast("string"), F.lit("")))


def planned(rows: DataFrame, weights: dict[str | None, float] | None, repeat: float, blocks: int, shards: int) -> Plan:
    """The plan for rows with ``__tl_src`` and ``__tl_size``; one row for each source comes to the driver."""
    sums = {r[0]: r[1] for r in rows.groupBy(P + "src").agg(F.sum(P + "size")).collect()}
    order = sorted(sums, key=lambda s: (s[0] == "0", s[1:]))
    of = {(None if s[0] == "0" else s[1:]): s for s in order}
    by_weight = [WEIGHT_CYCLE[i % len(WEIGHT_CYCLE)] for i in range(len(order))] if weights is None else [float({of[k]: w for k, w in weights.items() if k in of}.get(s, 0.0)) for s in order]
    sizes = [int(sums[s]) for s in order]
    targets = capped_targets([z if w > 0 else 0 for z, w in zip(sizes, by_weight, strict=True)], by_weight, repeat)
    block = max(1, sum(sizes) // blocks)
    quotas = shard_quotas(targets, round(sum(targets) / block), [int(repeat * z) // block + 1 for z in sizes], shards)
    return Plan(order, sizes, targets, block, quotas)


def seeded_blocks(table: DataFrame, block: int, seed: int) -> DataFrame:
    """The blocks of each source of ``table``, with their words, and the words of the source before them in seeded order."""
    starts = F.explode(F.sequence(F.lit(0).cast("long"), F.expr(f"({P}ssize - 1) div {block}L")))
    rows = (
        table.filter(F.col(P + "ssize") > 0)
        .select("*", starts.alias(P + "block"))
        .withColumn(P + "words", F.least(F.lit(block).cast("long"), F.col(P + "ssize") - F.col(P + "block") * block))
        .withColumn(P + "bord", F.xxhash64(F.lit(seed), F.lit("block"), P + "src", P + "block"))
    )
    return with_stream_position(rows, P + "src", P + "bord", [P + "block"], P + "words")


def blocks_of_mix(docs: DataFrame, shards: int = 16, seed: int = 42, *, source_col: str = "source", weights: dict[str | None, float] | None = None, repeat: float = 3.0, blocks: int = 1 << 20) -> DataFrame:
    """(source, pass, block, words, shard): the blocks that ``mixed`` takes with the same settings, dealt to shards.

    A source's blocks, pass after pass in their seeded order, fill the shards' quotas of it one after another. A block's
    words are those it gives; the last one may give a part.
    """
    rows = docs.select(source_key(source_col).alias(P + "src"), word_count(F.col("text")).alias(P + "size"))
    plan = planned(rows, weights, repeat, blocks, shards)
    shares = [(s, z, n, p, r, [sum(q[i] for q in plan.quotas[: j + 1]) for j in range(shards)]) for i, (s, z, (n, p, r)) in enumerate(zip(plan.keys, plan.sizes, plan.rows(repeat), strict=True))]
    table = docs.sparkSession.createDataFrame(shares, f"{P}src string, {P}ssize long, {P}all long, {P}passes long, {P}rest long, {P}upto array<long>")
    lined = seeded_blocks(table, plan.block, seed).select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col(P + "passes"))).alias("pass"))
    given = lined.withColumn("words", F.least(P + "words", F.when(F.col("pass") < F.col(P + "passes"), F.col(P + "words")).otherwise(F.col(P + "rest") - F.col(P + "before")))).filter("words > 0")
    done = F.col("pass") * F.col(P + "ssize") + F.col(P + "before")
    shard = F.least(F.size(F.filter(P + "upto", lambda n: n * plan.block <= done)), F.lit(shards - 1))
    source = F.when(F.substring(P + "src", 1, 1) == "1", F.expr(f"substring({P}src, 2)"))
    return given.select(source.alias("source"), "pass", F.col(P + "block").alias("block"), "words", shard.cast("int").alias("shard"))


def mixed(
    docs: DataFrame,
    size: Column,
    seed: int = 42,
    *,
    key: Column,
    source_col: str = "source",
    weights: dict[str | None, float] | None = None,
    repeat: float = 3.0,
    blocks: int = 1 << 20,
    shards: int = 16,
    names: tuple[str, str, str, str] = ("size", "source_size", "target", "taken"),
    place: str | None = None,
) -> DataFrame:
    """All columns of ``docs`` plus its size, its source's size and target, and the words the mix takes of it.

    The words of a source, its rows in seeded order, are cut into blocks of total // ``blocks`` words (1 at least).
    Each of ``shards`` shards gets its blocks of each source by highest quotients (``blocks_of_mix`` lists them), which
    sum to the source's target in whole blocks. Whole passes over a source take every word once
    for each pass; what is left of the quota is filled with blocks in a seeded order, the last in part, so that a source
    gives its quota to the word and no row is taken more than ``repeat`` times (rounded up) over. ``key`` orders rows:
    rows with the same key and size may trade places.

    ``place`` names a further column, the words of the source before the row. Null sources are one source, the last. Sizes of 0 take nothing; no rows give no rows. Without ``weights`` sources
    by code point weigh 5, 2, 1 in turn. One row for each source comes to the driver, nothing else does.
    """
    n_size, n_source, n_target, n_taken = names
    kept = [c for c in docs.columns if c not in names]
    rows = docs.withColumns({P + "size": size.cast("long"), P + "src": source_key(source_col), P + "key": key}).select(*kept, P + "size", P + "src", P + "key")
    plan = planned(rows, weights, repeat, blocks, shards)
    block = plan.block
    table = docs.sparkSession.createDataFrame(
        [(s, z, t, p, r) for s, z, t, (_, p, r) in zip(plan.keys, plan.sizes, plan.targets, plan.rows(repeat), strict=True)],
        f"{P}src string, {P}ssize long, {P}target double, {P}passes long, {P}rest long",
    )
    drawn = F.xxhash64(F.lit(seed), P + "key")
    lined = with_stream_position(rows.withColumn(P + "ord", drawn), P + "src", P + "ord", [P + "key", P + "size"], P + "size").join(table, P + "src")

    # blocks of the part pass, in seeded order: the running sum of their words says how far the quota reaches
    chosen = (
        seeded_blocks(table.filter(F.col(P + "rest") > 0).select(P + "src", P + "ssize", P + "rest"), block, seed)
        .withColumn(P + "used", F.least(P + "words", F.col(P + "rest") - F.col(P + "before")))
        .filter(F.col(P + "used") > 0)
        .select(P + "src", P + "block", P + "used")
    )
    touched = F.sequence(F.expr(f"{P}before div {block}L"), F.expr(f"({P}before + {P}size - 1) div {block}L"))
    # a row meets the few blocks that its words lie in; sums come back by its place in its source, which is its own
    part = (
        lined.filter((F.col(P + "size") > 0) & (F.col(P + "rest") > 0))
        .select(P + "src", P + "before", P + "size", F.explode(touched).alias(P + "block"))
        .join(chosen, [P + "src", P + "block"])
        .select(P + "src", P + "before", (F.least(F.col(P + "before") + F.col(P + "size"), F.col(P + "block") * block + F.col(P + "used")) - F.greatest(P + "before", F.col(P + "block") * block)).alias(P + "part"))
        .filter(F.col(P + "part") > 0)
        .groupBy(P + "src", P + "before")
        .agg(F.sum(P + "part").alias(P + "part"))
        .withColumn(P + "some", F.lit(True))
    )
    part = part.withColumnsRenamed({P + "src": P + "psrc", P + "before": P + "pbefore"})
    own = (F.col(P + "src") == F.col(P + "psrc")) & (F.col(P + "before") == F.col(P + "pbefore")) & (F.col(P + "size") > 0)
    taken = F.col(P + "passes") * F.col(P + "size") + F.coalesce(F.col(P + "part"), F.lit(0))
    placed = [] if place is None else [F.col(P + "before").alias(place)]
    return lined.join(part, own, "left").select(*kept, F.col(P + "size").alias(n_size), F.col(P + "ssize").alias(n_source), F.col(P + "target").alias(n_target), taken.alias(n_taken), *placed)


def mix_digest(docs: DataFrame, seed: int = 42) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row."""
    key = F.xxhash64("doc_id", "source", P + "text")
    slim = docs.select("doc_id", "source", word_count(F.col("text")).alias(P + "n"), F.xxhash64(text_or_empty()).alias(P + "text"))
    return mixed(written(slim, "sizes"), F.col(P + "n"), seed, key=key).select("doc_id", "size", "source_size", "target", "taken")


def copies_of_mix(docs: DataFrame, seed: int = 42) -> DataFrame:
    """``docs`` with each row as often as the mix takes it; rows without words stay once.

    What is taken of a row beyond whole copies is the chance of one more, by a draw seeded by the row's place in its
    source, so that a source's rows give its target without bias however blocks and rows lie to each other.
    """
    names, place = tuple(P + "m" + str(i) for i in range(4)), P + "place"
    key = F.xxhash64("doc_id", "source", text_or_empty())
    out = mixed(docs, word_count(F.col("text")), seed, key=key, names=names, place=place)
    size, taken = F.col(names[0]), F.col(names[3])
    draw = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit("copy"), "source", place), 11) / float(1 << 53)
    times = F.when(size == 0, 1).otherwise(F.floor(taken / size + draw)).cast("int")
    return out.withColumn(P + "times", times).filter(F.col(P + "times") > 0).select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col(P + "times"))).alias(P + "copy")).drop(P + "copy")
