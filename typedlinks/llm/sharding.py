"""Sharding by proportional stratified interleaving (DataFrame functions only)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import PREFIX, text_or_empty, with_stream_position

P = PREFIX


def interleaved_shards(
    docs: DataFrame,
    n_shards: int = 16,
    seed: int = 42,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    digest_col: str | None = None,
    source_col: str = "source",
    fraction_buckets: int = 8192,
    names: tuple[str, str] = ("shard", "slot"),
) -> DataFrame:
    """All columns of ``docs`` plus its shard and its gapless slot in that shard, under ``names``.

    Rows of a source are shuffled by a seeded digest; the r-th of n rows has the fractional rank (2r-1)/(2n). The order
    of all rows by fractional rank is cut into ``n_shards`` runs whose lengths differ by one at most, so each shard
    holds each source in its share of the corpus. The law is that of row counts: groups of equal texts are dealt out
    like other rows, since a group with a third of all rows can't stay in one shard under this law.

    Null sources form one stratum. Null ids and texts, empty texts and repeated rows are rows like others; rows equal in
    id and text may trade places. ``digest_col`` names a column that already holds the MD5 of the text (null: of nothing). Fewer rows than shards leave shards empty; no rows give no rows. Extra columns pass
    through; columns named as in ``names`` are replaced.
    """
    if n_shards < 1:
        raise ValueError("n_shards must be at least 1")
    shard, slot = names
    kept = [c for c in docs.columns if c not in names]
    content = F.col(digest_col) if digest_col else F.md5(text_or_empty(text_col).cast("binary"))
    drawn = F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce(F.col(id_col).cast("string"), F.lit("-")), content).cast("binary"))
    rows = docs.select(*kept).withColumns({
        P + "src": F.concat(F.when(F.col(source_col).isNull(), "0").otherwise("1"), F.coalesce(F.col(source_col).cast("string"), F.lit(""))),
        P + "one": F.lit(1).cast("long"),
        P + "tie": drawn,
    }).withColumn(P + "ord", F.shiftleft(F.conv(F.substring(P + "tie", 1, 15), 16, 10).cast("long"), 4))
    ranked = with_stream_position(rows, P + "src", P + "ord", [P + "tie"], P + "one")
    ranked = ranked.withColumn(P + "frac", (2 * F.col(P + "before") + 1) / (2 * F.col(P + "total"))).drop(P + "before", P + "total")
    ranked = ranked.withColumn(P + "cut", F.floor(F.col(P + "frac") * fraction_buckets))
    per_cut = ranked.groupBy(P + "cut").agg(F.count(F.lit(1)).alias(P + "n"))
    everything = Window.partitionBy()
    offsets = per_cut.select(
        P + "cut",
        F.coalesce(F.sum(P + "n").over(everything.orderBy(P + "cut").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias(P + "off"),
        F.sum(P + "n").over(everything).alias(P + "all"),
    )
    inside = Window.partitionBy(P + "cut").orderBy(P + "frac", P + "src")
    placed = ranked.join(offsets, P + "cut").withColumn(P + "at", F.col(P + "off") + F.row_number().over(inside) - 1)
    k = F.expr(f"({P}at * {n_shards}L) div {P}all")
    first = F.expr(f"(({P}at * {n_shards}L) div {P}all * {P}all + {n_shards - 1}L) div {n_shards}L")
    return placed.select(*kept, k.cast("int").alias(shard), (F.col(P + "at") - first).cast("long").alias(slot))


def shard_digest(docs: DataFrame, n_shards: int = 16, seed: int = 42) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every row; the law is ``rows``."""
    text = text_or_empty()
    slim = docs.select(
        "doc_id",
        "source",
        F.md5(text.cast("binary")).alias(P + "md5"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).cast("long").alias("text_crc32"),
    )
    out = interleaved_shards(slim, n_shards, seed, digest_col=P + "md5", names=(P + "shard", P + "slot"))
    return out.select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("rows").alias("law"),
        F.col(P + "shard").alias("shard"),
        F.col(P + "slot").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
