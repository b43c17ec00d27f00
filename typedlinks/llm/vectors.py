"""Embedding near-duplicates: int8 tile products with per-vector error bounds, then full precision where needed."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import PREFIX, written
from .components import components

P = PREFIX
#: Vectors of a tile, and rows of a tile multiplied at a time.
TILE, STRIP = 1024, 256


def quantised(unit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Whole numbers in -127..127, the scale of each row, and a bound on the length of what rounding left out.

    The bound is the length of the residue itself, widened by the rounding of double arithmetic.
    """
    scale = np.abs(unit).max(axis=1) / 127.0
    whole = np.rint(unit / scale[:, None])
    rest = unit - whole * scale[:, None]
    return whole.astype(np.int8), scale, np.sqrt((rest * rest).sum(axis=1)) * (1 + 1e-9) + 1e-12


def tile_links(x: np.ndarray, y: np.ndarray, least: float, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (row of x, row of y) with a cosine of ``least`` or more, in strips; of one tile, each pair once.

    u·v = q·r + q·f + e·r + e·f for u = q + e, v = r + f, so |u·v - q·r| <= |q||f| + |e||r| + |e||f|. Whole-number
    products of 127 * 127 * dimension stay below 2**24 up to 1040 dimensions and are exact in single precision; longer
    vectors are multiplied in double precision. Only pairs whose bound reaches ``least`` are recomputed from the input.
    """
    size = [np.sqrt((v * v).sum(axis=1)) for v in (x, y)]
    parts = [quantised(v / n[:, None]) for v, n in zip((x, y), size, strict=True)]
    kind = np.float32 if x.shape[1] <= 1040 else np.float64
    right = parts[1][0].astype(kind).T
    long = [np.sqrt((q.astype(np.float64) ** 2).sum(axis=1)) * s for q, s, _ in parts]
    for k in range(0, len(x), STRIP):
        q, s, e = (p[k : k + STRIP] for p in parts[0])
        about = (q.astype(kind) @ right).astype(np.float64) * s[:, None] * parts[1][1][None, :]
        slack = long[0][k : k + STRIP, None] * parts[1][2][None, :] + e[:, None] * (long[1] + parts[1][2])[None, :] + 1e-9
        i, j = np.nonzero(about + slack >= least)
        i += k
        if same:
            i, j = i[i < j], j[i < j]
        if len(i):
            exact = np.einsum("ij,ij->i", x[i], y[j]) / (size[0][i] * size[1][j])
            yield i[exact >= least], j[exact >= least]


def usable(embedding: str = "embedding") -> F.Column:
    """Neither null nor zero, without null or non-finite parts."""
    v = F.col(embedding)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return F.coalesce((F.size(v) > 0) & fine & F.exists(v, lambda x: x != 0), F.lit(False))


def vector_groups(vectors: DataFrame, least: float = 0.98, tile: int = TILE) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row of ``vectors`` (vec_id, embedding, label).

    Vectors of one label and length with a cosine of ``least`` or more (double precision) are linked. Equal vectors of a
    label are one node with a count. Vectors that are null, empty, zero or hold null or non-finite parts, and those
    without a label, link with nothing and stand alone. component_id is the smallest vec_id reachable; repeated ids
    count as vectors of their own. A null id gives a null component_id unless it is linked to others. An empty table
    gives no rows; other columns are ignored.

    A label's nodes are dealt out in tiles by hash; each pair of tiles is one group of at most about two tiles, so a
    label with a third of all rows is many tasks. Each task returns a row at most for each node that has a link.
    """
    rows = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"), "label")
    keyed = rows.withColumn("ok", usable() & F.col("label").isNotNull())
    node = F.when(F.col("ok"), F.concat(F.lpad(F.hex(F.xxhash64("label", "embedding")), 16, "0"), F.lpad(F.hex(F.xxhash64(F.lit("second"), "embedding", "label")), 16, "0")))
    keyed = keyed.withColumn("node", node)
    nodes = written(
        keyed.filter("ok").groupBy("node").agg(F.first("label").alias("label"), F.first("embedding").alias("embedding"), F.count(F.lit(1)).alias("n"), F.min("vec_id").alias("least")), "vectors"
    ).withColumn("dim", F.size("embedding"))
    tiles = nodes.groupBy("label", "dim").agg(F.ceil(F.count(F.lit(1)) / tile).cast("int").alias("tiles"))
    dealt = nodes.join(tiles, ["label", "dim"]).withColumn("own", F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))
    paired = dealt.select("label", "dim", "node", "n", "embedding", "own", other.alias("other")).select("label", "dim", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "node", "n", "embedding")

    def join(pdf: pd.DataFrame) -> pd.DataFrame:
        from .simhash import merge

        x, y = pdf["x"].iat[0], pdf["y"].iat[0]
        pdf = pdf.sort_values("node", kind="stable")
        at = [np.flatnonzero((pdf["own"] == t).to_numpy()) for t in ((x,) if x == y else (x, y))]
        every = np.stack(pdf["embedding"].to_numpy()).astype(np.float64)
        every /= np.abs(every).max(axis=1, keepdims=True)  # squares neither overflow nor vanish
        count, name = pdf["n"].to_numpy(), pdf["node"].to_numpy()
        links, label = np.zeros(len(pdf), dtype=np.int64), np.arange(len(pdf))
        if all(len(a) for a in at):
            a, b = at[0], at[-1]
            for i, j in tile_links(every[a], every[b], least, x == y):
                i, j = a[i], b[j]
                np.add.at(links, i, count[j])
                np.add.at(links, j, count[i])
                merge(label, i, j)
        has = np.flatnonzero(links)
        return pd.DataFrame({"node": name[has], "links": links[has], "root": name[label[has]]})

    part = written(paired.groupBy("label", "dim", "x", "y").applyInPandas(join, "node string, links long, root string"), "tiles")
    member = components(part.select(F.col("node").alias("a"), F.col("root").alias("b")))
    linked = part.groupBy("node").agg(F.sum("links").alias("links"))
    placed = (
        nodes.select("node", "n", "least")
        .join(linked, "node", "left")
        .join(member, "node", "left")
        .select("node", "least", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("root", "node").alias("root"))
    )
    lowest = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    answers = written(placed.join(lowest, "root").select("node", "n_links", "component_id"), "answers")
    out = keyed.select("vec_id", "node").join(answers, "node", "left")
    component = F.when(F.col("node").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.cast("long").alias("component_id")).withColumn(
        "kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False))
    )
