"""Connected components of links by alternating stars, on DataFrames alone."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

#: Links that one task joins by itself, some 256 KB; more go in rounds over all tasks.
ONE_TASK = 1 << 14


def _digest(df: DataFrame) -> tuple:
    r = df.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("hi", "lo")), F.sum(F.hash("hi", "lo").cast("long"))).first()
    return tuple(r)


def joined_in_one_task(now: DataFrame) -> DataFrame:
    """(node, root) of a few links (hi, lo) in a single task."""
    kind = now.schema["hi"].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lots = list(batches)
        if not lots:
            return
        rows = pd.concat(lots, ignore_index=True)
        ids, at = np.unique(np.concatenate((rows["hi"].to_numpy(), rows["lo"].to_numpy())), return_inverse=True)
        hi, lo, label = at[: len(rows)], at[len(rows) :], np.arange(len(ids))
        while True:
            new = label.copy()
            np.minimum.at(new, hi, label[lo])
            np.minimum.at(new, lo, label[hi])
            new = new[new]
            if (new == label).all():
                break
            label = new
        yield pd.DataFrame({"node": ids, "root": ids[label]})

    return now.coalesce(1).mapInPandas(run, f"node {kind}, root {kind}")


def components(links: DataFrame, most_rounds: int = 60, one_task: int = ONE_TASK) -> DataFrame:
    """(node, root) for each node of ``links`` (columns ``a`` and ``b`` of one orderable type); root is its least node.

    Up to ``one_task`` links are joined in one task, more in rounds.
    Each round moves neighbours that are larger than a node to the least node around it, then those that are smaller.
    Least nodes come from partial aggregates and a join, so a node with very many links is never gathered in one task.
    Each round is written, which cuts lineage. Links of a node to itself count for nothing.
    """
    pairs = links.filter(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct()
    now = written(pairs, "links")
    state = _digest(now)
    if state[0] <= one_task:
        return joined_in_one_task(now)
    for _ in range(most_rounds):
        if not state[0]:
            break
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").filter((F.col("v") > F.col("u")) & (F.col("v") != F.col("m"))).select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        low = large.groupBy("hi").agg(F.min("lo").alias("m"))
        moved = large.join(low, "hi").select(F.explode(F.array(F.struct(F.col("hi"), F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("x"))
        nxt = written(moved.select("x.hi", "x.lo").filter(F.col("hi") != F.col("lo")).distinct(), "links")
        after = _digest(nxt)
        if after == state:
            now = nxt
            break
        now, state = nxt, after
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    roots = now.select(F.col("lo").alias("node")).distinct()
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(roots.select("node", F.col("node").alias("root")))
