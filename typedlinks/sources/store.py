"""Links in and out of storage, state that cuts lineage, fits that can be saved."""

from __future__ import annotations

import json
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side is broadcast only up to this many bytes, by its counted rows.
BROADCAST_BYTES = 64 << 20


def state_root(spark: SparkSession) -> str:
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="typedlinks-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


_shelves: list[str] = []


@contextmanager
def shelf(spark: SparkSession) -> Iterator[str]:
    """A folder that takes what ``cut`` writes inside, so that ``cleared`` can free all of it at once."""
    _shelves.append(f"{state_root(spark)}/shelf-{uuid.uuid4().hex}")
    try:
        yield _shelves[-1]
    finally:
        _shelves.pop()


def cleared(spark: SparkSession, path: str) -> None:
    """Frees a folder of tables that nothing reads any more, in whatever store it is: an empty table takes its place."""
    spark.range(0).coalesce(1).write.mode("overwrite").parquet(path)


def cut(df: DataFrame, label: str = "state") -> DataFrame:
    """``df`` as a table in the shared folder: later plans start from it, and a lost executor costs nothing before it."""
    path = f"{_shelves[-1] if _shelves else state_root(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def small(df: DataFrame, rows: int, width: int) -> DataFrame:
    """``df`` with a broadcast hint if ``rows`` counted rows of ``width`` columns fit; else as it is, to be shuffled."""
    return F.broadcast(df) if rows * (16 + 8 * width) <= BROADCAST_BYTES else df


def read_links(spark: SparkSession, path: str, fmt: str = "parquet", x: str = "x", y: str = "y", w: str = "w", **options) -> DataFrame:
    """Links of any built-in format; text formats get the schema given here, nothing is inferred."""
    reader = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json"):
        reader = reader.schema(f"{x} string, {y} string, {w} double")
    return reader.load(path).select(F.col(x).alias("x"), F.col(y).alias("y"), F.col(w).alias("w"))


def write_links(links: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", **options) -> None:
    links.write.format(fmt).mode(mode).options(**options).save(path)


def save_bucketed(links: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """One shuffle in a network's lifetime: later joins and sums by ``y`` read it co-located."""
    writer = links.write.bucketBy(buckets, "y").sortBy("y")
    (writer.option("path", path) if path else writer).saveAsTable(table)


def save_typed(links: DataFrame, path: str) -> None:
    """Typed links, one folder for each pair of types, so that a block is a pruned scan."""
    links.write.partitionBy("src_type", "dst_type").parquet(path)


def read_block(spark: SparkSession, path: str, src_type: str, dst_type: str) -> DataFrame:
    return spark.read.parquet(path).filter((F.col("src_type") == src_type) & (F.col("dst_type") == dst_type)).select(F.col("src").alias("x"), F.col("dst").alias("y"), "w")


def save_parts(parts: dict[str, DataFrame], params: dict, path: str) -> None:
    spark = next(iter(parts.values())).sparkSession
    for name, df in parts.items():
        df.write.mode("overwrite").parquet(f"{path}/{name}")
    spark.createDataFrame([(json.dumps(params),)], "params string").coalesce(1).write.mode("overwrite").text(f"{path}/params")


def load_parts(spark: SparkSession, path: str, names: tuple[str, ...]) -> tuple[dict[str, DataFrame], dict]:
    params = json.loads(spark.read.text(f"{path}/params").first()[0])
    return {n: spark.read.parquet(f"{path}/{n}") for n in names}, params
