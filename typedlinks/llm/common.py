"""What several operators share: text keys, written tables, ranks and running sums that no single task holds."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType

#: Words end at these characters: space and the five ASCII controls from tab to carriage return.
SPACES = "\x20\x09-\x0d"
PREFIX = "__tl_"


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``; a temporary one only where that is unset (tests, local mode)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="typedlinks-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{scratch_root(spark)}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: its lineage is cut and lost executors cost no recomputation."""
    spark = df.sparkSession
    path = scratch_path(spark, label)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def text_or_empty(text: str = "text") -> Column:
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def text_key(text: Column) -> tuple[Column, Column]:
    """128 bits that stand for a text: two seeded 64-bit hashes of its bytes."""
    return F.xxhash64(text), F.xxhash64(F.lit("second"), text)


def with_stream_position(df: DataFrame, group: str, order: str, ties: list[str], weight: str, bits: int = 12) -> DataFrame:
    """Adds the exact running sum of ``weight`` before each row (``__tl_before``) and its group's total (``__tl_total``).

    Rows of a group go by ``order`` (a 64-bit hash, read unsigned), then by ``ties``. A group is cut into 2**bits ranges
    of the hash, so that a group with a third of all rows is spread over as many tasks; only one row for each range
    meets in a task to give the ranges' offsets. ``group`` mustn't be null.
    """
    cut, before, total, off = (PREFIX + x for x in ("range", "before", "total", "off"))
    ranged = df.withColumn(cut, F.shiftrightunsigned(F.col(order), 64 - bits))
    whole = Window.partitionBy(group)
    sums = ranged.groupBy(group, cut).agg(F.sum(weight).alias(off))
    offsets = sums.select(
        group,
        cut,
        F.coalesce(F.sum(off).over(whole.orderBy(cut).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias(off),
        F.sum(off).over(whole).alias(total),
    )
    inside = Window.partitionBy(group, cut).orderBy(order, *ties).rowsBetween(Window.unboundedPreceding, -1)
    return (
        ranged.join(offsets, [group, cut])
        .withColumn(before, F.col(off) + F.coalesce(F.sum(weight).over(inside), F.lit(0)))
        .drop(cut, off)
    )


def with_answers(df: DataFrame, text_col: str, added: dict[str, str], answer: Callable[[list[str | None]], list], keep_text: bool = False) -> DataFrame:
    """``df`` (without its text, unless kept) plus the columns ``added`` (name: type, "longs" for arrays) that ``answer`` gives.

    ``answer`` returns a sequence for each column. Other columns pass as Arrow arrays, so nulls and large ids stay exact.
    """
    import pyarrow as pa

    others = [c for c in df.columns if c not in added and (keep_text or c != text_col)]
    schema = df.select(*others).schema
    for name, kind in added.items():
        schema = schema.add(name, ArrayType(LongType()) if kind == "longs" else kind)
    kinds = {"string": pa.string(), "long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_(), "longs": pa.list_(pa.int64())}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = answer(batch.column(batch.schema.get_field_index(text_col)).to_pylist())
            arrays = [batch.column(batch.schema.get_field_index(c)) for c in others] + [pa.array(v, type=kinds[k]) for v, k in zip(got, added.values(), strict=True)]
            yield pa.RecordBatch.from_arrays(arrays, names=[*others, *added])

    return df.withColumn(text_col, F.col(text_col).cast("string")).mapInArrow(run, schema)
