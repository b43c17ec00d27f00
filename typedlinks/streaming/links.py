"""Links from streams of events: windows, sessions, duplicates, frozen rankings, co-occurrence and refits."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.vec import names
from ..operators.network import Network
from ..sources.store import cleared, state_root

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, schema: str = EVENTS, files_per_trigger: int | None = None) -> DataFrame:
    """A directory of Parquet files as a stream; the schema is given, never inferred."""
    reader = spark.readStream.schema(schema)
    return (reader if files_per_trigger is None else reader.option("maxFilesPerTrigger", files_per_trigger)).parquet(path)


def tumbling_links(events: DataFrame, width: str = "1 day", late: str = "1 hour", x: str = "event_type", y: str = "user_id") -> DataFrame:
    rows = events.withWatermark("ts", late).groupBy(F.window("ts", width).alias("win"), F.col(x).alias("x"), F.col(y).alias("y"))
    return rows.agg(F.count(F.lit(1)).alias("w")).select(F.col("win.start").alias("start"), "x", "y", "w")


def sliding_links(events: DataFrame, width: str = "1 day", slide: str = "6 hours", late: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("ts", late).groupBy(F.window("ts", width, slide).alias("win"), F.col("event_type").alias("x"))
    return rows.agg(F.count(F.lit(1)).alias("w")).select(F.col("win.start").alias("start"), "x", "w")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("win"), "user_id")
    return rows.agg(F.count(F.lit(1)).alias("n_events")).select(F.col("win.start").alias("start"), F.col("win.end").alias("end"), "user_id", "n_events")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def folded_in(events: DataFrame, pky: DataFrame, k: int, x: str = "event_type", y: str = "user_id") -> DataFrame:
    """Running propagated scores of targets: the stream joined with frozen attribute rankings (static)."""
    linked = events.join(pky.withColumnRenamed("y", "_y"), F.col(y) == F.col("_y"))
    return linked.groupBy(F.col(x).alias("x")).agg(*(F.sum(c).alias(c) for c in names(k)))


def co_events(left: DataFrame, right: DataFrame, within: str = "1 hour", late: str = "1 hour", key: str = "user_id") -> DataFrame:
    """Pairs of a left event and a right one of the same key that follows it ``within`` the interval."""
    a = left.withWatermark("ts", late).select(F.col(key).alias("key"), F.col("ts").alias("a_ts"), F.col("event_id").alias("a_id"))
    b = right.withWatermark("ts", late).select(F.col(key).alias("b_key"), F.col("ts").alias("b_ts"), F.col("event_id").alias("b_id"))
    return a.join(b, (F.col("key") == F.col("b_key")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {within}"))).select("key", "a_id", "b_id")


def online_labels(events: DataFrame, pky: DataFrame, k: int, decay: float = 0.9, x: str = "event_type", y: str = "user_id") -> DataFrame:
    """(x, n, k, c*) after each micro-batch: events of a target so far, its label and its K coefficients, kept as state.

    Each event adds its attribute's frozen ranks to the target's scores, which a new micro-batch first multiplies by
    ``decay``. Coefficients are the scores' shares; a target without a score has equal ones and label 0.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    cols = names(k)
    linked = events.join(F.broadcast(pky.withColumnRenamed("y", "_y")), F.col(y) == F.col("_y"), "left").select(F.col(x).alias("x"), *(F.coalesce(c, F.lit(0.0)).alias(c) for c in cols))

    def update(key, batches, state):
        n, *score = state.get if state.exists else (0, *[0.0] * k)
        score = [decay * s for s in score]
        for pdf in batches:
            n += len(pdf)
            score = [s + float(pdf[c].sum()) for s, c in zip(score, cols, strict=True)]
        state.update((n, *score))
        whole = sum(score)
        coef = [s / whole if whole > 0 else 1 / k for s in score]
        label = max(range(k), key=lambda i: (round(coef[i], 9), -i))
        yield pd.DataFrame([(key[0], n, label, *coef)], columns=["x", "n", "k", *(f"c{i}" for i in range(k))])

    kind = dict(linked.dtypes)["x"]
    out = f"x {kind}, n long, k int, " + ", ".join(f"c{i} double" for i in range(k))
    held = "n long, " + ", ".join(f"s{i} double" for i in range(k))
    return linked.groupBy("x").applyInPandasWithState(update, out, held, "update", GroupStateTimeout.NoTimeout)


def late_rows(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """(rows_in, dropped): rows that a stream read, and those of them that came after their watermark, by its own metrics."""
    spark = events.sparkSession
    seen = events.withWatermark("ts", late).dropDuplicates(["event_id", "ts"])
    q = seen.writeStream.format("noop").outputMode("append").option("checkpointLocation", f"{state_root(spark)}/late-{uuid.uuid4().hex}").trigger(availableNow=True).start()
    q.awaitTermination()
    progress = q.recentProgress
    dropped = sum(op["numRowsDroppedByWatermark"] for p in progress for op in p["stateOperators"])
    return spark.createDataFrame([(sum(p["numInputRows"] for p in progress), dropped)], "rows_in long, dropped long")


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All of a stream's available input as a batch DataFrame over files that its tasks wrote: nothing comes to the driver.

    A micro-batch has its own folder, so one that is repeated writes over itself; in mode "complete" the last one counts.
    """
    spark, schema, root = stream.sparkSession, stream.schema, f"{state_root(stream.sparkSession)}/stream-{uuid.uuid4().hex}"
    done: list[str] = []

    def keep(batch: DataFrame, epoch: int) -> None:
        path = f"{root}/{epoch}"
        batch.write.mode("overwrite").parquet(path)
        old = [p for p in done if p != path] if mode == "complete" else []
        done[:] = [path] if mode == "complete" else [*(p for p in done if p != path), path]
        for p in old:
            cleared(spark, p)

    q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(*done) if done else spark.createDataFrame([], schema)


def refit_each_batch(events: DataFrame, refit: Callable[[Network, DataFrame | None], DataFrame], x: str = "event_type", y: str = "user_id") -> DataFrame:
    """Labels after each micro-batch: link deltas are merged and the loop starts from the last labels."""
    spark = events.sparkSession
    held: dict[str, DataFrame | None] = {"links": None, "labels": None}
    root = f"{state_root(spark)}/refit-{uuid.uuid4().hex}"

    def merge(batch: DataFrame, epoch: int) -> None:
        new = Network.from_observations(batch, x, y).links
        both = new if held["links"] is None else held["links"].unionByName(new).groupBy("x", "y").agg(F.sum("w").alias("w"))
        both.write.mode("overwrite").parquet(f"{root}/{epoch}")
        held["links"] = spark.read.parquet(f"{root}/{epoch}")
        held["labels"] = refit(Network(held["links"]), held["labels"])

    q = events.writeStream.foreachBatch(merge).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return held["labels"]
