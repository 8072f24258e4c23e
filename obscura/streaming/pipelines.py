"""Structured Streaming: file sources, watermarks, windows, joins, deduplication, sanitising.

Each run reads what is there (``availableNow``), keeps its checkpoint under the folder
that driver and executors share, and ends; the result is then read as a batch.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from obscura.catalog import SCHEMAS
from obscura.sources.sinks import shared_folder


def stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table of a folder as a stream of its files: the table is one file, or a folder of them.

    A pattern as path takes either; a plain path would have to be a folder.
    """
    return spark.readStream.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.[p]arquet")


def timed(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Events with a timestamp that a watermark can use."""
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)


def drained(df: DataFrame, label: str, mode: str = "append") -> DataFrame:
    """Run a streaming frame over all there is into Parquet, and read that."""
    spark = df.sparkSession
    out, state = shared_folder(spark, label), shared_folder(spark, f"{label}-state")
    run = df.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start(out)
    run.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def collected(df: DataFrame, label: str, merge) -> DataFrame:
    """Run in update mode; ``merge(old, batch)`` folds each micro-batch into the table so far."""
    spark = df.sparkSession
    state, held = shared_folder(spark, f"{label}-state"), {"path": None}

    def fold(batch: DataFrame, epoch: int) -> None:
        path = f"{shared_folder(spark, label)}-{epoch}"
        old = spark.read.parquet(held["path"]) if held["path"] else None
        merge(old, batch).write.parquet(path)
        held["path"] = path

    run = df.writeStream.outputMode("update").foreachBatch(fold).option("checkpointLocation", state).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.parquet(held["path"])


def each_batch(df: DataFrame, label: str, step) -> DataFrame:
    """Run ``step`` over every micro-batch as a batch; an epoch that is run again replaces its own folder."""
    spark = df.sparkSession
    out, state, schema = shared_folder(spark, label), shared_folder(spark, f"{label}-state"), []

    def put(batch: DataFrame, epoch: int) -> None:
        done = step(batch)
        schema[:] = [done.schema]
        done.write.mode("overwrite").parquet(f"{out}/epoch={epoch}")

    run = df.writeStream.foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema(schema[0]).parquet(f"{out}/epoch=*")


def in_turn(parts: list[DataFrame], label: str) -> DataFrame:
    """A stream whose micro-batches are ``parts``, one after the other: a folder each, read by the time they were written."""
    spark = parts[0].sparkSession
    out = shared_folder(spark, label)
    for k, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{out}/part={k}")
        time.sleep(0.05)  # files are taken in the order of their times
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(f"{out}/part=*")


def heartbeat(events: DataFrame) -> DataFrame:
    """One row of no user, two days after the last event: it lets the watermark pass what is open."""
    last = events.agg(F.max("ts").alias("ts"))
    return last.select(*(F.lit(-1).cast(t).alias(n) if n == "user_id" else (F.col("ts") + F.expr("INTERVAL 2 DAYS")).alias(n) if n == "ts" else F.lit(None).cast(t).alias(n) for n, t in events.dtypes))


def newest(keys: list[str]):
    """Merge of updates: the newer row of a key replaces the older one."""

    def merge(old: DataFrame | None, batch: DataFrame) -> DataFrame:
        return batch if old is None else old.join(batch, keys, "left_anti").unionByName(batch)

    return merge


def windowed(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    w = F.session_window("at", gap)
    return events.groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def viewed_then_bought(views: DataFrame, buys: DataFrame, within: str = "1 hour") -> DataFrame:
    """Purchases with each view of the same user in the time before: both sides watermarked."""
    v = views.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("at").alias("seen"), F.col("event_id").alias("view_id"))
    b = buys.where("event_type = 'purchase'").select("user_id", F.col("at").alias("bought"), F.col("event_id").alias("buy_id"))
    return b.join(v, F.expr(f"user_id = u AND seen <= bought AND seen >= bought - INTERVAL {within}")).select("buy_id", "view_id")


def budgets(events: DataFrame, limit: int = 20) -> DataFrame:
    """Stateful: events of each user up to a disclosure budget; ``spent`` counts, ``over`` what exceeds it."""

    def spend(key: tuple, rows: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        spent = state.get[0] if state.exists else 0
        n = sum(len(r) for r in rows)
        state.update((spent + n,))
        yield pd.DataFrame({"user_id": [key[0]], "spent": [spent + n], "over": [max(0, spent + n - limit)]})

    return events.groupBy("user_id").applyInPandasWithState(spend, "user_id bigint, spent bigint, over bigint", "spent bigint", "update", GroupStateTimeout.NoTimeout)
