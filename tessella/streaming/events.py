"""The time axis as a stream: windows, late data, running tiles."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def event_stream(spark: SparkSession, path: str, schema, files: int | None = None) -> DataFrame:
    """Files as they arrive, `files` at once; watermarks need TIMESTAMP, so ts is cast."""
    reader = spark.readStream.schema(schema)
    reader = reader.option("maxFilesPerTrigger", files) if files else reader
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, size: str = "1 day", late: str | None = None) -> DataFrame:
    events = events.withWatermark("ts", late) if late else events
    return events.groupBy(F.window("ts", size).alias("w")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("c")).select(F.col("w.start").alias("start"), "n", "c")


def sliding(events: DataFrame, size: str = "6 hours", stride: str = "1 hour", late: str | None = None) -> DataFrame:
    events = events.withWatermark("ts", late) if late else events
    return events.groupBy(F.window("ts", size, stride).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    events = events.withWatermark("ts", late) if late else events
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def running_tiles(events: DataFrame, hours: int = 24) -> DataFrame:
    """Boxes of the time axis whose aggregates grow as cells arrive."""
    return events.groupBy(_tile(hours).alias("tile")).agg(F.count("*").alias("n"), F.max("value").alias("high"))


def distinct_within(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def _tile(hours: int):
    return F.floor(F.unix_timestamp("ts") / (3600 * hours)).cast("long")


def tile_state(events: DataFrame, hours: int = 24) -> DataFrame:
    """tile, n, high: each tile's accumulator, kept as state, updated by every cell that arrives and told after each batch."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, high = state.get if state.exists else (0, None)
        for f in frames:
            n += len(f)
            top = f["value"].max()
            high = high if pd.isna(top) else float(top) if high is None else max(high, float(top))
        state.update((n, high))
        yield pd.DataFrame({"tile": [key[0]], "n": [n], "high": [high]})

    keyed = events.select(_tile(hours).alias("tile"), "value").groupBy("tile")
    return keyed.applyInPandasWithState(update, "tile long, n long, high double", "n long, high double", "update", GroupStateTimeout.NoTimeout)


def with_table(events: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """The stream joined with a table that does not change while it runs."""
    return events.join(table, key)


def partial_tiles(events: DataFrame, hours: int = 24) -> DataFrame:
    """What each cell adds to its tile; merge_batches aggregates a batch at a time."""
    return events.select(_tile(hours).alias("tile"), "value")


def merge_batches(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Each micro-batch's partial tiles under its number, so that a batch that runs again replaces itself."""

    def store(batch: DataFrame, number: int) -> None:
        batch.groupBy("tile").agg(F.count("*").alias("n"), F.max("value").alias("high")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(store).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merged_batches(spark: SparkSession, path: str) -> DataFrame:
    """The tiles of all batches so far."""
    return spark.read.parquet(path).groupBy("tile").agg(F.sum("n").alias("n"), F.max("high").alias("high"))
