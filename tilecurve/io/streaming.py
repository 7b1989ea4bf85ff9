"""Incremental matrices from a stream of events.

Every recipe is bilinear, so a matrix that grows by a delta needs only the products of the delta
with what is there.  Streams read files of events; with `availableNow` each equals its batch
query.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.types import StructType

from tilecurve.multiply.gemm import gemm

DELAY = "1 hour"


def stream_events(spark: SparkSession, path: str, schema: StructType, files_a_trigger: int = 8) -> DataFrame:
    """ts as TIMESTAMP, so that it can carry a watermark."""
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_rate(spark: SparkSession, rows_a_second: int = 100) -> DataFrame:
    """Synthetic events."""
    r = spark.readStream.format("rate").option("rowsPerSecond", rows_a_second).load()
    return r.select(F.col("value").alias("event_id"), F.col("timestamp").alias("ts"), (F.col("value") % 15).alias("user_id"), F.concat(F.lit("type"), F.col("value") % 5).alias("event_type"))


def tumbling(events: DataFrame, size: str = "1 hour", delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("cnt"))


def sliding(events: DataFrame, size: str = "6 hours", slide: str = "1 hour", delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", size, slide).alias("w"), "event_type").agg(F.count("*").alias("cnt"))


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("cnt"))


def without_repeats(events: DataFrame, delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream and static table: the customer whose key is the user's id."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id")


def followed_by(events: DataFrame, first: str, second: str, within: str = "1 hour", delay: str = DELAY) -> DataFrame:
    """Stream and stream: pairs of a user's events of two types, the second within an interval."""
    a = events.where(F.col("event_type") == first).select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", delay)
    b = events.where(F.col("event_type") == second).select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", delay)
    return a.join(b, F.expr(f"ua = ub AND tb >= ta AND tb <= ta + INTERVAL {within}")).select("a", "b", F.col("ua").alias("user_id"))


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark and were left out, over all batches the query still reports."""
    return sum(int(op["numRowsDroppedByWatermark"]) for batch in query.recentProgress for op in batch["stateOperators"])


def cells(events: DataFrame, t_r: int, t_c: int) -> DataFrame:
    """ti, tj, off: the tile and offset each event counts in; rows are users, columns hours of the day."""
    i, j = F.col("user_id"), F.hour("ts").cast("bigint")
    off = F.expr(f"(hour(ts) % {t_c}) * {t_r} + user_id % {t_r}").cast("int")
    return events.select(F.call_function("div", i, F.lit(t_r).cast("bigint")).alias("ti"), F.call_function("div", j, F.lit(t_c).cast("bigint")).alias("tj"), off.alias("off"))


class TileCounts(StatefulProcessor):
    """State: one dense block of counts a tile."""

    def __init__(self, size: int):
        self.size = size

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.block = handle.getValueState("block", "blk array<bigint>")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:  # noqa: ANN001, N802, N803
        block = np.array(self.block.get()[0], np.int64) if self.block.exists() else np.zeros(self.size, np.int64)
        for part in rows:
            block += np.bincount(part["off"], minlength=self.size)
        self.block.update((block.tolist(),))
        yield pd.DataFrame({"ti": [key[0]], "tj": [key[1]], "blk": [block.tolist()]})

    def close(self) -> None:
        pass


def running_tiles(events: DataFrame, t_r: int, t_c: int) -> DataFrame:
    """Tiles with all counts so far, each time one changes (needs the RocksDB state store)."""
    return (
        cells(events, t_r, t_c)
        .groupBy("ti", "tj")
        .transformWithStateInPandas(TileCounts(t_r * t_c), outputStructType="ti bigint, tj bigint, blk array<bigint>", outputMode="Update", timeMode="None")
    )


def running_tiles_with_state(events: DataFrame, t_r: int, t_c: int) -> DataFrame:
    """The same over the older state interface."""
    size = t_r * t_c

    def update(key, parts, state):  # noqa: ANN001, ANN202
        block = np.array(state.get[0], np.int64) if state.exists else np.zeros(size, np.int64)
        for part in parts:
            block += np.bincount(part["off"], minlength=size)
        state.update((block.tolist(),))
        yield pd.DataFrame({"ti": [key[0]], "tj": [key[1]], "blk": [block.tolist()]})

    kind = "ti bigint, tj bigint, blk array<bigint>"
    return cells(events, t_r, t_c).groupBy("ti", "tj").applyInPandasWithState(update, kind, "blk array<bigint>", "update", "NoTimeout")


def grow_gram(gram: DataFrame, old: DataFrame, delta: DataFrame, dims: tuple[int, int], **options) -> DataFrame:
    """Gram matrix AᵀA after A grows by delta (m rows, n columns): three products and one sum."""
    m, n = dims
    parts = [gram.select("i", "j", F.col("v").cast("double").alias("v"))]
    for x, y in ((delta, old), (old, delta), (delta, delta)):
        parts.append(gemm(x, y, (n, m, n), trans_a=True, **options))
    total = parts[0]
    for p in parts[1:]:
        total = total.unionByName(p)
    return total.groupBy("i", "j").agg(F.sum("v").alias("v")).where("v <> 0")


def write_versions(batch: DataFrame, batch_id: int, path: str) -> None:
    """Sink for foreachBatch: a batch that runs again replaces its own folder and nothing else."""
    batch.withColumn("batch_id", F.lit(batch_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch_id").parquet(path)


def latest_versions(versions: DataFrame) -> DataFrame:
    """The tile of the last batch that wrote it."""
    newest = versions.groupBy("ti", "tj").agg(F.max_by("blk", "batch_id").alias("blk"))
    return newest
