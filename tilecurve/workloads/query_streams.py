"""Streams over the events files, run to their end, each equal to a batch query."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.durable import ensure_checkpoint_dir
from tilecurve.io import streaming

QUERIES: dict = {}
SQL: dict = {}


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str) -> DataFrame:
    """All versions that the stream wrote, with batch_id; batches that run twice overwrite themselves."""
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    path = f"{spark.conf.get('spark.checkpoint.dir', None) or spark.sparkContext.getCheckpointDir()}/stream-{uuid.uuid4().hex}"
    write = lambda batch, batch_id: streaming.write_versions(batch, batch_id, f"{path}/out")
    df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/out")


def last_batch(versions: DataFrame) -> DataFrame:
    newest = versions.agg(F.max("batch_id").alias("newest"))
    return versions.join(F.broadcast(newest), F.col("batch_id") == F.col("newest")).drop("newest", "batch_id")


def windowed(make: Callable[[DataFrame], DataFrame], key: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = last_batch(drained(make(events_stream(spark, sf_dir)), "complete"))
        return out.select(F.unix_seconds("w.start").alias("start"), key, "cnt")

    return run


QUERIES["stream_windowed_counts"] = windowed(streaming.tumbling, "event_type")
SQL["stream_windowed_counts"] = "SELECT CAST(floor(epoch(ts)) AS BIGINT) // 3600 * 3600 AS start, event_type, count(*) AS cnt FROM events GROUP BY 1, 2"
QUERIES["stream_sliding_counts"] = windowed(streaming.sliding, "event_type")
SQL["stream_sliding_counts"] = "SELECT CAST(floor(epoch(ts)) AS BIGINT) // 3600 * 3600 - k * 3600 AS start, event_type, count(*) AS cnt FROM events, range(6) x(k) GROUP BY 1, 2"
QUERIES["stream_sessions"] = windowed(streaming.sessions, "user_id")
SQL["stream_sessions"] = """SELECT CAST(floor(epoch(min(ts))) AS BIGINT) AS start, user_id, count(*) AS cnt FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (
 SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s"""


def stream_tile_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User by hour-of-day counts kept as state, one dense block a tile."""
    t_r, t_c = 8, 6
    tiles = streaming.latest_versions(drained(streaming.running_tiles_with_state(events_stream(spark, sf_dir), t_r, t_c), "update"))
    each = tiles.select("ti", "tj", F.posexplode("blk").alias("off", "cnt")).where("cnt > 0")
    return each.select((F.col("ti") * t_r + F.expr(f"off % {t_r}")).alias("user_id"), (F.col("tj") * t_c + F.expr(f"off div {t_r}")).alias("hour"), "cnt")


QUERIES["stream_tile_counts"] = stream_tile_counts
SQL["stream_tile_counts"] = "SELECT user_id, CAST(hour(ts) AS BIGINT) AS hour, count(*) AS cnt FROM events GROUP BY 1, 2"


def stream_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events read twice over and made unique again by id."""
    s = events_stream(spark, sf_dir)
    out = drained(streaming.without_repeats(s.unionByName(s)).select("event_id", "user_id"), "append")
    return out.groupBy("user_id").agg(F.count("*").alias("cnt"))


QUERIES["stream_distinct"] = stream_distinct
SQL["stream_distinct"] = "SELECT user_id, count(*) AS cnt FROM events GROUP BY 1"


def stream_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream and static table."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet")
    joined = streaming.with_customers(events_stream(spark, sf_dir), customers).select("event_id", "c_mktsegment")
    return drained(joined, "append").groupBy("c_mktsegment").agg(F.count("*").alias("cnt"))


QUERIES["stream_segments"] = stream_segments
SQL["stream_segments"] = "SELECT c_mktsegment, count(*) AS cnt FROM events JOIN customer ON c_custkey = user_id GROUP BY 1"


def stream_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream and stream: a user's click within an hour after a view (by the first two types in order)."""
    first, second = sorted(r["event_type"] for r in spark.read.parquet(f"{sf_dir}/events.parquet").select("event_type").distinct().collect())[:2]
    return drained(streaming.followed_by(events_stream(spark, sf_dir), first, second), "append").select("a", "b", "user_id")


QUERIES["stream_pairs"] = stream_pairs
SQL["stream_pairs"] = """WITH t AS (SELECT event_type AS ty, row_number() OVER (ORDER BY event_type) AS r FROM (SELECT DISTINCT event_type FROM events))
SELECT a.event_id AS a, b.event_id AS b, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR
WHERE a.event_type = (SELECT ty FROM t WHERE r = 1) AND b.event_type = (SELECT ty FROM t WHERE r = 2)"""


def incremental_gram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event-type co-occurrence over hours, grown by the second half of the events."""
    from tilecurve.multiply.gemm import gemm
    from tilecurve.workloads import sources as src
    from tilecurve.workloads.query_products import whole

    hours = "SELECT CAST(@hours(ts)@ AS BIGINT) AS i, user_id % 32 AS j, count(*) AS v FROM {events} WHERE event_id % 2 = X GROUP BY 1, 2"
    old, delta = (src.load(spark, sf_dir, hours.replace("X", str(k))) for k in range(2))
    first = gemm(old, old, (32, 744, 32), trans_a=True)
    return whole(streaming.grow_gram(first, old, delta, (744, 32)))


QUERIES["incremental_gram"] = incremental_gram
_H = "SELECT (CAST(floor(epoch(ts)) AS BIGINT) - 1704067200) // 3600 AS h, user_id % 32 AS u, count(*) AS v FROM events GROUP BY 1, 2"
SQL["incremental_gram"] = f"SELECT a.u AS i, b.u AS j, CAST(sum(a.v * b.v) AS BIGINT) AS v FROM ({_H}) a JOIN ({_H}) b USING (h) GROUP BY 1, 2"
