"""Wall times of products, as the experiments take them: conversion included, after a warm-up."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.io.sink import noop

SMALL = 500


def seconds(make: Callable[[], DataFrame]) -> float:
    began = time.perf_counter()
    noop(make())
    return time.perf_counter() - began


def timed(make: Callable[[], DataFrame], n: int, repeats: int = 3, small_repeats: int = 10, warm: bool = True) -> float:
    """Mean of `small_repeats` runs below SMALL, else the minimum of `repeats`."""
    if warm:
        seconds(make)
    if n < SMALL:
        return statistics.mean(seconds(make) for _ in range(small_repeats))
    return min(seconds(make) for _ in range(repeats))


def _on(rows: DataFrame, value: str, name: str, by: list[str]) -> DataFrame:
    return rows.groupBy(*by).agg(F.min(value).alias(name))


def ratio_to(rows: DataFrame, base: str, by: list[str] | None = None) -> DataFrame:
    """Adds ratio: seconds over those of algorithm `base` at the same workload and size."""
    by = by or ["workload", "n"]
    return rows.join(_on(rows.where(F.col("alg") == base), "seconds", "base_seconds", by), by).withColumn("ratio", F.col("seconds") / F.col("base_seconds")).drop("base_seconds")


def slowdown(rows: DataFrame, native: str = "direct") -> DataFrame:
    """n, best, native, slowdown: the fastest other algorithm over the native product."""
    other, base = _on(rows.where(F.col("alg") != native), "seconds", "best", ["n"]), _on(rows.where(F.col("alg") == native), "seconds", "native", ["n"])
    return other.join(base, "n").withColumn("slowdown", F.col("best") / F.col("native"))


def fluctuation(rows: DataFrame) -> DataFrame:
    """alg, layout, sizes, max_min, variation: of seconds / n**3 over sizes (largest over smallest, and the coefficient of variation)."""
    scaled = rows.withColumn("x", F.col("seconds") / F.pow(F.col("n").cast("double"), F.lit(3.0)))
    return scaled.groupBy("alg", "layout").agg(F.count("*").alias("sizes"), (F.max("x") / F.min("x")).alias("max_min"), (F.stddev_pop("x") / F.avg("x")).alias("variation"))


def part_of(rows: DataFrame, part: str, whole: str) -> DataFrame:
    """n, part_seconds, whole_seconds, share of the variants `part` and `whole`."""
    pick = lambda v, name: _on(rows.where(F.col("variant") == v), "seconds", name, ["n"])
    return pick(part, "part_seconds").join(pick(whole, "whole_seconds"), "n").withColumn("share", F.col("part_seconds") / F.col("whole_seconds"))


def shuffle_stages(df: DataFrame) -> int:
    """Exchanges in the physical plan."""
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange ")


def stage_metrics(spark: SparkSession, make: Callable[[], DataFrame]) -> list[dict]:
    """stage, tasks, rows_read, rows_written, bytes_written (into exchanges) of every stage that make's result runs."""
    context = spark.sparkContext
    store, none = context._jsc.sc().statusStore(), context._gateway.new_array(context._jvm.double, 0)

    def stages() -> list:
        listed = store.stageList(None, False, False, none, None)
        return [listed.apply(k) for k in range(listed.size())]

    before = max((x.stageId() for x in stages()), default=-1)
    noop(make())
    context._jsc.sc().listenerBus().waitUntilEmpty()
    fresh = [x for x in stages() if x.stageId() > before and x.numCompleteTasks()]
    return [
        {"stage": x.stageId(), "tasks": x.numCompleteTasks(), "rows_read": x.shuffleReadRecords(), "rows_written": x.shuffleWriteRecords(), "bytes_written": x.shuffleWriteBytes()}
        for x in sorted(fresh, key=lambda x: x.stageId())
    ]
