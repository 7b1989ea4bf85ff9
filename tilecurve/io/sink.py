"""Sinks: tiles in curve order, bucketed tiles, elements, row vectors, and runs that only take time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.io.source import SIDECAR
from tilecurve.layout.curves import align_key
from tilecurve.layout.tiling import TiledMatrix
from tilecurve.multiply.blocks import gather_blocks


def write_tiles(t: TiledMatrix, path: str, level: int = 1, parts: int | None = None) -> None:
    """Folders by quadrant prefix of `level` levels, sorted by position: no file holds two quadrants."""
    spark, meta = t.tiles.sparkSession, t.meta
    level = min(level, meta.d)
    prefix = F.shiftright("s", 2 * (meta.d - level)).cast("int")
    spread = t.tiles.withColumn("prefix", prefix)
    spread = spread.repartitionByRange(parts, "prefix", "s") if parts else spread.repartitionByRange("prefix", "s")
    spread.sortWithinPartitions("prefix", "s").write.mode("overwrite").partitionBy("prefix").parquet(f"{path}/tiles")
    spark.createDataFrame([(meta.to_json(),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/{SIDECAR}")


def save_suffix(t: TiledMatrix, name: str, r: int, buckets: int) -> None:
    """A table bucketed by the alignment key of quadrants of 2**r tiles: later additions need no exchange."""
    key = align_key(F.col("ti"), F.col("tj"), t.meta.d, r, t.meta.layout)
    t.tiles.withColumn("suffix", key).write.mode("overwrite").bucketBy(buckets, "suffix").sortBy("suffix").saveAsTable(name)


def write_elements(elem: DataFrame, path: str, fmt: str = "parquet", **options) -> None:
    elem.write.mode("overwrite").options(**options).format(fmt).save(path)


def to_rowvec(elem: DataFrame, n: int) -> DataFrame:
    """i, vec: dense rows of n values."""
    cells = elem.select("i", F.col("j").alias("off"), "v")
    return gather_blocks(cells, ["i"], n).select("i", F.col("blk").alias("vec"))


def write_rowvec(elem: DataFrame, n: int, path: str) -> None:
    to_rowvec(elem, n).write.mode("overwrite").parquet(path)


def noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()
