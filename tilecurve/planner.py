"""Choices made before a plan is built: partition counts, exactness, and joins of quadrants by table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.layout import curves
from tilecurve.layout.tiling import MatrixMeta
from tilecurve.multiply.gemm import Plan, exact
from tilecurve.multiply.recipes import RECIPES

BLOCK_BYTES = 128 << 20
TABLE_ROWS = 1 << 16


def shuffled_bytes(meta: MatrixMeta, algorithm: str, levels: int) -> int:
    """Bytes of one operand after `levels` recipe steps: products / 4 times more a level."""
    rows, cols = meta.padded
    return int(rows * cols * 8 * (RECIPES[algorithm].products / 4) ** levels)


def partitions(meta: MatrixMeta, algorithm: str, levels: int, block_bytes: int = BLOCK_BYTES) -> int:
    """Shuffle partitions that keep a task's share near block_bytes."""
    return max(1, -(-shuffled_bytes(meta, algorithm, levels) // block_bytes))


def group_tiles(levels: int, tile_bytes: int, memory_bytes: int) -> bool:
    """Whether the suffix engine's group of 4**levels tiles (and its products) fits a task."""
    return 2 * 7**levels * tile_bytes <= memory_bytes


def check_exact(max_a: float, max_b: float, plan: Plan, k: int) -> None:
    """Raise where whole numbers could lose digits in DOUBLE blocks."""
    if not exact(max_a, max_b, k, plan.levels):
        raise ArithmeticError("sums may pass 2**53: use fewer levels or the element kernel on DECIMAL values")


def hilbert_align_table(spark: SparkSession, r: int) -> DataFrame:
    """state, s_local, canonical: for each orientation of a quadrant of 2**r tiles a side, the place its
    local positions have in the first orientation.  4 * 4**r rows; larger quadrants use align_key."""
    if 4 << (2 * r) > TABLE_ROWS:
        raise ValueError("table too large: use curves.align_key")
    cells = spark.range(1 << (2 * r)).select(F.expr(f"id div {1 << r}").alias("i"), F.expr(f"id % {1 << r}").alias("j"))
    canonical = curves.walk(F.col("i"), F.col("j"), r, "hilbert")[0]
    out = None
    for state in range(4):
        s = F.lit(0).cast("bigint")
        packed = curves.pack_state(s, F.lit(state).cast("bigint"), 0)
        for b in range(r - 1, -1, -1):
            q = F.shiftleft(F.shiftright("i", b).bitwiseAND(F.lit(1).cast("bigint")), 1).bitwiseOR(F.shiftright("j", b).bitwiseAND(F.lit(1).cast("bigint")))
            packed = curves.descend(packed, q, r - 1 - b, "hilbert")
        one = cells.select(F.lit(state).cast("bigint").alias("state"), curves.unpack_state(packed, r)[0].alias("s_local"), canonical.alias("canonical"))
        out = one if out is None else out.unionByName(one)
    return out
