"""Products without recursion: joined elements, joined tiles, and numpy on the driver for small checks."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.multiply.gemm import gemm

LOCAL_CELLS = 1 << 22


def direct_elements(a: DataFrame, b: DataFrame) -> DataFrame:
    x = a.select("i", F.col("j").alias("k"), F.col("v").alias("va"))
    y = b.select(F.col("i").alias("k"), "j", F.col("v").alias("vb"))
    return x.join(y, "k").groupBy("i", "j").agg(F.sum(F.col("va") * F.col("vb")).alias("v")).where("v <> 0")


def direct_tiles(a: DataFrame, b: DataFrame, dims: tuple[int, int, int], tile: int | tuple[int, int] | None = None) -> DataFrame:
    """A one-level block product in column order."""
    return gemm(a, b, dims, algorithm="std8", layout="col", levels=0, tile=tile)


def direct_local(a: DataFrame, b: DataFrame, dims: tuple[int, int, int]) -> np.ndarray:
    """Ground truth by numpy; refuses sizes that do not belong on a driver."""
    m, k, n = dims
    if max(m * k, k * n, m * n) > LOCAL_CELLS:
        raise ValueError("too large for the driver")
    out = []
    for df, shape in ((a, (m, k)), (b, (k, n))):
        x = np.zeros(shape)
        t = df.select("i", "j", "v").toArrow()
        np.add.at(x, (t["i"].to_numpy(), t["j"].to_numpy()), t["v"].to_numpy())
        out.append(x)
    return out[0] @ out[1]
