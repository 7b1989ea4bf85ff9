"""Two ways to halve odd sizes without padding, on element relations with a path column.

`peel` takes the last row or column off at every level and repairs the result with a column
times a row, a matrix times a column and a row times a matrix.  `overlap` lets the two halves
share an index: the shared row or column of the result is dropped from one half, and the shared
inner index is zeroed in one copy of the left operand.  Both recurse with fast15 until all sizes
are at most `truncate`; all nodes of a level have one size, which the driver knows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.multiply.recipes import FAST15, table

TRUNCATE = 64


def _start(elem: DataFrame) -> DataFrame:
    zero = F.lit(0).cast("bigint").alias("path")
    return elem.select(zero, F.col("i").cast("bigint").alias("i"), F.col("j").cast("bigint").alias("j"), F.col("v").cast("double").alias("v"))


def _total(df: DataFrame) -> DataFrame:
    return df.groupBy("path", "i", "j").agg(F.sum("v").alias("v"))


def _down(df: DataFrame, side: str, rows: int, cols: int) -> DataFrame:
    """Even-sized nodes to the operands of their products."""
    coefs = F.broadcast(table(df.sparkSession, FAST15.side(side)))
    quadrant = (F.when(F.col("i") >= rows, 2).otherwise(0) + F.when(F.col("j") >= cols, 1).otherwise(0)).cast("bigint")
    met = df.withColumn("q", quadrant).join(coefs, "q")
    return _total(met.select((F.col("path") * 7 + F.col("p")).alias("path"), F.expr(f"i % {rows}").alias("i"), F.expr(f"j % {cols}").alias("j"), (F.col("coef") * F.col("v")).alias("v")))


def _back(df: DataFrame, rows: int, cols: int) -> DataFrame:
    """Products to quadrants; not yet summed."""
    coefs = F.broadcast(table(df.sparkSession, FAST15.side("out")))
    met = df.withColumn("p", F.expr("path % 7")).join(coefs, "p")
    i = F.col("i") + F.expr("q div 2") * rows
    j = F.col("j") + F.expr("q % 2") * cols
    return met.select(F.expr("path div 7").alias("path"), i.alias("i"), j.alias("j"), (F.col("coef") * F.col("v")).alias("v"))


def _leaves(a: DataFrame, b: DataFrame, m: int, k: int, n: int) -> DataFrame:
    """Dense products of the small nodes, one node a group."""

    def dense(t: pa.Table, shape: tuple[int, int]) -> np.ndarray:
        x = np.zeros(shape)
        x[t["i"].to_numpy(), t["j"].to_numpy()] = t["v"].to_numpy()
        return x

    def run(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        c = dense(left, (m, k)) @ dense(right, (k, n)) if left.num_rows and right.num_rows else np.zeros((0, 0))
        i, j = np.nonzero(c)
        return pa.table({"path": pa.array(np.full(len(i), key[0].as_py())), "i": pa.array(i), "j": pa.array(j), "v": pa.array(c[i, j])})

    return a.groupBy("path").cogroup(b.groupBy("path")).applyInArrow(run, "path bigint, i bigint, j bigint, v double")


def _product(a: DataFrame, b: DataFrame) -> DataFrame:
    """Joined elements of thin operands."""
    x = a.select("path", "i", F.col("j").alias("k"), F.col("v").alias("va"))
    y = b.select("path", F.col("i").alias("k"), "j", F.col("v").alias("vb"))
    return x.join(y, ["path", "k"]).select("path", "i", "j", (F.col("va") * F.col("vb")).alias("v"))


def _peel(a: DataFrame, b: DataFrame, m: int, k: int, n: int, truncate: int) -> DataFrame:
    if max(m, k, n) <= truncate or min(m, k, n) < 2:
        return _leaves(a, b, m, k, n)
    h, g, w = m // 2, k // 2, n // 2
    core_a, core_b = a.where(f"i < {2 * h} AND j < {2 * g}"), b.where(f"i < {2 * g} AND j < {2 * w}")
    out = _back(_peel(_down(core_a, "left", h, g), _down(core_b, "right", g, w), h, g, w, truncate), h, w)
    if k % 2:  # last column of A times last row of B
        out = out.unionByName(_product(a.where(f"j = {k - 1} AND i < {2 * h}"), b.where(f"i = {k - 1} AND j < {2 * w}")))
    if n % 2:  # last column of the result
        out = out.unionByName(_product(a, b.where(f"j = {n - 1}")))
    if m % 2:  # last row, without the corner a second time
        out = out.unionByName(_product(a.where(f"i = {m - 1}"), b.where(f"j < {2 * w}")))
    return _total(out)


def peel_multiply(a: DataFrame, b: DataFrame, dims: tuple[int, int, int], truncate: int = TRUNCATE, static: bool = False) -> DataFrame:
    """static: what does not divide by the last level's power of two goes at once, with one repair."""
    m, k, n = dims
    a, b = _start(a), _start(b)
    if not static:
        return _peel(a, b, m, k, n, truncate).select("i", "j", "v").where("v <> 0")
    step = 1
    while max(m, k, n) // step > truncate and min(m, k, n) // (2 * step) >= 1:
        step *= 2
    h, g, w = (x // step * step for x in dims)
    out = _peel(a.where(f"i < {h} AND j < {g}"), b.where(f"i < {g} AND j < {w}"), h, g, w, truncate)
    out = out.unionByName(_product(a.where(f"j >= {g} AND i < {h}"), b.where(f"i >= {g} AND j < {w}")))
    out = out.unionByName(_product(a, b.where(f"j >= {w}")))
    out = out.unionByName(_product(a.where(f"i >= {h}"), b.where(f"j < {w}")))
    return _total(out).select("i", "j", "v").where("v <> 0")


def _shared(df: DataFrame, axis: str, size: int, zero_second: bool = False) -> DataFrame:
    """Indices 0..size-1 to two halves of ceil(size / 2) that share the middle one if size is odd."""
    h = (size + 1) // 2
    first = F.when(F.col(axis) < h, F.col(axis))
    second = F.when(F.col(axis) >= (h if zero_second else size - h), F.col(axis) - (size - h) + h)
    return df.withColumn(axis, F.explode(F.array_compact(F.array(first, second))))


def _overlap(a: DataFrame, b: DataFrame, m: int, k: int, n: int, truncate: int) -> DataFrame:
    if max(m, k, n) <= truncate or min(m, k, n) < 2:
        return _leaves(a, b, m, k, n)
    h, g, w = (m + 1) // 2, (k + 1) // 2, (n + 1) // 2
    wide_a = _shared(_shared(a, "i", m), "j", k, zero_second=True)
    wide_b = _shared(_shared(b, "i", k), "j", n)
    inner = _overlap(_down(wide_a, "left", h, g), _down(wide_b, "right", g, w), h, g, w, truncate)
    out = _total(_back(inner, h, w))
    # indices of the second half move back; the copy of a shared one is dropped
    for axis, size, half in (("i", m, h), ("j", n, w)):
        if size % 2:
            out = out.where(F.col(axis) != half).withColumn(axis, F.when(F.col(axis) > half, F.col(axis) - 1).otherwise(F.col(axis)))
    return out


def overlap_multiply(a: DataFrame, b: DataFrame, dims: tuple[int, int, int], truncate: int = TRUNCATE) -> DataFrame:
    return _overlap(_start(a), _start(b), *dims, truncate).select("i", "j", "v").where("v <> 0")
