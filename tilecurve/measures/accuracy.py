"""Agreement of products: cell by cell, on a random vector, and how the error grows with the levels."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.multiply.gemm import gemm
from tilecurve.multiply.recipes import RECIPES


def compare(c: DataFrame, reference: DataFrame, tolerance: float = 0.0) -> DataFrame:
    """max_abs, rel_frobenius, n_diff over the full outer join of the cells; missing cells are zero."""
    met = c.select("i", "j", "v").join(reference.select("i", "j", F.col("v").alias("w")), ["i", "j"], "full_outer")
    gap = F.abs(F.coalesce("v", F.lit(0.0)) - F.coalesce("w", F.lit(0.0)))
    size = F.sqrt(F.sum(F.coalesce("w", F.lit(0.0)) * F.coalesce("w", F.lit(0.0))))
    return met.agg(
        F.coalesce(F.max(gap), F.lit(0.0)).alias("max_abs"),
        F.coalesce(F.sqrt(F.sum(gap * gap)) / F.nullif(size, F.lit(0.0)), F.lit(0.0)).alias("rel_frobenius"),
        F.count_if(gap > tolerance).alias("n_diff"),
    )


def _times(a: DataFrame, x: DataFrame, name: str) -> DataFrame:
    return a.join(x, "j").groupBy("i").agg(F.sum(F.col("v") * F.col("x")).alias(name))


def random_vector_check(a: DataFrame, b: DataFrame, c: DataFrame, x: DataFrame) -> DataFrame:
    """i, C x, A (B x): three matrix-vector joins.  x: j, x."""
    bx = _times(b, x, "x").withColumnRenamed("i", "j")
    return _times(c, x, "lhs").join(_times(a, bx, "rhs"), "i", "full_outer").select("i", F.coalesce("lhs", F.lit(0.0)).alias("lhs"), F.coalesce("rhs", F.lit(0.0)).alias("rhs"))


def error_growth(elem: DataFrame, dims: tuple[int, int, int], tile: int | tuple[int, int], levels: Iterable[int]) -> DataFrame:
    """alg, levels, rel_err of the Gram matrix of elem's columns against the plain block product."""
    plain, out = gemm(elem, elem, dims, algorithm="std8", tile=tile, levels=0, trans_a=True), None
    for alg in RECIPES:
        for level in levels:
            found = compare(gemm(elem, elem, dims, algorithm=alg, tile=tile, levels=level, engine="suffix", trans_a=True), plain)
            one = found.select(F.lit(alg).alias("alg"), F.lit(level).cast("bigint").alias("levels"), F.col("rel_frobenius").alias("rel_err"))
            out = one if out is None else out.unionByName(one)
    return out
