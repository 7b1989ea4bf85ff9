"""Products of tiles at the end of the recursion.

Left rows are (path, ti, tk, blk), right rows (path, tk, tj, blk); the result has one summed
block a (path, ti, tj).  No kernel keeps more than one product block a tile pair: sums are
formed inside the task that makes the products.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from tilecurve.multiply.blocks import ROWS_A_BATCH, array_column, block_views, gather_blocks, sum_blocks

OUT_BYTES, IN_BYTES = 32 << 20, 256 << 20
KERNELS = ("blas", "loops", "elements", "udtf")


def multiply_tiles(a: np.ndarray, b: np.ndarray, t_r: int, t_k: int, t_c: int) -> np.ndarray:
    """Product of two column-major blocks, column-major."""
    return (a.reshape(t_k, t_r).T @ b.reshape(t_c, t_k).T).T.ravel()


def cuboid(grid: int, shape: tuple[int, int, int], out_bytes: int = OUT_BYTES, in_bytes: int = IN_BYTES) -> tuple[int, int]:
    """(result tiles a side, inner tiles) of a task's part of a product of grid by grid by grid tiles.

    The sums of a part take out_bytes at most and its operands in_bytes; a small grid is cut in
    eight a side all the same, so that it is spread.
    """
    t_r, t_k, t_c = shape
    side = max(1, min(int((out_bytes / (8 * t_r * t_c)) ** 0.5), max(4, -(-grid // 8))))
    return side, max(1, min(grid, in_bytes // (8 * side * t_k * (t_r + t_c))))


def _cuboids(left: DataFrame, right: DataFrame, shape: tuple[int, int, int], grid: int, part: tuple[int, int] | None, upper: bool = False) -> DataFrame:
    """Products by parts of side * side * inner tiles.

    A part's tiles arrive in the order of the inner index and are used up as they come: a task
    holds the sums of one part and the tiles of one inner index.  Each operand is sent once for
    each of the grid / side bands of the other; where the inner index is cut too, the partial
    sums meet in a second exchange.
    """
    t_r, t_k, t_c = shape
    side, inner = part or cuboid(grid, shape)
    bands = -(-grid // side)
    every = F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(bands - 1).cast("bigint")))
    div = lambda c, n: F.expr(f"{c} div {n}")
    l = left.select("path", div("ti", side).alias("gi"), every.alias("gj"), div("tk", inner).alias("gk"), "tk", F.lit(1).alias("of"), F.expr(f"ti % {side}").alias("at"), "blk")
    r = right.select("path", every.alias("gi"), div("tj", side).alias("gj"), div("tk", inner).alias("gk"), "tk", F.lit(0).alias("of"), F.expr(f"tj % {side}").alias("at"), "blk")
    keys = ["path", "gi", "gj", "gk"]
    both = l.unionByName(r)
    spread = (both.where("gi <= gj") if upper else both).repartition(*keys).sortWithinPartitions(*keys, "tk", "of")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums, touched, key, tk = np.zeros((0, 0)), np.zeros((side, side), bool), None, None
        held: tuple[list, list] = ([], [])  # (place, block) of the right and the left tiles of one inner index

        def multiply() -> None:
            if held[0] and held[1]:
                rows, columns = (np.array([at for at, _ in held[k]]) for k in (1, 0))
                x = np.concatenate([b.reshape(t_k, t_r).T for _, b in held[1]])
                y = np.concatenate([b.reshape(t_c, t_k).T for _, b in held[0]], axis=1)
                i = (rows[:, None] * t_r + np.arange(t_r)).ravel()
                j = (columns[:, None] * t_c + np.arange(t_c)).ravel()
                if len(i) == len(j) == sums.shape[0] == sums.shape[1] and (np.diff(i) == 1).all() and (np.diff(j) == 1).all():
                    np.add(sums, x @ y, out=sums)
                else:
                    sums[np.ix_(i, j)] += x @ y
                touched[np.ix_(rows, columns)] = True
            held[0].clear()
            held[1].clear()

        def emit() -> Iterator[pa.RecordBatch]:
            found = np.argwhere(touched)
            for cut in range(0, len(found), ROWS_A_BATCH):
                some = found[cut : cut + ROWS_A_BATCH]
                blocks = [sums[i * t_r : (i + 1) * t_r, j * t_c : (j + 1) * t_c].T.ravel() for i, j in some]
                columns = [pa.array(np.full(len(some), key[0])), pa.array(key[1] * side + some[:, 0]), pa.array(key[2] * side + some[:, 1])]
                yield pa.RecordBatch.from_arrays([*columns, array_column(blocks)], ["path", "ti", "tj", "blk"])

        for batch in batches:
            where = np.column_stack([batch[c].to_numpy() for c in (*keys, "tk")])
            of, at, blocks = batch["of"].to_numpy(), batch["at"].to_numpy(), block_views(batch["blk"])
            for n in range(len(batch)):
                *now, k = where[n].tolist()
                if now != key or k != tk:
                    multiply()
                    tk = k
                if now != key:
                    yield from emit()
                    key, sums, touched = now, np.zeros((side * t_r, side * t_c)), np.zeros((side, side), bool)
                held[of[n]].append((int(at[n]), blocks[n]))
        multiply()
        yield from emit()

    partial = spread.mapInArrow(run, "path bigint, ti bigint, tj bigint, blk array<double>")
    return partial if inner >= grid else sum_blocks(partial, ["path", "ti", "tj"])


def _pairs(left: DataFrame, right: DataFrame) -> DataFrame:
    b = right.select("path", "tk", "tj", F.col("blk").alias("blk_b"))
    return left.join(b, ["path", "tk"]).select("path", "ti", "tj", F.col("blk").alias("blk_a"), "blk_b")


def _loops(left: DataFrame, right: DataFrame, shape: tuple[int, int, int]) -> DataFrame:
    """Array functions only; the inner product runs over four terms a step."""
    t_r, t_k, t_c = shape
    whole = t_k // 4 * 4

    def cell(p: F.Column) -> F.Column:
        i, j = F.pmod(p, F.lit(t_r)), F.call_function("div", p.cast("bigint"), F.lit(t_r).cast("bigint")).cast("int")
        a = lambda k: F.get("blk_a", i + k * t_r)
        b = lambda k: F.get("blk_b", j * t_k + k)
        four = lambda k: a(k) * b(k) + a(k + 1) * b(k + 1) + a(k + 2) * b(k + 2) + a(k + 3) * b(k + 3)
        rest = reduce(lambda x, y: x + y, [a(F.lit(k)) * b(F.lit(k)) for k in range(whole, t_k)], F.lit(0.0))
        if not whole:
            return rest
        return F.aggregate(F.sequence(F.lit(0), F.lit(whole - 4), F.lit(4)), rest, lambda acc, k: acc + four(k))

    block = F.transform(F.sequence(F.lit(0), F.lit(t_r * t_c - 1)), cell)
    return sum_blocks(_pairs(left, right).select("path", "ti", "tj", block.alias("blk")), ["path", "ti", "tj"], how="native")


def _elements(left: DataFrame, right: DataFrame, shape: tuple[int, int, int]) -> DataFrame:
    """Joins and sums of single elements."""
    t_r, t_k, t_c = shape
    at = lambda rows: F.call_function("div", F.col("off").cast("bigint"), F.lit(rows).cast("bigint"))
    a = left.select("path", "ti", "tk", F.posexplode("blk").alias("off", "va")).where("va <> 0").select("path", "ti", "tk", F.expr(f"off % {t_r}").alias("fi"), at(t_r).alias("fk"), "va")
    b = right.select("path", "tk", "tj", F.posexplode("blk").alias("off", "vb")).where("vb <> 0").select("path", "tk", "tj", F.expr(f"off % {t_k}").cast("bigint").alias("fk"), at(t_k).alias("fj"), "vb")
    cells = a.join(b, ["path", "tk", "fk"]).groupBy("path", "ti", "tj", "fi", "fj").agg(F.sum(F.col("va") * F.col("vb")).alias("v"))
    return gather_blocks(cells.withColumn("off", F.col("fj") * t_r + F.col("fi")), ["path", "ti", "tj"], t_r * t_c).drop("nnz")


def _udtf(left: DataFrame, right: DataFrame, shape: tuple[int, int, int]) -> DataFrame:
    """A table function that turns a pair of tiles into the elements of its product."""
    t_r, t_k, t_c = shape

    class TilePairs:
        def eval(self, a, b):  # noqa: ANN001, ANN202
            block = multiply_tiles(np.array(a), np.array(b), t_r, t_k, t_c)
            for off in np.flatnonzero(block):
                yield int(off), float(block[off])

    spark = left.sparkSession
    kind = StructType([StructField("off", LongType()), StructField("v", DoubleType())])
    spark.udtf.register("tile_pairs", F.udtf(TilePairs, returnType=kind))
    each = spark.sql("SELECT path, ti, tj, e.off, e.v FROM {pairs}, LATERAL tile_pairs(blk_a, blk_b) e", pairs=_pairs(left, right))
    return gather_blocks(each, ["path", "ti", "tj"], t_r * t_c).drop("nnz")


def leaf_products(left: DataFrame, right: DataFrame, shape: tuple[int, int, int], grid: int, leaf: str = "blas", part: tuple[int, int] | None = None, upper: bool = False) -> DataFrame:
    """shape: rows, inner size and columns of tiles; grid: tiles a side; part: result tiles a side and inner
    tiles a task (None: by memory); upper: parts below the diagonal are not formed (blas only)."""
    if leaf == "blas":
        return _cuboids(left, right, shape, grid, part, upper)
    return {"loops": _loops, "elements": _elements, "udtf": _udtf}[leaf](left, right, shape)
