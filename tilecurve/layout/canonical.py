"""Row- and column-major offsets, tile and offset parts of an index, orientation changes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def lit(x: int | Column) -> Column:
    return x if isinstance(x, Column) else F.lit(x).cast("bigint")


def div(a: Column, b: int | Column) -> Column:
    """Whole division, as BIGINT."""
    return F.call_function("div", a.cast("bigint"), lit(b))


def row_offset(i: Column, j: Column, m: int, n: int) -> Column:
    return i.cast("bigint") * n + j


def col_offset(i: Column, j: Column, m: int, n: int) -> Column:
    return j.cast("bigint") * m + i


def canonical_coords(pos: Column, m: int, n: int, order: str) -> Column:
    """struct(i, j) of a position in `row` or `col` order."""
    if order == "row":
        return F.struct(div(pos, n).alias("i"), F.pmod(pos, lit(n)).alias("j"))
    return F.struct(F.pmod(pos, lit(m)).alias("i"), div(pos, m).alias("j"))


def split_index(i: Column, t: int) -> tuple[Column, Column]:
    """(tile, offset in the tile)."""
    return div(i, t), F.pmod(i.cast("bigint"), lit(t))


def orient(i: Column, j: Column, d: int, swap: bool = False, flip_i: bool = False, flip_j: bool = False) -> tuple[Column, Column]:
    """Indices of a reflected or transposed layout on a grid of 2**d by 2**d."""
    top = (1 << d) - 1
    i, j = (top - i if flip_i else i), (top - j if flip_j else j)
    return (j, i) if swap else (i, j)
