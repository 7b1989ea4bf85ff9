"""Boxes and quadrants of a stored matrix as ranges of curve positions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.layout.curves import DIGIT, NEXT
from tilecurve.layout.tiling import MatrixMeta

MOST_RANGES = 64


def box_to_ranges(i0: int, i1: int, j0: int, j1: int, d: int, curve: str, most: int = MOST_RANGES) -> list[tuple[int, int]]:
    """Inclusive position ranges that cover the tiles i0..i1-1 by j0..j1-1.

    Quadrants are followed down the curve's automaton; whole ones become one range.  The
    smallest gaps are closed until at most `most` ranges are left, so the cover may hold more
    tiles than the box.  Row and column order walk their lines.
    """
    if curve in ("row", "col"):
        lines = range(i0, i1) if curve == "row" else range(j0, j1)
        lo, hi = (j0, j1) if curve == "row" else (i0, i1)
        found = [((x << d) + lo, (x << d) + hi - 1) for x in lines if lo < hi]
    else:
        found = []

        def visit(level: int, i: int, j: int, s: int, state: int) -> None:
            size = 1 << (d - level)
            if i >= i1 or j >= j1 or i + size <= i0 or j + size <= j0:
                return
            if i0 <= i and i + size <= i1 and j0 <= j and j + size <= j1:
                found.append((s << (2 * (d - level)), ((s + 1) << (2 * (d - level))) - 1))
                return
            half = size >> 1
            for q in sorted(range(4), key=DIGIT[curve][state].__getitem__):
                visit(level + 1, i + (q >> 1) * half, j + (q & 1) * half, s * 4 + DIGIT[curve][state][q], NEXT[curve][state][q])

        visit(0, 0, 0, 0, 0)
    out: list[tuple[int, int]] = []
    for lo, hi in sorted(found):
        if out and lo <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(hi, out[-1][1]))
        else:
            out.append((lo, hi))
    if len(out) > most:
        gaps = sorted(range(1, len(out)), key=lambda k: out[k - 1][1] - out[k][0])[: most - 1]
        cuts = [0, *sorted(gaps), len(out)]
        out = [(out[a][0], out[b - 1][1]) for a, b in zip(cuts, cuts[1:], strict=False)]
    return out


def in_ranges(ranges: list[tuple[int, int]], column: str = "s") -> F.Column:
    """A predicate that Parquet can prune by."""
    if not ranges:
        return F.lit(False)
    return reduce(lambda a, b: a | b, [F.col(column).between(lo, hi) for lo, hi in ranges])


def box_scan(tiles: DataFrame, meta: MatrixMeta, i0: int, i1: int, j0: int, j1: int) -> DataFrame:
    """Tiles that meet elements i0..i1-1 by j0..j1-1: ranges for the scan, then the exact test."""
    a, b = i0 // meta.t_r, -(-i1 // meta.t_r)
    c, e = j0 // meta.t_c, -(-j1 // meta.t_c)
    top = 1 << meta.d
    ranges = box_to_ranges(a, min(b, top), c, min(e, top), meta.d, meta.layout)
    return tiles.where(in_ranges(ranges)).where(F.col("ti").between(a, b - 1) & F.col("tj").between(c, e - 1))


def submatrix(tiles: DataFrame, meta: MatrixMeta, i0: int, i1: int, j0: int, j1: int) -> DataFrame:
    """Elements of a box."""
    from tilecurve.layout.tiling import TiledMatrix, from_tiles

    inside = from_tiles(TiledMatrix(box_scan(tiles, meta, i0, i1, j0, j1), meta))
    return inside.where((F.col("i") >= i0) & (F.col("i") < i1) & (F.col("j") >= j0) & (F.col("j") < j1))


def quadrant(tiles: DataFrame, meta: MatrixMeta, level: int, prefix: int) -> DataFrame:
    """Tiles whose position begins with `prefix` (base-4 digits of `level` levels): one range."""
    r = 2 * (meta.d - level)
    return tiles.where(F.col("s").between(prefix << r, ((prefix + 1) << r) - 1))


def band(tiles: DataFrame, lo: int, hi: int) -> DataFrame:
    """Tiles with lo <= ti - tj <= hi."""
    return tiles.where((F.col("ti") - F.col("tj")).between(lo, hi))


def band_elements(tiles: DataFrame, meta: MatrixMeta, lo: int, hi: int) -> DataFrame:
    """Elements with lo <= i - j <= hi (0, 0: the diagonal; 0, m: the lower triangle): first the tiles that reach the band, then the cells."""
    from tilecurve.layout.tiling import TiledMatrix, from_tiles

    least = F.col("ti") * meta.t_r - (F.col("tj") + 1) * meta.t_c + 1
    most = (F.col("ti") + 1) * meta.t_r - 1 - F.col("tj") * meta.t_c
    near = tiles.where((least <= hi) & (most >= lo))
    return from_tiles(TiledMatrix(near, meta)).where((F.col("i") - F.col("j")).between(lo, hi))


def overlaps(a: DataFrame, b: DataFrame, width: int) -> DataFrame:
    """a_id, b_id, lo, hi: what intervals (id, lo, hi; hi excluded) of a and b share.

    Intervals are cut at the multiples of `width` and meet there in an equi-join; a pair is kept at
    the cut that holds the first index it shares.  width: near the length of the shorter ones.
    """

    def cut(df: DataFrame, name: str) -> DataFrame:
        at = F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))
        return df.where("lo < hi").select(F.col("id").alias(f"{name}_id"), F.col("lo").alias(f"{name}_lo"), F.col("hi").alias(f"{name}_hi"), F.explode(at).alias("cut"))

    met = cut(a, "a").join(cut(b, "b"), "cut")
    lo, hi = F.greatest("a_lo", "b_lo"), F.least("a_hi", "b_hi")
    return met.where((lo < hi) & (F.floor(lo / width) == F.col("cut"))).select("a_id", "b_id", lo.alias("lo"), hi.alias("hi"))


def sparse_tiles(tiles: DataFrame) -> DataFrame:
    """ti, tj, cells: a map from offset to value of the entries that are not zero."""
    entries = F.filter(F.transform("blk", lambda v, i: F.struct(i.alias("off"), v.alias("v"))), lambda x: x["v"] != 0)
    return tiles.select("ti", "tj", F.map_from_entries(entries).alias("cells"))


def add_sparse(a: DataFrame, b: DataFrame, sign: int = 1) -> DataFrame:
    """Sums of sparse tiles; entries that cancel are left out."""
    none = F.create_map().cast("map<int,double>")
    met = a.join(b.withColumnRenamed("cells", "other"), ["ti", "tj"], "full_outer")
    total = F.map_zip_with(F.coalesce("cells", none), F.coalesce("other", none), lambda k, x, y: F.coalesce(x, F.lit(0.0)) + sign * F.coalesce(y, F.lit(0.0)))
    return met.select("ti", "tj", F.map_filter(total, lambda k, v: v != 0).alias("cells"))


def prune(tiles: DataFrame, eps: float = 0.0) -> DataFrame:
    """Tiles that hold an entry above eps in absolute value."""
    return tiles.where(F.exists("blk", lambda x: F.abs(x) > eps))


def zero_tiles(occupied: DataFrame, rows: int, cols: int) -> DataFrame:
    """ti, tj of a grid without an occupied tile (ti, tj; keys may repeat).

    The occupied tiles of a row of the grid meet in one list and the rest of the row is listed from it: what is
    exchanged are the occupied tiles, never the grid.
    """
    if not rows or not cols:
        return occupied.select("ti", "tj").limit(0)
    held = occupied.groupBy("ti").agg(F.collect_set("tj").alias("held"))
    every = occupied.sparkSession.range(rows).select(F.col("id").alias("ti")).join(held, "ti", "left")
    none = F.array().cast("array<bigint>")
    rest = F.array_except(F.sequence(F.lit(0).cast("bigint"), F.lit(cols - 1).cast("bigint")), F.coalesce("held", none))
    return every.select("ti", F.explode(rest).alias("tj"))


def occupancy(tiles: DataFrame, d: int) -> DataFrame:
    """level, prefix, nnz: the quadtree's roll-up, one row an occupied quadrant."""
    levels = F.explode(F.sequence(F.lit(0), F.lit(d))).alias("level")
    each = tiles.where("nnz > 0").select("s", "nnz", levels)
    prefix = F.call_function("shiftright", F.col("s"), (2 * (F.lit(d) - F.col("level"))).cast("int"))
    return each.groupBy("level", prefix.alias("prefix")).agg(F.sum("nnz").alias("nnz"))
