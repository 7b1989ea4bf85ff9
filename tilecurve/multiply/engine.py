"""Recursion as data: a `path` column holds the sub-product a row belongs to.

A tile at (ti, tj) of a grid of 2**d tiles a side spends one bit of each index a level.  Going
down, quadrants are combined to the operands of the recipe's products; coming back, products
are summed to the quadrants of the result.  Four engines do the same:

    flat    all levels in one exchange, through the Kronecker power of the coefficient table
    level   one exchange a level; the four quadrants stand in one row, sums are shared (staged)
    suffix  one exchange: tiles that ever meet share the low bits of their indices, so a task
            holds all of them and runs all levels in memory
    tree    nested plans, one a sub-product: the literal recursion, for two levels at most
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecurve.layout import curves
from tilecurve.multiply import leaf as leaves
from tilecurve.multiply.blocks import blocks_of, by_groups, sum_blocks
from tilecurve.multiply.recipes import RECIPES, Recipe, kronecker, staged, table

ENGINES = ("flat", "level", "suffix", "tree")


def _quadrants(levels: int, d: int) -> Column:
    """Quadrant digits (base 4) of the top `levels` bits of ti and tj."""
    return curves.interleave(F.shiftright("ti", d - levels), F.shiftright("tj", d - levels))


def _low(c: str, bits: int) -> Column:
    return F.col(c).bitwiseAND(F.lit((1 << bits) - 1).cast("bigint"))


def _up(q: Column, bits: int) -> tuple[Column, Column]:
    """(ti, tj) with quadrant digits q above the low bits that ti and tj hold."""
    i, j = curves.deinterleave(q)
    return F.shiftleft(i, bits).bitwiseOR(F.col("ti")), F.shiftleft(j, bits).bitwiseOR(F.col("tj"))


# ---------------------------------------------------------------- flat


def expand_flat(df: DataFrame, recipe: Recipe, side: str, levels: int, d: int) -> DataFrame:
    coefs = table(df.sparkSession, kronecker(recipe.name, side, levels))
    met = df.withColumn("q", _quadrants(levels, d)).join(F.broadcast(coefs), "q")
    path = F.col("path") * recipe.products**levels + F.col("p")
    rows = met.select(path.alias("path"), _low("ti", d - levels).alias("ti"), _low("tj", d - levels).alias("tj"), "coef", "blk")
    return rows.drop("coef") if recipe.name == "std8" else sum_blocks(rows, ["path", "ti", "tj"], "coef")


def contract_flat(df: DataFrame, recipe: Recipe, levels: int, d: int) -> DataFrame:
    coefs = table(df.sparkSession, kronecker(recipe.name, "out", levels))
    r = recipe.products**levels
    met = df.withColumn("p", F.expr(f"path % {r}")).join(F.broadcast(coefs), "p")
    ti, tj = _up(F.col("q"), d - levels)
    return sum_blocks(met.select(F.expr(f"path div {r}").alias("path"), ti.alias("ti"), tj.alias("tj"), "coef", "blk"), ["path", "ti", "tj"], "coef")


# ---------------------------------------------------------------- level


def _combine(parts: list[Column], recipe: Recipe, side: str) -> list[Column]:
    """Array expressions of what each product (or quadrant) gets from its parts."""
    add = lambda a, b, s: F.zip_with(a, b, lambda x, y: x + y if s > 0 else x - y)
    if shared := staged(recipe, side):
        made: dict = dict(enumerate(parts))
        for name, a, sign, b in shared[0]:
            made[name] = add(made[a], made[b], sign)
        return [made[k] for k in shared[1]]
    rows = recipe.out if side == "out" else getattr(recipe, side)
    out = []
    for row in rows:
        total = None
        for k, c in row.items():
            total = (parts[k] if c > 0 else F.transform(parts[k], lambda x: -x)) if total is None else add(total, parts[k], c)
        out.append(total)
    return out


def _gathered(df: DataFrame, keys: list[str], slot: Column, slots: int, size: int, more: list[Column]) -> DataFrame:
    """One row a key with the block of each slot (zeros where none is) in b0, b1, ..."""
    picked = [F.first(F.when(slot == k, F.col("blk")), ignorenulls=True).alias(f"b{k}") for k in range(slots)]
    rows = df.groupBy(*keys).agg(*picked, *more)
    for k in range(slots):
        rows = rows.withColumn(f"b{k}", F.coalesce(f"b{k}", F.array_repeat(F.lit(0.0), size)))
    return rows


def expand_level(df: DataFrame, recipe: Recipe, side: str, d: int, size: int, curve: str) -> DataFrame:
    """One level down.  Quadrants meet by the curve's alignment key."""
    slot = _quadrants(1, d)
    keyed = df.withColumn("key", curves.align_key(F.col("ti"), F.col("tj"), d, d - 1, curve)).withColumn("slot", slot)
    place = [F.min(_low("ti", d - 1)).alias("ti"), F.min(_low("tj", d - 1)).alias("tj")]
    rows = _gathered(keyed, ["path", "key"], F.col("slot"), 4, size, place)
    made = _combine([F.col(f"b{k}") for k in range(4)], recipe, side)
    each = F.explode(F.array(*[F.struct(F.lit(p).cast("bigint").alias("p"), m.alias("blk")) for p, m in enumerate(made)]))
    return rows.select("path", "ti", "tj", each.alias("x")).select((F.col("path") * recipe.products + F.col("x.p")).alias("path"), "ti", "tj", "x.blk")


def contract_level(df: DataFrame, recipe: Recipe, d: int, size: int) -> DataFrame:
    """One level up, to a grid of 2**d tiles a side."""
    r = recipe.products
    keyed = df.withColumn("slot", F.expr(f"path % {r}")).withColumn("path", F.expr(f"path div {r}"))
    rows = _gathered(keyed, ["path", "ti", "tj"], F.col("slot"), r, size, [])
    made = _combine([F.col(f"b{k}") for k in range(r)], recipe, "out")
    each = F.explode(F.array(*[F.struct(F.lit(q).cast("bigint").alias("q"), m.alias("blk")) for q, m in enumerate(made)]))
    out = rows.select("path", "ti", "tj", each.alias("x"))
    ti, tj = _up(F.col("x.q"), d - 1)
    return out.select("path", ti.alias("ti"), tj.alias("tj"), "x.blk")


# ---------------------------------------------------------------- suffix


def _combined(parts: list, recipe: Recipe, side: str) -> list:
    """The sums of _combine on numpy blocks; None is a zero block."""

    def add(a, b, sign):  # noqa: ANN001, ANN202
        if b is None:
            return a
        return (b if sign > 0 else -b) if a is None else (a + b if sign > 0 else a - b)

    if shared := staged(recipe, side):
        made: dict = dict(enumerate(parts))
        for name, a, sign, b in shared[0]:
            made[name] = add(made[a], made[b], sign)
        return [made[k] for k in shared[1]]
    rows = recipe.out if side == "out" else getattr(recipe, side)
    out = []
    for row in rows:
        total = None
        for k, c in row.items():
            total = add(total, parts[k], c)
        out.append(total)
    return out


def _down(parts: list, recipe: Recipe, side: str) -> list:
    """4**L blocks in quadrant order to products**L operands in path order."""
    if len(parts) == 1:
        return parts
    n = len(parts) // 4
    quads = [parts[q * n : (q + 1) * n] for q in range(4)]
    across = [_combined([quads[q][k] for q in range(4)], recipe, side) for k in range(n)]
    return [x for p in range(recipe.products) for x in _down([across[k][p] for k in range(n)], recipe, side)]


def _back(parts: list, recipe: Recipe) -> list:
    """products**L blocks in path order to 4**L quadrant blocks."""
    if len(parts) == 1:
        return parts
    n = len(parts) // recipe.products
    solved = [_back(parts[p * n : (p + 1) * n], recipe) for p in range(recipe.products)]
    across = [_combined([solved[p][k] for p in range(recipe.products)], recipe, "out") for k in range(len(solved[0]))]
    return [across[k][q] for q in range(4) for k in range(len(across))]


def _slots(t: pa.Table, column: str, n: int) -> list:
    out: list = [None] * n
    for k, b in zip(t[column].to_pylist(), blocks_of(t["blk"]), strict=True):
        out[k] = b
    return out


SCHEMA = "path bigint, ti bigint, tj bigint, blk array<double>"


def expand_suffix(df: DataFrame, recipe: Recipe, side: str, levels: int, d: int) -> DataFrame:
    r = recipe.products**levels

    def visit(key: tuple, t: pa.Table) -> Iterator[tuple]:
        path, ti, tj = key
        for p, b in enumerate(_down(_slots(t, "q", 4**levels), recipe, side)):
            if b is not None:
                yield path * r + p, ti, tj, b

    rows = df.select("path", _low("ti", d - levels).alias("ti"), _low("tj", d - levels).alias("tj"), _quadrants(levels, d).alias("q"), "blk")
    return by_groups(rows, ["path", "ti", "tj"], visit, ["path", "ti", "tj", "blk"], SCHEMA)


def contract_suffix(df: DataFrame, recipe: Recipe, levels: int, d: int) -> DataFrame:
    r = recipe.products**levels
    up = [(sum(((q >> (2 * b + 1)) & 1) << b for b in range(levels)), sum(((q >> (2 * b)) & 1) << b for b in range(levels))) for q in range(4**levels)]

    def visit(key: tuple, t: pa.Table) -> Iterator[tuple]:
        path, ti, tj = key
        for q, b in enumerate(_back(_slots(t, "p", r), recipe)):
            if b is not None:
                yield path, up[q][0] << (d - levels) | ti, up[q][1] << (d - levels) | tj, b

    rows = df.select(F.expr(f"path div {r}").alias("path"), "ti", "tj", F.expr(f"path % {r}").alias("p"), "blk")
    return by_groups(rows, ["path", "ti", "tj"], visit, ["path", "ti", "tj", "blk"], SCHEMA)


# ---------------------------------------------------------------- tree


def _quadrant(df: DataFrame, q: int, d: int) -> DataFrame:
    return df.where(_quadrants(1, d) == q).select("path", _low("ti", d - 1).alias("ti"), _low("tj", d - 1).alias("tj"), "blk")


def _signed(parts: list[tuple[int, DataFrame]]) -> DataFrame:
    if len(parts) == 1 and parts[0][0] == 1:
        return parts[0][1]
    rows = None
    for c, df in parts:
        one = df.withColumn("coef", F.lit(c))
        rows = one if rows is None else rows.unionByName(one)
    return sum_blocks(rows, ["path", "ti", "tj"], "coef", how="native")


def multiply_tree(a: DataFrame, b: DataFrame, recipe: Recipe, levels: int, d: int, shape: tuple[int, int, int], leaf: str = "blas") -> DataFrame:
    if levels > 2:
        raise ValueError("tree plans grow with products ** levels; two levels at most")
    if levels == 0:
        return leaves.leaf_products(a.withColumnRenamed("tj", "tk"), b.withColumnRenamed("ti", "tk"), shape, 1 << d, leaf)
    qa, qb = [_quadrant(a, q, d) for q in range(4)], [_quadrant(b, q, d) for q in range(4)]
    done = []
    for p in range(recipe.products):
        left = _signed([(c, qa[q]) for q, c in recipe.left[p].items()])
        right = _signed([(c, qb[q]) for q, c in recipe.right[p].items()])
        done.append(multiply_tree(left, right, recipe, levels - 1, d - 1, shape, leaf))
    out = None
    for q in range(4):
        total = _signed([(c, done[p]) for p, c in recipe.out[q].items()])
        ti, tj = _up(F.lit(q).cast("bigint"), d - 1)
        moved = total.select("path", ti.alias("ti"), tj.alias("tj"), "blk")
        out = moved if out is None else out.unionByName(moved)
    return out


# ---------------------------------------------------------------- all


def multiply(a: DataFrame, b: DataFrame, algorithm: str, levels: int, d: int, shape: tuple[int, int, int], engine: str = "flat", leaf: str = "blas", curve: str = "z") -> DataFrame:
    """a: path, ti, tj, blk; b likewise.  Tiles of the product, by path.

    `levels` steps of the recipe, then an ordinary block product of what remains.
    """
    recipe = RECIPES[algorithm]
    t_r, t_k, t_c = shape
    if engine == "tree":
        return multiply_tree(a, b, recipe, levels, d, shape, leaf)
    if levels and engine == "level":
        for k in range(levels):
            a = expand_level(a, recipe, "left", d - k, t_r * t_k, curve)
            b = expand_level(b, recipe, "right", d - k, t_k * t_c, curve)
    elif levels:
        expand = {"flat": expand_flat, "suffix": expand_suffix}[engine]
        a, b = expand(a, recipe, "left", levels, d), expand(b, recipe, "right", levels, d)
    c = leaves.leaf_products(a.withColumnRenamed("tj", "tk"), b.withColumnRenamed("ti", "tk"), shape, 1 << (d - levels), leaf)
    if levels and engine == "level":
        for k in range(levels - 1, -1, -1):
            c = contract_level(c, recipe, d - k, t_r * t_c)
    elif levels:
        c = {"flat": contract_flat, "suffix": contract_suffix}[engine](c, recipe, levels, d)
    return c


def block_add(x: DataFrame, y: DataFrame, quadrant_x: int, quadrant_y: int, sign: int, d: int, curve: str) -> DataFrame:
    """x's quadrant plus or minus y's: tiles meet by the curve's alignment key (ti, tj as in x's quadrant)."""
    r = d - 1
    pick = lambda df, q: df.where(_quadrants(1, d) == q).withColumn("key", curves.align_key(F.col("ti"), F.col("tj"), d, r, curve))
    a = pick(x, quadrant_x).select("key", _low("ti", r).alias("ti"), _low("tj", r).alias("tj"), "blk")
    b = pick(y, quadrant_y).select("key", _low("ti", r).alias("ti_b"), _low("tj", r).alias("tj_b"), F.col("blk").alias("blk_b"))
    met = a.join(b, "key", "full_outer")
    zero = lambda c, o: F.coalesce(c, F.transform(o, lambda _: F.lit(0.0)))
    total = F.zip_with(zero(F.col("blk"), F.col("blk_b")), zero(F.col("blk_b"), F.col("blk")), lambda p, q: p + sign * q)
    return met.select(F.coalesce("ti", "ti_b").alias("ti"), F.coalesce("tj", "tj_b").alias("tj"), total.alias("blk"))
