"""alpha * op(A) * op(B) + beta * C over element relations (i, j, v): conversion, recursion, conversion."""

from __future__ import annotations

from dataclasses import dataclass
from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilecurve.layout.tiling import T_MAX, T_MIN, MatrixMeta, TiledMatrix, ceil_div, choose_tiles, from_tiles, halves, pad_fixed, to_tiles
from tilecurve.multiply.bands import Best, RowSums, Visitor, band_products, recipe_product
from tilecurve.multiply.engine import multiply

#: recipe levels above the plain block product, unless asked for: each costs 7/4 in what is shuffled
LEVELS = 2
EXACT_LIMIT = float(1 << 53)


@dataclass(frozen=True)
class Plan:
    """How a product of m by k and k by n is cut: panels (a side a list of (start, length)), tiles, levels."""

    rows: list[tuple[int, int]]
    inner: list[tuple[int, int]]
    columns: list[tuple[int, int]]
    shape: tuple[int, int, int]
    d: int
    levels: int
    reason: str

    @property
    def padded_volume(self) -> int:
        t = self.shape
        return len(self.rows) * len(self.inner) * len(self.columns) * t[0] * t[1] * t[2] << 3 * self.d


def plan_product(m: int, k: int, n: int, tile: int | tuple[int, int] | None = None, levels: int | None = None, panels: bool = True) -> Plan:
    """tile: a size, a range, or None for the default range.

    levels: recipe steps (None: at most LEVELS); below them tiles meet in a plain block product.
    Long sides are halved while that leaves less padded work than padding the short ones.
    """
    dims = [max(1, x) for x in (m, k, n)]
    if isinstance(tile, int):
        d = max((pad_fixed(x, tile) // tile).bit_length() - 1 for x in dims)
        cut, parts, sizes, reason = d, [1, 1, 1], (tile, tile, tile), "fixed tile"
    else:
        t_min, t_max = tile or (T_MIN, T_MAX)

        def tried(parts: list[int]) -> tuple[int, int, tuple[int, ...], str]:
            d, sizes, reason = choose_tiles(tuple(ceil_div(x, p) for x, p in zip(dims, parts, strict=True)), t_min, t_max)
            volume = 1
            for t, p in zip(sizes, parts, strict=True):
                volume *= (t << d) * p
            return volume, d, sizes, reason

        now = [1, 1, 1]
        parts, best = now, tried(now)
        while panels:
            at = max(range(3), key=lambda x: dims[x] / now[x])
            if dims[at] / now[at] * t_min <= min(x / p for x, p in zip(dims, now, strict=True)) * t_max:
                break
            now = [p * 2 if x == at else p for x, p in enumerate(now)]
            if (found := tried(now))[0] < best[0]:
                parts, best = now, found
        _, cut, sizes, reason = best
        d = cut
    top = min(d, LEVELS if levels is None else levels)
    r, i, c = (halves(x, p) for x, p in zip(dims, parts, strict=True))
    return Plan(r, i, c, tuple(sizes), d, top, reason)


def _panel_column(index: str, cuts: list[tuple[int, int]]) -> tuple[F.Column, F.Column]:
    """(panel number, index inside the panel)."""
    starts = F.array(*[F.lit(s).cast("bigint") for s, _ in cuts])
    number = F.size(F.filter(starts, lambda s: s <= F.col(index))) - 1
    return number.cast("bigint"), (F.col(index) - F.get(starts, number)).cast("bigint")


def _operand(elem: DataFrame, first: list, second: list, meta: MatrixMeta, transpose: bool, addressing: str) -> DataFrame:
    """Tiles of all panels: p (row panel), q (column panel), ti, tj, blk."""
    if transpose:
        elem = elem.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")
    if len(first) == len(second) == 1:
        t = to_tiles(elem, meta, addressing=addressing).tiles
        zero = F.lit(0).cast("bigint")
        return t.select(zero.alias("p"), zero.alias("q"), "ti", "tj", "blk")
    (p, i), (q, j) = _panel_column("i", first), _panel_column("j", second)
    # panels lie side by side on one wide grid of tiles: one conversion for all
    rows, cols = meta.padded
    wide = elem.select((p * rows + i).alias("i"), (q * cols + j).alias("j"), "v")
    t = to_tiles(wide, MatrixMeta(rows * len(first), cols * len(second), meta.t_r, meta.t_c, meta.d + max(len(first), len(second)).bit_length(), "z"), addressing=addressing).tiles
    side = 1 << meta.d
    return t.select(F.expr(f"ti div {side}").alias("p"), F.expr(f"tj div {side}").alias("q"), F.expr(f"ti % {side}").alias("ti"), F.expr(f"tj % {side}").alias("tj"), "blk")


def gemm(
    a: DataFrame,
    b: DataFrame,
    dims: tuple[int, int, int],
    c: DataFrame | None = None,
    alpha: float = 1.0,
    beta: float = 0.0,
    trans_a: bool = False,
    trans_b: bool = False,
    algorithm: str = "fast15",
    layout: str = "z",
    tile: int | tuple[int, int] | None = None,
    levels: int | None = None,
    engine: str = "suffix",
    leaf: str = "blas",
    skip_zero: bool = False,
    addressing: str = "incremental",
) -> DataFrame:
    """Elements (i, j, v DOUBLE) of the result without zeros.  dims: m, k, n of op(A) op(B).

    a, b and c may repeat cells (they add up) and hold nulls (zeros).
    """
    m, k, n = dims
    if min(dims) == 0:
        product = a.sparkSession.createDataFrame([], "i bigint, j bigint, v double")
        return _with_c(product, c, alpha, beta)
    if skip_zero and algorithm == "std8" and leaf == "blas":
        inside = lambda x, rows, columns: x.where((F.col("i") < rows) & (F.col("j") < columns))
        a, b = (inside(a, k, m) if trans_a else inside(a, m, k)), (inside(b, n, k) if trans_b else inside(b, k, n))
        return _with_c(occupied_product(a, b, trans_a, trans_b), c, alpha, beta)
    plan = plan_product(m, k, n, tile, levels)
    if len(plan.rows) > 1 and len(plan.columns) > 1 == len(plan.inner) and (engine, leaf, skip_zero) == ("suffix", "blas", False):
        return _with_c(_panel_product(a, b, dims, trans_a, trans_b, algorithm, plan.levels), c, alpha, beta)
    t_r, t_k, t_c = plan.shape
    left = _operand(a, plan.rows, plan.inner, MatrixMeta(m, k, t_r, t_k, plan.d, layout), trans_a, addressing)
    right = _operand(b, plan.inner, plan.columns, MatrixMeta(k, n, t_k, t_c, plan.d, layout), trans_b, addressing)
    if skip_zero:
        left, right = (
            left.join(right.select(F.col("p").alias("q"), F.col("ti").alias("tj")).distinct(), ["q", "tj"], "left_semi"),
            right.join(left.select(F.col("q").alias("p"), F.col("tj").alias("ti")).distinct(), ["p", "ti"], "left_semi"),
        )
    rows, inner, columns = len(plan.rows), len(plan.inner), len(plan.columns)
    # path begins with the panels: every row panel meets every column panel, inner panels are summed at the end
    each = lambda count: F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(count - 1).cast("bigint")))
    path = lambda r, i, q: ((r * inner + i) * columns + q).alias("path")
    x = left.withColumn("o", each(columns)).select(path(F.col("p"), F.col("q"), F.col("o")), "ti", "tj", "blk")
    y = right.withColumn("o", each(rows)).select(path(F.col("o"), F.col("p"), F.col("q")), "ti", "tj", "blk")
    tiles = multiply(x, y, algorithm, plan.levels, plan.d, plan.shape, engine, leaf, layout)
    elements = _elements(tiles, plan, m, n)
    return _with_c(elements, c, alpha, beta)


def _panel_product(a: DataFrame, b: DataFrame, dims: tuple[int, int, int], trans_a: bool, trans_b: bool, algorithm: str, levels: int) -> DataFrame:
    """Row panels times column panels by a recipe, the levels taken inside a task.

    Were each panel sent to each panel of the other side, an operand would travel once for each of them.  Panels of a band
    travel together, and a task forms all products of two bands.
    """
    m, k, n = dims
    x, y = _as_rows(a, "j", "i") if trans_a else _as_rows(a), _as_rows(b) if trans_b else _as_rows(b, "j", "i")
    inside = lambda z, rows: z.where((F.col("i") < rows) & (F.col("k") < k))
    return band_products(inside(x, m), inside(y, n), partial(Visitor, product=partial(recipe_product, algorithm=algorithm, levels=levels)))


def _as_rows(x: DataFrame, row: str = "i", inner: str = "j") -> DataFrame:
    return x.select(F.col(row).alias("i"), F.col(inner).alias("k"), "v")


def occupied_product(a: DataFrame, b: DataFrame, trans_a: bool = False, trans_b: bool = False) -> DataFrame:
    """op(A) op(B) by `std8` with empty blocks skipped: each of its products is one block by one block, so that blocks
    whose partner holds nothing are sent nowhere.  Needs no shape."""
    return band_products(_as_rows(a, "j", "i") if trans_a else _as_rows(a), _as_rows(b) if trans_b else _as_rows(b, "j", "i"), Visitor)


def gram_elements(x: DataFrame, upper: bool = False, whole: bool = False) -> DataFrame:
    """Elements (i, j, v DOUBLE) of x times its transpose, without zeros; upper: i < j only; whole: v BIGINT, rounded.

    Parts below the diagonal are never formed, but read off those above it.
    """
    return band_products(_as_rows(x), None, lambda: Visitor(upper, whole), half=True)


def gram_sums(x: DataFrame) -> DataFrame:
    """i, others, total: for each row of x the other rows with a product that is not zero, and the sum of these products."""
    parts = band_products(_as_rows(x), None, RowSums, half=True)
    return parts.groupBy("i").agg(F.sum("others").alias("others"), F.sum("total").alias("total")).where("others > 0")


def gram_top(x: DataFrame, most: int) -> DataFrame:
    """i, j, v, rank: for each row of x the `most` other rows of the largest products, ties to smaller j.

    What leaves a task is `most` cells a row and band of columns in place of the band's width.  Parts below the diagonal
    are never formed: those above it also have the best of their columns.
    """
    found = band_products(_as_rows(x), None, lambda: Best(most), half=True)
    by = Window.partitionBy("i").orderBy(F.desc("v"), "j")
    return found.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= most)


def _elements(tiles: DataFrame, plan: Plan, m: int, n: int) -> DataFrame:
    t_r, _, t_c = plan.shape
    if len(plan.rows) == len(plan.inner) == len(plan.columns) == 1:
        meta = MatrixMeta(m, n, t_r, t_c, plan.d)
        return from_tiles(TiledMatrix(tiles.select("ti", "tj", "blk"), meta))
    inner, columns = len(plan.inner), len(plan.columns)
    starts = lambda cuts: F.array(*[F.lit(s).cast("bigint") for s, _ in cuts])
    sizes = lambda cuts: F.array(*[F.lit(x).cast("bigint") for _, x in cuts])
    r, q = F.expr(f"cast(path div {inner * columns} as int)"), F.expr(f"cast(path % {columns} as int)")
    each = tiles.select(r.alias("r"), q.alias("q"), "ti", "tj", F.posexplode("blk").alias("off", "v")).where("v <> 0")
    i = (F.col("ti") * t_r + F.expr(f"off % {t_r}")).cast("bigint")
    j = (F.col("tj") * t_c + F.expr(f"off div {t_r}")).cast("bigint")
    inside = each.select("r", "q", i.alias("i"), j.alias("j"), "v").where((F.col("i") < F.get(sizes(plan.rows), F.col("r"))) & (F.col("j") < F.get(sizes(plan.columns), F.col("q"))))
    placed = inside.select((F.col("i") + F.get(starts(plan.rows), F.col("r"))).alias("i"), (F.col("j") + F.get(starts(plan.columns), F.col("q"))).alias("j"), "v")
    if inner == 1:
        return placed
    return placed.groupBy("i", "j").agg(F.sum("v").alias("v")).where("v <> 0")


def _with_c(product: DataFrame, c: DataFrame | None, alpha: float, beta: float) -> DataFrame:
    scaled = product if alpha == 1.0 else product.select("i", "j", (F.col("v") * alpha).alias("v"))
    if c is None or beta == 0.0:
        return scaled.where("v <> 0")
    old = c.where("v IS NOT NULL").groupBy("i", "j").agg(F.sum("v").cast("double").alias("w"))
    both = scaled.join(old, ["i", "j"], "full_outer")
    return both.select("i", "j", (F.coalesce("v", F.lit(0.0)) + beta * F.coalesce("w", F.lit(0.0))).alias("v")).where("v <> 0")


def exact(max_a: float, max_b: float, k: int, levels: int, growth: float = 4.0) -> bool:
    """Whether whole-number products stay exact in DOUBLE: sums bounded by growth**levels times the plain ones."""
    return max_a * max_b * k * growth**levels < EXACT_LIMIT


def chain_order(dims: list[int]) -> list[tuple[int, int, int]]:
    """Cheapest order of a chain of products: (first, split, last) triples, innermost first."""
    n = len(dims) - 1
    cost = {(i, i): (0, -1) for i in range(n)}
    for width in range(1, n):
        for i in range(n - width):
            j = i + width
            cost[i, j] = min((cost[i, s][0] + cost[s + 1, j][0] + dims[i] * dims[s + 1] * dims[j + 1], s) for s in range(i, j))
    out: list[tuple[int, int, int]] = []

    def visit(i: int, j: int) -> None:
        if i < j:
            s = cost[i, j][1]
            visit(i, s)
            visit(s + 1, j)
            out.append((i, s, j))

    visit(0, n - 1)
    return out


def chain(matrices: list[DataFrame], dims: list[int], **options) -> DataFrame:
    """Product of a chain of element relations in the cheapest order."""
    made = {(i, i): m for i, m in enumerate(matrices)}
    for i, s, j in chain_order(dims):
        made[i, j] = gemm(made[i, s], made[s + 1, j], (dims[i], dims[s + 1], dims[j + 1]), **options)
    return made[0, len(matrices) - 1]
