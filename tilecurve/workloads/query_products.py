"""Product queries: every recipe, layout, engine, kernel, baseline and option against join and sum."""

from __future__ import annotations


from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.baselines.direct import direct_elements, direct_tiles
from tilecurve.baselines.odd_sizes import overlap_multiply, peel_multiply
from tilecurve.layout.curves import LAYOUTS
from tilecurve.layout.tiling import MatrixMeta, from_tiles, TiledMatrix, to_tiles
from tilecurve.measures.accuracy import compare, error_growth, random_vector_check
from tilecurve.multiply.engine import ENGINES, block_add
from tilecurve.multiply.gemm import chain, gemm, occupied_product
from tilecurve.multiply.leaf import KERNELS
from tilecurve.multiply.recipes import RECIPES
from tilecurve.multiply.serial import serial_multiply
from tilecurve.workloads import sources as src

N, RANGE = 128, (17, 32)


def whole(df: DataFrame) -> DataFrame:
    """Values back to BIGINT."""
    return df.select("i", "j", F.rint("v").cast("bigint").alias("v")).where("v <> 0")


def swapped(query: str) -> str:
    return f"SELECT j AS i, i AS j, v FROM ({query}) s"


def product_sql(a: str, b: str, factor: int = 1) -> str:
    return f"SELECT a.i AS i, b.j AS j, CAST({factor} * sum(a.v * b.v) AS BIGINT) AS v FROM ({src.duck(a)}) a JOIN ({src.duck(b)}) b ON a.j = b.i GROUP BY 1, 2 HAVING sum(a.v * b.v) <> 0"


def folded(spark: SparkSession, sf_dir: str, n: int, **options) -> DataFrame:
    a, b = src.load(spark, sf_dir, src.fold_a(n)), src.load(spark, sf_dir, src.fold_b(n))
    return whole(gemm(a, b, (n, n, n), **({"tile": RANGE} | options)))


QUERIES: dict = {}
SQL: dict = {}
_SQUARE = product_sql(src.fold_a(N), src.fold_b(N))

for _alg in RECIPES:
    for _layout in LAYOUTS:
        QUERIES[f"mm_{_alg}_{_layout}"] = lambda s, d, alg=_alg, layout=_layout: folded(s, d, N, algorithm=alg, layout=layout, engine="level" if alg != "std8" else "flat")
        SQL[f"mm_{_alg}_{_layout}"] = _SQUARE
for _engine in ENGINES:
    QUERIES[f"mm_engine_{_engine}"] = lambda s, d, e=_engine: folded(s, d, N, algorithm="fast15", engine=e, levels=1 if e == "tree" else 2)
    SQL[f"mm_engine_{_engine}"] = _SQUARE
for _leaf in KERNELS:
    QUERIES[f"mm_leaf_{_leaf}"] = lambda s, d, k=_leaf: folded(s, d, 64 if k != "blas" else N, algorithm="fast18", leaf=k, levels=1, tile=(9, 16))
    SQL[f"mm_leaf_{_leaf}"] = product_sql(src.fold_a(64), src.fold_b(64)) if _leaf != "blas" else _SQUARE

SWEEP = (1, 2, 4, 8, 16, 32)


def mm_tile_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """n = 32; tile 1 is the recursion carried down to elements, as joins."""
    out = None
    for t in SWEEP:
        one = folded(spark, sf_dir, 32, algorithm="std8", tile=t, leaf="elements" if t == 1 else "blas", levels=0 if t == 1 else None)
        one = one.select(F.lit(t).cast("bigint").alias("t"), "i", "j", "v")
        out = one if out is None else out.unionByName(one)
    return out


def mm_levels_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for level in range(4):
        one = folded(spark, sf_dir, 64, algorithm="fast15", tile=8, levels=level, engine="suffix")
        one = one.select(F.lit(level).cast("bigint").alias("levels"), "i", "j", "v")
        out = one if out is None else out.unionByName(one)
    return out


QUERIES |= {"mm_tile_sweep": mm_tile_sweep, "mm_levels_sweep": mm_levels_sweep}
SQL["mm_tile_sweep"] = f"SELECT CAST(t AS BIGINT) AS t, p.* FROM ({product_sql(src.fold_a(32), src.fold_b(32))}) p, (VALUES {', '.join(f'({t})' for t in SWEEP)}) s(t)"
SQL["mm_levels_sweep"] = f"SELECT CAST(levels AS BIGINT) AS levels, p.* FROM ({product_sql(src.fold_a(64), src.fold_b(64))}) p, range(4) s(levels)"


def _tiles(spark: SparkSession, sf_dir: str, query: str, meta: MatrixMeta) -> DataFrame:
    return to_tiles(src.load(spark, sf_dir, query), meta).tiles


def mm_serial(spark: SparkSession, sf_dir: str) -> DataFrame:
    meta = MatrixMeta(N, N, 32, 32, 2)
    c = serial_multiply(_tiles(spark, sf_dir, src.fold_a(N), meta), _tiles(spark, sf_dir, src.fold_b(N), meta), 1, 2, (32, 32, 32))
    return whole(from_tiles(TiledMatrix(c, meta)))


def odd(multiply, n: int = 107, **options):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = src.load(spark, sf_dir, src.fold_a(n)), src.load(spark, sf_dir, src.fold_b(n))
        return whole(multiply(a, b, (n, n, n), **options))

    return run


QUERIES |= {
    "mm_serial": mm_serial,
    "mm_peel": odd(peel_multiply, truncate=14),
    "mm_peel_once": odd(peel_multiply, truncate=16, static=True),
    "mm_overlap": odd(overlap_multiply, truncate=14),
    "mm_fixed32": lambda s, d: folded(s, d, 107, tile=32),
    "mm_elements": lambda s, d: whole(direct_elements(src.load(s, d, src.fold_a(N)), src.load(s, d, src.fold_b(N)))),
    "mm_direct_tiles": lambda s, d: whole(direct_tiles(src.load(s, d, src.fold_a(N)), src.load(s, d, src.fold_b(N)), (N, N, N))),
}
SQL |= {"mm_serial": _SQUARE, "mm_elements": _SQUARE, "mm_direct_tiles": _SQUARE}
SQL |= dict.fromkeys(("mm_peel", "mm_peel_once", "mm_overlap", "mm_fixed32"), product_sql(src.fold_a(107), src.fold_b(107)))


def shape_of(df: DataFrame) -> tuple[int, int]:
    r = df.agg(F.coalesce(F.max("i") + 1, F.lit(0)).alias("m"), F.coalesce(F.max("j") + 1, F.lit(0)).alias("n")).first()
    return r["m"], r["n"]


def pair(a_query: str, b_query: str, **options):
    """Product of two source matrices; shapes come from the data, inner sizes are cropped to the smaller."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = src.load(spark, sf_dir, a_query), src.load(spark, sf_dir, b_query)
        (m, k), (k2, n) = shape_of(a), shape_of(b)
        k = min(k, k2)
        return whole(gemm(a.where(F.col("j") < k), b.where(F.col("i") < k), (m, k, n), **options))

    return run


QUERIES["mm_skip_zero"] = lambda s, d: whole(occupied_product(src.load(s, d, swapped(src.QTY)), src.load(s, d, src.QTY)))
SQL["mm_skip_zero"] = product_sql(swapped(src.QTY), src.QTY)

QUERIES["mm_panels_lean_wide"] = pair(src.EMBQ, swapped(src.EMBQ))
QUERIES["mm_panels_wide_lean"] = pair(swapped(src.EMBQ), src.EMBQ)
SQL["mm_panels_lean_wide"] = product_sql(src.EMBQ, swapped(src.EMBQ))
SQL["mm_panels_wide_lean"] = product_sql(swapped(src.EMBQ), src.EMBQ)

# one pair of each combination of shapes, by name of the left and right shape
_LEAN, _WIDE = src.USER_TYPE, swapped(src.USER_TYPE)
SHAPES = {
    "squat_squat": (src.fold(96, 80), src.fold(80, 100, "b")),
    "squat_lean": (src.fold(300, 300), src.fold(300, 40, "b")),
    "squat_wide": (src.fold(40, 60), src.fold(60, 400, "b")),
    "lean_squat": (src.CUST_MONTH, src.fold(80, 96, "b")),
    "lean_lean": (src.fold(600, 120), src.fold(120, 20, "b")),
    "lean_wide": (_LEAN, _WIDE),
    "wide_squat": (src.fold(30, 300), src.fold(300, 200, "b")),
    "wide_lean": (_WIDE, _LEAN),
    "wide_wide": (src.fold(20, 100), src.fold(100, 600, "b")),
}
for _name, (_a, _b) in SHAPES.items():
    QUERIES[f"mm_shape_{_name}"] = pair(_a, _b, algorithm="fast18")
    SQL[f"mm_shape_{_name}"] = product_sql(_a, _b)


def mm_alpha_beta(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = src.load(spark, sf_dir, src.fold_a(96)), src.load(spark, sf_dir, src.fold_b(96))
    return whole(gemm(a, b, (96, 96, 96), c=a, alpha=2.0, beta=3.0))


QUERIES["mm_alpha_beta"] = mm_alpha_beta
SQL["mm_alpha_beta"] = f"SELECT i, j, CAST(sum(v) AS BIGINT) AS v FROM (SELECT * FROM ({product_sql(src.fold_a(96), src.fold_b(96), 2)}) UNION ALL SELECT i, j, 3 * v FROM ({src.duck(src.fold_a(96))})) GROUP BY 1, 2 HAVING sum(v) <> 0"
for _ta, _tb in (("n", "n"), ("n", "t"), ("t", "n"), ("t", "t")):
    QUERIES[f"mm_trans_{_ta}{_tb}"] = lambda s, d, x=_ta == "t", y=_tb == "t": folded(s, d, 96, trans_a=x, trans_b=y, addressing="naive")
    SQL[f"mm_trans_{_ta}{_tb}"] = product_sql(swapped(src.fold_a(96)) if _ta == "t" else src.fold_a(96), swapped(src.fold_b(96)) if _tb == "t" else src.fold_b(96))


def mm_chain_region_segment(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = [src.load(spark, sf_dir, q) for q in (src.REG_NAT, src.NAT_CUST, src.CUST_SEG)]
    customers = shape_of(parts[2])[0]
    out = whole(chain(parts, [5, 25, customers, 5]))
    return out.select(F.col("i").alias("region"), F.col("j").alias("segment"), F.col("v").alias("customers"))


QUERIES["mm_chain_region_segment"] = mm_chain_region_segment
SQL["mm_chain_region_segment"] = """SELECT CAST(n_regionkey AS BIGINT) AS region, CAST(seg AS BIGINT) AS segment, count(*) AS customers
FROM (SELECT *, dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS seg FROM customer) c JOIN nation ON n_nationkey = c_nationkey GROUP BY 1, 2"""


# ---------------------------------------------------------------- additions by alignment key

for _curve in LAYOUTS:

    def _block_add(spark: SparkSession, sf_dir: str, curve: str = _curve) -> DataFrame:
        meta = MatrixMeta(N, N, 16, 16, 3, curve)
        tiles = _tiles(spark, sf_dir, src.fold_a(N), meta)
        total = block_add(tiles, tiles, 1, 2, -1, 3, curve)
        return whole(from_tiles(TiledMatrix(total, MatrixMeta(64, 64, 16, 16, 2, curve))))

    QUERIES[f"block_add_{_curve}"] = _block_add
    SQL[f"block_add_{_curve}"] = f"SELECT i % 64 AS i, j % 64 AS j, CAST(sum(CASE WHEN i < 64 THEN v ELSE -v END) AS BIGINT) AS v FROM ({src.duck(src.fold_a(N))}) WHERE (i < 64 AND j >= 64) OR (i >= 64 AND j < 64) GROUP BY 1, 2 HAVING sum(CASE WHEN i < 64 THEN v ELSE -v END) <> 0"


# ---------------------------------------------------------------- checks


def q_random_vector_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = src.load(spark, sf_dir, src.fold_a(64)), src.load(spark, sf_dir, src.fold_b(64))
    c = gemm(a, b, (64, 64, 64), tile=(9, 16))
    x = spark.range(64).select(F.col("id").alias("j"), (F.col("id") % 7).cast("double").alias("x"))
    found = random_vector_check(a, b, c, x)
    return found.select("i", F.round("lhs").cast("bigint").alias("lhs"), F.round("rhs").cast("bigint").alias("rhs"))


def q_compare_direct(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = src.load(spark, sf_dir, src.fold_a(96)), src.load(spark, sf_dir, src.fold_b(96))
    found = compare(gemm(a, b, (96, 96, 96)), direct_tiles(a, b, (96, 96, 96)))
    return found.select(F.col("max_abs").cast("bigint").alias("max_abs"), "n_diff")


def q_error_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = src.load(spark, sf_dir, src.EMB)
    return error_growth(e, (64, shape_of(e)[0], 64), tile=(4, 32), levels=range(3))


QUERIES |= {"random_vector_check": q_random_vector_check, "compare_direct": q_compare_direct, "error_growth": q_error_growth}
SQL["random_vector_check"] = f"SELECT i, CAST(sum(v * (j % 7)) AS BIGINT) AS lhs, CAST(sum(v * (j % 7)) AS BIGINT) AS rhs FROM ({product_sql(src.fold_a(64), src.fold_b(64))}) GROUP BY i"
SQL["compare_direct"] = "SELECT CAST(0 AS BIGINT) AS max_abs, CAST(0 AS BIGINT) AS n_diff"
