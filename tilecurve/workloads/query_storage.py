"""Queries over stored order: ranges, blocks, quadrants, empty tiles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.io.source import register_sources
from tilecurve.io.sqlfuncs import register_functions
from tilecurve.layout import ranges
from tilecurve.layout.canonical import split_index
from tilecurve.layout.ranges import add_sparse, band_elements, overlaps, sparse_tiles
from tilecurve.layout.tiling import MatrixMeta, to_tiles
from tilecurve.measures import locality
from tilecurve.workloads import sources as src
from tilecurve.workloads.query_layouts import all_sql, hilbert_sql, position_sql
from tilecurve.workloads.query_products import shape_of, whole

D = 5
_LAYOUTS = ("row", "col", "u", "x", "z", "gray", "hilbert")
_BOXES = [(k, 3 * k % 20, 3 * k % 20 + 4 + k % 9, 7 * k % 22, 7 * k % 22 + 3 + k % 8) for k in range(12)]
_PLACED = all_sql(D, _LAYOUTS)
_BOX_SQL = f"(VALUES {', '.join(map(str, _BOXES))}) b(box, i0, i1, j0, j1)"
_IN = f"SELECT layout, CAST(box AS BIGINT) AS box, pos FROM ({_PLACED}) p JOIN {_BOX_SQL} ON i >= i0 AND i < i1 AND j >= j0 AND j < j1"


def boxes(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(_BOXES, "box bigint, i0 bigint, i1 bigint, j0 bigint, j1 bigint")


QUERIES: dict = {}
SQL: dict = {}
QUERIES["box_ranges"] = lambda s, d: locality.box_ranges(locality.positions(s, D), boxes(s))
SQL["box_ranges"] = f"SELECT layout, box, count(*) FILTER (g IS NULL OR g > 1) AS n_ranges FROM (SELECT layout, box, pos - lag(pos) OVER (PARTITION BY layout, box ORDER BY pos) AS g FROM ({_IN})) GROUP BY 1, 2"
QUERIES["blocks_touched"] = lambda s, d: locality.blocks_touched(locality.positions(s, D), boxes(s), 64)
SQL["blocks_touched"] = f"SELECT layout, box, count(DISTINCT pos // 64) AS n_blocks FROM ({_IN}) GROUP BY 1, 2"
QUERIES["shared_blocks"] = lambda s, d: locality.shared_blocks(locality.positions(s, D), 64, 8)
SQL["shared_blocks"] = f"SELECT layout, count(*) AS n_blocks, count(*) FILTER (q > 1) AS n_shared FROM (SELECT layout, pos // 64 AS b, count(DISTINCT (i // 8) * 8 + j // 8) AS q FROM ({_PLACED}) GROUP BY 1, 2) GROUP BY 1"


def box_ranges_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same counts from the range cover that scans use, through the SQL table function."""
    register_functions(spark)
    names = ", ".join(f"('{c}')" for c in _LAYOUTS)
    text = f"SELECT c AS layout, box, count(*) AS n_ranges FROM {{boxes}} b CROSS JOIN (VALUES {names}) x(c), LATERAL box_ranges(i0, i1, j0, j1, {D}, c) r GROUP BY 1, 2"
    return spark.sql(text, boxes=boxes(spark))


QUERIES["box_ranges_function"] = box_ranges_function
SQL["box_ranges_function"] = SQL["box_ranges"]

#: 32768 parts by 2048 suppliers: room for every given table
_META = MatrixMeta(32768, 2048, 128, 8, 8, "hilbert")


def _qty_tiles(spark: SparkSession, sf_dir: str, meta: MatrixMeta = _META) -> DataFrame:
    return to_tiles(src.load(spark, sf_dir, src.QTY), meta).tiles


def quadrant_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles of the second 8 by 8 quadrant on the curve: one range."""
    return ranges.quadrant(_qty_tiles(spark, sf_dir), _META, 5, 1).select("ti", "tj", "s", "nnz")


_TILES = f"SELECT i // 128 AS ti, j // 8 AS tj, count(*) AS nnz FROM ({src.duck(src.QTY)}) GROUP BY 1, 2"
_WITH_S = f"WITH t AS ({_TILES}), p AS ({hilbert_sql('SELECT ti AS i, tj AS j FROM t', 8)}) SELECT ti, tj, pos AS s, nnz FROM t JOIN p ON i = ti AND j = tj"
QUERIES["quadrant_scan"] = quadrant_scan
SQL["quadrant_scan"] = f"SELECT * FROM ({_WITH_S}) WHERE s // 64 = 1"


def box_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return whole(ranges.submatrix(_qty_tiles(spark, sf_dir), _META, 100, 700, 13, 60))


QUERIES["box_scan"] = box_scan
SQL["box_scan"] = f"SELECT * FROM ({src.duck(src.QTY)}) WHERE i >= 100 AND i < 700 AND j >= 13 AND j < 60 AND v <> 0"



def zero_tile_pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles of 4 parts by 2 suppliers that hold nothing, over the whole grid of keys."""
    elem = src.load(spark, sf_dir, src.QTY)
    m, n = shape_of(elem)
    occupied = elem.where("v <> 0").select(split_index(F.col("i"), 4)[0].alias("ti"), split_index(F.col("j"), 2)[0].alias("tj"))
    return ranges.zero_tiles(occupied, -(-m // 4), -(-n // 2))


QUERIES["zero_tile_pruning"] = zero_tile_pruning
SQL["zero_tile_pruning"] = f"""WITH e AS ({src.duck(src.QTY)}), t AS (SELECT DISTINCT i // 4 AS ti, j // 2 AS tj FROM e WHERE v <> 0),
g AS (SELECT ti, tj FROM (SELECT unnest(range(max(i) // 4 + 1)) AS ti FROM e), (SELECT unnest(range(max(j) // 2 + 1)) AS tj FROM e)) SELECT * FROM g ANTI JOIN t USING (ti, tj)"""
QUERIES["occupancy"] = lambda s, d: ranges.occupancy(_qty_tiles(s, d), 8).select(F.col("level").cast("bigint").alias("level"), "prefix", "nnz")
SQL["occupancy"] = f"SELECT CAST(l AS BIGINT) AS level, s // CAST(4 ** (8 - l) AS BIGINT) AS prefix, CAST(sum(nnz) AS BIGINT) AS nnz FROM ({_WITH_S}), range(9) x(l) GROUP BY 1, 2"


def tile_keys_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The data source's keys of a box, joined with the stored tiles; tiles beyond the grid share positions with tiles inside."""
    register_sources(spark)
    keys = spark.read.format("tile_keys").option("depth", 8).option("curve", "hilbert").option("box", "2,9,3,12").load()
    return keys.where("s >= 20").join(_qty_tiles(spark, sf_dir).select("s", "ti", "tj", "nnz"), ["s", "ti", "tj"]).select("s", "ti", "tj", "nnz")


QUERIES["tile_keys_source"] = tile_keys_source
SQL["tile_keys_source"] = f"SELECT s, ti, tj, nnz FROM ({_WITH_S}) WHERE ti >= 2 AND ti < 9 AND tj >= 3 AND tj < 12 AND s >= 20"


def sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Curve positions and shapes from SQL text."""
    register_functions(spark)
    text = "SELECT i, j, curve_z(i, j) AS z, curve_u(i, j) AS u, curve_x(i, j) AS x, curve_gray(i, j) AS g, shape_class(i + 1, j + 1) AS cls FROM {c}"
    cells = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(F.expr("l_partkey % 32").alias("i"), F.expr("l_suppkey % 32").alias("j")).distinct()
    return spark.sql(text, c=cells)


QUERIES["sql_functions"] = sql_functions
_C = "SELECT DISTINCT l_partkey % 32 AS i, l_suppkey % 32 AS j FROM lineitem"
SQL["sql_functions"] = f"""SELECT i, j, z.pos AS z, u.pos AS u, x.pos AS x, g.pos AS g, CASE WHEN (i + 1) * 17 > (j + 1) * 64 THEN 'lean' WHEN (j + 1) * 17 > (i + 1) * 64 THEN 'wide' ELSE 'squat' END AS cls
FROM ({_C}) JOIN ({position_sql("z", _C, D)}) z USING (i, j) JOIN ({position_sql("u", _C, D)}) u USING (i, j) JOIN ({position_sql("x", _C, D)}) x USING (i, j) JOIN ({position_sql("gray", _C, D)}) g USING (i, j)"""


# ---------------------------------------------------------------- bands, panels, sparse tiles


def _stored(spark: SparkSession, sf_dir: str, query: str, meta: MatrixMeta) -> DataFrame:
    return to_tiles(src.load(spark, sf_dir, query), meta).tiles


_FOLD_META = MatrixMeta(100, 100, 13, 25, 3)


def _band(lo: int, hi: int):  # noqa: ANN202
    return lambda s, d: band_elements(_stored(s, d, src.fold_a(100), _FOLD_META), _FOLD_META, lo, hi).select("i", "j", F.col("v").cast("bigint").alias("v"))


for _name, _lo, _hi in (("diagonal", 0, 0), ("lower_triangle", 0, 99), ("band", -3, 5)):
    QUERIES[f"elements_{_name}"] = _band(_lo, _hi)
    SQL[f"elements_{_name}"] = f"SELECT i, j, v FROM ({src.duck(src.fold_a(100))}) WHERE i - j BETWEEN {_lo} AND {_hi}"


def panel_overlaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Panels of 17 and of 23 indices of one inner dimension of 1000: which parts they share."""
    cut = lambda n: spark.range(-(-1000 // n)).select("id", (F.col("id") * n).alias("lo"), F.least(F.lit(1000), (F.col("id") + 1) * n).cast("bigint").alias("hi"))
    return overlaps(cut(17), cut(23), 17)


QUERIES["panel_overlaps"] = panel_overlaps
SQL["panel_overlaps"] = """WITH a AS (SELECT i AS id, 17 * i AS lo, least(1000, 17 * i + 17) AS hi FROM range(59) r(i)), b AS (SELECT i AS id, 23 * i AS lo, least(1000, 23 * i + 23) AS hi FROM range(44) r(i))
SELECT a.id AS a_id, b.id AS b_id, greatest(a.lo, b.lo) AS lo, least(a.hi, b.hi) AS hi FROM a JOIN b ON a.lo < b.hi AND b.lo < a.hi"""


def sparse_tile_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    """fold_a minus fold_b as maps of the entries that are left."""
    x, y = (sparse_tiles(_stored(spark, sf_dir, q(100), _FOLD_META)) for q in (src.fold_a, src.fold_b))
    each = add_sparse(x, y, -1).select("ti", "tj", F.explode("cells").alias("off", "v"))
    return each.select("ti", "tj", F.col("off").cast("bigint").alias("off"), F.col("v").cast("bigint").alias("v"))


QUERIES["sparse_tile_sums"] = sparse_tile_sums
SQL["sparse_tile_sums"] = f"SELECT i // 13 AS ti, j // 25 AS tj, (j % 25) * 13 + i % 13 AS off, CAST(sum(v) AS BIGINT) AS v FROM (SELECT i, j, v FROM ({src.duck(src.fold_a(100))}) UNION ALL SELECT i, j, -v FROM ({src.duck(src.fold_b(100))})) GROUP BY 1, 2, 3 HAVING sum(v) <> 0"


def nnz_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quartiles of the entries a tile holds."""
    tiles = _stored(spark, sf_dir, src.QTY, MatrixMeta(20000, 1000, 157, 8, 7)).groupBy((F.col("ti") % 4).alias("band"))
    return tiles.agg(*[F.percentile("nnz", q).alias(f"q{int(100 * q)}") for q in (0.25, 0.5, 0.75)], F.count("*").alias("tiles"))


QUERIES["nnz_percentiles"] = nnz_percentiles
SQL["nnz_percentiles"] = f"SELECT ti % 4 AS band, quantile_cont(nnz, 0.25) AS q25, quantile_cont(nnz, 0.5) AS q50, quantile_cont(nnz, 0.75) AS q75, count(*) AS tiles FROM (SELECT i // 157 AS ti, j // 8 AS tj, count(*) AS nnz FROM ({src.duck(src.QTY)}) GROUP BY 1, 2) GROUP BY 1"
