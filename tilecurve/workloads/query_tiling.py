"""Queries over tile sizes, padding, shapes, panels and conversion."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.layout import tiling
from tilecurve.layout.tiling import MatrixMeta, from_tiles, relayout, to_tiles
from tilecurve.measures import cost
from tilecurve.workloads import sources as src
from tilecurve.workloads.query_layouts import curve_sql, hilbert_sql
from tilecurve.workloads.query_products import shape_of, whole

SIZES = (150, 1025)
QUERIES: dict = {}
SQL: dict = {}


def size_depths(spark: SparkSession, t_min: int, t_max: int) -> DataFrame:
    """m, d, t, padded for every size of the study and every depth with t in range."""
    grid = spark.range(*SIZES).withColumnRenamed("id", "m").withColumn("d", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(12).cast("bigint"))))
    t = F.expr("(m + shiftleft(1L, cast(d as int)) - 1) div shiftleft(1L, cast(d as int))")
    return grid.withColumn("t", t).where(F.col("t").between(t_min, t_max)).withColumn("padded", F.expr("shiftleft(t, cast(d as int))"))


def q_choose_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The chooser, run on the driver for each size; a depth of 0 serves sizes up to the range's end."""
    rows = []
    for m in range(*SIZES):
        d, (t,), _ = tiling.choose_tiles((m,))
        rows.append((m, d, t, t << d))
    return spark.createDataFrame(rows, "m bigint, d bigint, t bigint, padded bigint")


_SIZE_SQL = "SELECT m, CAST(d AS BIGINT) AS d, CAST((m + (1 << d) - 1) // (1 << d) AS BIGINT) AS t FROM (SELECT CAST(m AS BIGINT) AS m, CAST(d AS INTEGER) AS d FROM range(150, 1025) x(m), range(13) y(d))"
QUERIES["choose_tiles"] = q_choose_tiles
SQL["choose_tiles"] = f"SELECT m, d, t, t * CAST(1 << CAST(d AS INTEGER) AS BIGINT) AS padded FROM (SELECT *, row_number() OVER (PARTITION BY m ORDER BY t * (1 << CAST(d AS INTEGER)), d) AS rn FROM ({_SIZE_SQL}) WHERE t BETWEEN 17 AND 64) WHERE rn = 1"


def q_pad_policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(p, m, cost.padded(p, m)) for p in ("range", "fixed", "pow2") for m in range(*SIZES)]
    return spark.createDataFrame(rows, "policy string, m bigint, padded bigint")


QUERIES["pad_policies"] = q_pad_policies
SQL["pad_policies"] = f"""SELECT 'range' AS policy, m, min(t * CAST(1 << CAST(d AS INTEGER) AS BIGINT)) AS padded FROM ({_SIZE_SQL}) WHERE t BETWEEN 17 AND 64 GROUP BY m
UNION ALL SELECT 'fixed', CAST(m AS BIGINT), CAST(32 * 2 ** ceil(log2(ceil(m / 32.0))) AS BIGINT) FROM range(150, 1025) x(m)
UNION ALL SELECT 'pow2', CAST(m AS BIGINT), CAST(2 ** ceil(log2(m)) AS BIGINT) FROM range(150, 1025) x(m)"""

_SHAPES = [(a, b) for a in (10, 18, 50, 65, 150, 256, 513, 1000, 1024) for b in (10, 18, 50, 65, 150, 256, 513, 1000, 1024)]


def q_shape_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(m, n, tiling.classify_shape(m, n), tiling.classify_shape(m, n, convention="printed")) for m, n in _SHAPES]
    return spark.createDataFrame(rows, "m bigint, n bigint, cls string, printed string")


QUERIES["shape_class"] = q_shape_class
_V = ", ".join(map(str, _SHAPES))
SQL["shape_class"] = f"""SELECT CAST(m AS BIGINT) AS m, CAST(n AS BIGINT) AS n, CASE WHEN m * 17 > n * 64 THEN 'lean' WHEN n * 17 > m * 64 THEN 'wide' ELSE 'squat' END AS cls,
 CASE WHEN m * 17 > n * 64 THEN 'wide' WHEN n * 17 > m * 64 THEN 'lean' ELSE 'squat' END AS printed FROM (VALUES {_V}) t(m, n)"""


def q_common_depths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """m, n, n_common: depths both sizes can use, by a join of their depth sets."""
    shapes = spark.createDataFrame(_SHAPES, "m bigint, n bigint")
    sizes = shapes.select("m").union(shapes.select("n")).distinct()
    every = sizes.withColumn("d", F.explode(F.sequence(F.lit(0), F.lit(12)))).withColumn("t", F.expr("(m + shiftleft(1L, d) - 1) div shiftleft(1L, d)")).where(F.col("t").between(17, 64)).select("m", "d")
    left, right = every, every.withColumnRenamed("m", "n")
    both = shapes.join(left, "m").join(right, ["n", "d"]).groupBy("m", "n").agg(F.count("*").alias("n_common"))
    return shapes.join(both, ["m", "n"], "left").select("m", "n", F.coalesce("n_common", F.lit(0)).alias("n_common"))


QUERIES["common_depths"] = q_common_depths
SQL["common_depths"] = f"""SELECT CAST(m AS BIGINT) AS m, CAST(n AS BIGINT) AS n, (SELECT count(*) FROM range(13) x(d) WHERE ceil(m / (2.0 ** d)) BETWEEN 17 AND 64 AND ceil(n / (2.0 ** d)) BETWEEN 17 AND 64) AS n_common FROM (VALUES {_V}) t(m, n)"""

_SPLITS = [("a", 10, 50, 1, 2), ("b", 1024, 256, 17, 32), ("c", 2000, 64, 17, 64), ("d", 64, 500, 17, 64), ("e", 300, 300, 17, 64)]


def q_split_squat(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(c, k, *p) for c, m, n, lo, hi in _SPLITS for k, p in enumerate(tiling.split_squat(m, n, lo, hi))]
    return spark.createDataFrame(rows, "case_id string, panel bigint, r0 bigint, nr bigint, c0 bigint, nc bigint")


QUERIES["split_squat"] = q_split_squat
SQL["split_squat"] = f"""WITH RECURSIVE s AS (SELECT c AS case_id, CAST(0 AS BIGINT) AS r0, CAST(m AS BIGINT) AS nr, CAST(0 AS BIGINT) AS c0, CAST(n AS BIGINT) AS nc, lo, hi, m AS ms, n AS ns FROM (VALUES {", ".join(map(str, _SPLITS))}) t(c, m, n, lo, hi)
UNION ALL SELECT case_id, r0 + CASE WHEN ms * lo > ns * hi AND k = 1 THEN nr // 2 ELSE 0 END, CASE WHEN ms * lo > ns * hi THEN CASE k WHEN 0 THEN nr // 2 ELSE nr - nr // 2 END ELSE nr END,
 c0 + CASE WHEN ms * lo > ns * hi OR k = 0 THEN 0 ELSE nc // 2 END, CASE WHEN ms * lo > ns * hi THEN nc ELSE CASE k WHEN 0 THEN nc // 2 ELSE nc - nc // 2 END END, lo, hi,
 CASE WHEN ms * lo > ns * hi THEN (ms + 1) // 2 ELSE ms END, CASE WHEN ms * lo > ns * hi THEN ns ELSE (ns + 1) // 2 END FROM s, range(2) x(k) WHERE ms * lo > ns * hi OR ns * lo > ms * hi)
SELECT case_id, row_number() OVER (PARTITION BY case_id ORDER BY r0, c0) - 1 AS panel, r0, nr, c0, nc FROM s WHERE NOT (ms * lo > ns * hi OR ns * lo > ms * hi)"""

_META = MatrixMeta(2048, 128, 128, 8, 4, "hilbert")


def q_to_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = to_tiles(src.load(spark, sf_dir, src.QTY), _META).tiles
    total = F.aggregate("blk", F.lit(0.0), lambda acc, x: acc + x)
    return t.select("ti", "tj", "s", "nnz", total.cast("bigint").alias("total"))


QUERIES["to_tiles"] = q_to_tiles
_TILES = f"SELECT i // 128 AS ti, j // 8 AS tj, count(*) AS nnz, CAST(sum(v) AS BIGINT) AS total FROM ({src.duck(src.QTY)}) GROUP BY 1, 2"
SQL["to_tiles"] = f"WITH t AS ({_TILES}), p AS ({hilbert_sql('SELECT ti AS i, tj AS j FROM t', 4)}) SELECT ti, tj, pos AS s, nnz, total FROM t JOIN p ON i = ti AND j = tj"


def q_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Elements to tiles and back, on a grid that holds the largest keys of the table."""
    elem = src.load(spark, sf_dir, src.QTY)
    m, n = shape_of(elem)
    d = max(-(-m // _META.t_r) - 1, -(-n // _META.t_c) - 1, 0).bit_length()
    return whole(from_tiles(to_tiles(elem, MatrixMeta(m, n, _META.t_r, _META.t_c, d, _META.layout))))


QUERIES["roundtrip"] = q_roundtrip
SQL["roundtrip"] = src.duck(src.QTY)


def q_relayout(spark: SparkSession, sf_dir: str) -> DataFrame:
    moved = relayout(to_tiles(src.load(spark, sf_dir, src.QTY), _META), "gray")
    return moved.tiles.select("ti", "tj", "s")


QUERIES["relayout"] = q_relayout
SQL["relayout"] = f"SELECT ti, tj, CAST({curve_sql('gray', 'ti', 'tj', 4)} AS BIGINT) AS s FROM ({_TILES})"


def q_rowvec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Row vectors to tiles, transposed on the way, and back."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000)).alias("q"))
    n = rows.agg(F.max("vec_id") + 1).first()[0]
    meta = MatrixMeta(64, n, 16, -(-n // 4), 2, "x")
    return whole(from_tiles(tiling.tiles_from_rowvec(rows, "vec_id", "q", meta, transpose=True)))


QUERIES["tiles_from_rowvec"] = q_rowvec
SQL["tiles_from_rowvec"] = f"SELECT j AS i, i AS j, v FROM ({src.duck(src.EMBQ)}) WHERE v <> 0"
