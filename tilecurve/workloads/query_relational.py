"""Reports and joins around matrices: grouping sets, as-of tiles, windows, ranks, set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecurve.layout import curves
from tilecurve.measures import locality
from tilecurve.workloads import sources as src
from tilecurve.workloads.query_layouts import all_sql, position_sql

QUERIES: dict = {}
SQL: dict = {}
_NAMES = ("z", "u", "gray")
_POS = " UNION ALL ".join(f"SELECT '{c}' AS layout, pos // 256 AS quadrant, count(*) AS nnz FROM ({position_sql(c, 'SELECT DISTINCT l_partkey % 64 AS i, l_suppkey % 64 AS j FROM lineitem', 6)}) GROUP BY 2" for c in _NAMES)


def _by_quadrant(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(F.expr("l_partkey % 64").alias("i"), F.expr("l_suppkey % 64").alias("j")).distinct()
    out = None
    for c in _NAMES:
        pos = F.call_function("div", curves.encode(F.col("i"), F.col("j"), 6, c), F.lit(256).cast("bigint"))
        one = cells.groupBy(pos.alias("quadrant")).agg(F.count("*").alias("nnz")).withColumn("layout", F.lit(c))
        out = one if out is None else out.unionByName(one)
    return out


for _kind, _sets in (("rollup", "ROLLUP (layout, quadrant)"), ("cube", "CUBE (layout, quadrant)"), ("grouping", "GROUPING SETS ((layout), (quadrant))")):

    def _report(spark: SparkSession, sf_dir: str, kind: str = _kind) -> DataFrame:
        df = _by_quadrant(spark, sf_dir)
        if kind == "grouping":
            g = df.groupingSets([["layout"], ["quadrant"]], "layout", "quadrant")
        else:
            g = getattr(df, kind)("layout", "quadrant")
        return g.agg(F.sum("nnz").alias("nnz"), F.grouping_id().cast("bigint").alias("gid"))

    QUERIES[f"{_kind}_report"] = _report
    SQL[f"{_kind}_report"] = f"SELECT layout, quadrant, CAST(sum(nnz) AS BIGINT) AS nnz, CAST(grouping_id(layout, quadrant) AS BIGINT) AS gid FROM ({_POS}) GROUP BY {_sets}"


def layout_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_quadrant(spark, sf_dir).groupBy("quadrant").pivot("layout", list(_NAMES)).agg(F.sum("nnz"))


QUERIES["layout_pivot"] = layout_pivot
SQL["layout_pivot"] = f"SELECT quadrant, {', '.join(f"CAST(sum(nnz) FILTER (layout = '{c}') AS BIGINT) AS {c}" for c in _NAMES)} FROM ({_POS}) GROUP BY 1"


def tile_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For the noon of each day, the last hourly version of each tile (user mod 4, type) at or before it.

    An equi-join on the tile with the time as residual, reduced by max_by: no window over a tile.
    """
    versions = _hourly(src.load(spark, sf_dir, src.USER_HOUR))
    asked = spark.range(30).select((F.col("id") * 24 + 12).alias("at"))
    tiles = versions.select("tile").distinct().crossJoin(F.broadcast(asked))
    met = tiles.join(versions, "tile").where("hour <= at")
    return met.groupBy("tile", "at").agg(F.max("hour").alias("hour"), F.max_by("cnt", "hour").alias("cnt"))


def _hourly(user_hour: DataFrame) -> DataFrame:
    return user_hour.groupBy((F.col("i") % 4).alias("tile"), F.col("j").alias("hour")).agg(F.sum("v").alias("cnt"))


QUERIES["tile_asof"] = tile_asof
_VERSIONS = f"SELECT i % 4 AS tile, j AS hour, CAST(sum(v) AS BIGINT) AS cnt FROM ({src.duck(src.USER_HOUR)}) GROUP BY 1, 2"
SQL["tile_asof"] = f"WITH v AS ({_VERSIONS}), q AS (SELECT DISTINCT tile, CAST(d * 24 + 12 AS BIGINT) AS at FROM v, range(30) x(d)) SELECT q.tile, q.at, v.hour, v.cnt FROM q ASOF JOIN v ON q.tile = v.tile AND q.at >= v.hour"


def tile_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running sums, sums of the last six hours, gap filling, ranks and quarters of each tile's versions."""
    by = Window.partitionBy("tile").orderBy("hour")
    v = _hourly(src.load(spark, sf_dir, src.USER_HOUR))
    return v.select(
        "tile",
        "hour",
        F.sum("cnt").over(by.rowsBetween(Window.unboundedPreceding, 0)).alias("running"),
        F.sum("cnt").over(by.rangeBetween(-6, 0)).alias("six_hours"),
        F.last(F.when(F.col("cnt") % 2 == 0, F.col("cnt")), ignorenulls=True).over(by.rowsBetween(Window.unboundedPreceding, 0)).alias("last_even"),
        F.nth_value("cnt", 2).over(by.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"),
        F.dense_rank().over(Window.partitionBy("tile").orderBy(F.desc("cnt"))).cast("bigint").alias("rank"),
        F.ntile(4).over(by).cast("bigint").alias("quarter"),
    )


QUERIES["tile_windows"] = tile_windows
SQL["tile_windows"] = f"""SELECT tile, hour, CAST(sum(cnt) OVER w AS BIGINT) AS running, CAST(sum(cnt) OVER (PARTITION BY tile ORDER BY hour RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS six_hours,
 last_value(CASE WHEN cnt % 2 = 0 THEN cnt END IGNORE NULLS) OVER w AS last_even, nth_value(cnt, 2) OVER (PARTITION BY tile ORDER BY hour ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second,
 dense_rank() OVER (PARTITION BY tile ORDER BY cnt DESC) AS rank, ntile(4) OVER (PARTITION BY tile ORDER BY hour) AS quarter FROM ({_VERSIONS}) WINDOW w AS (PARTITION BY tile ORDER BY hour ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"""


def prop_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matrix cells from JSON properties: key k by event type."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    return e.select(F.get_json_object("props", "$.k").alias("k"), "event_type").where("k IS NOT NULL").groupBy("k", "event_type").agg(F.count("*").alias("v"))


QUERIES["prop_counts"] = prop_counts
SQL["prop_counts"] = "SELECT json_extract_string(props, '$.k') AS k, event_type, count(*) AS v FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1, 2"


def range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Positions against sorted ranges: an equi-join on the position's prefix, the bounds as residual."""
    cover = spark.range(20).select(F.col("id").alias("rid"), (F.col("id") * 47).alias("lo"), (F.col("id") * 47 + 30).alias("hi"))
    keyed = cover.withColumn("prefix", F.explode(F.sequence(F.expr("lo div 64"), F.expr("hi div 64"))))
    placed = locality.positions(spark, 5, ("z",)).withColumn("prefix", F.expr("pos div 64"))
    return placed.join(keyed, "prefix").where("pos BETWEEN lo AND hi").groupBy("rid").agg(F.count("*").alias("cells"), F.sum("i").alias("sum_i"))


QUERIES["range_join"] = range_join
SQL["range_join"] = f"SELECT CAST(r AS BIGINT) AS rid, count(*) AS cells, CAST(sum(i) AS BIGINT) AS sum_i FROM range(20) x(r) JOIN ({all_sql(5, ('z',))}) ON pos BETWEEN r * 47 AND r * 47 + 30 GROUP BY 1"
