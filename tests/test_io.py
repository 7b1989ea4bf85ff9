"""Sources, sinks, SQL functions, planner and state."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.test_products import dense, elem, matrices
from tilecurve import planner
from tilecurve.io import sink, source, sqlfuncs, streaming
from tilecurve.layout import curves, ranges
from tilecurve.layout.tiling import MatrixMeta, TiledMatrix, cluster, from_tiles, to_tiles
from tilecurve.measures.locality import grid, quadrant_spread
from tilecurve.multiply.gemm import gemm, plan_product


def test_elements_round_trip(spark, tmp_path):
    a, _ = matrices(6, 9, 1)
    for fmt in ("csv", "json", "orc", "parquet"):
        sink.write_elements(elem(spark, a), str(tmp_path / fmt), fmt)
        assert (dense(source.read_coo(spark, str(tmp_path / fmt), fmt), (6, 9)) == a).all()
    rows = {r["i"]: r["vec"] for r in sink.to_rowvec(elem(spark, a), 9).collect()}
    assert all((np.array(v) == a[i]).all() for i, v in rows.items())


def test_tables_to_matrices(spark):
    df = spark.createDataFrame([(1, 2, 3.0), (1, 2, 4.0), (None, 1, 1.0), (0, 0, None)], "r bigint, c bigint, x double")
    assert [tuple(r) for r in source.matrix_from_table(df, "r", "c", "x").collect()] == [(1, 2, 7.0)]
    with pytest.raises(Exception, match="null in a matrix"):
        source.matrix_from_table(df, "r", "c", "x", on_null="error").collect()
    names = spark.createDataFrame([(f"k{x % 37:02d}",) for x in range(200)] + [(None,)], "name string")
    got = {r["key"]: r["rank"] for r in source.ranked_keys(names, "name").collect()}
    assert got == {f"k{x:02d}": x for x in range(37)}


def test_bucketed_additions_need_no_exchange(spark):
    a, _ = matrices(16, 16, 1)
    sink.save_suffix(to_tiles(elem(spark, a), MatrixMeta(16, 16, 2, 2, 3)), "suffix_tiles", 2, 4)
    t = spark.table("suffix_tiles")
    joined = t.alias("x").join(t.alias("y").hint("merge"), "suffix")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString().replace("ReusedExchange", "")
    spark.sql("DROP TABLE suffix_tiles")


def test_sql_functions(spark):
    sqlfuncs.register_functions(spark)
    row = spark.sql("SELECT curve_z(3, 5) AS z, curve_gray(3, 5) AS g, shape_class(10, 50) AS c, tile_mul(array(1D, 2D), array(3D), 2, 1, 1) AS p").first()
    want = spark.range(1).select(curves.encode(F.lit(3), F.lit(5), 4, "z").alias("z"), curves.encode(F.lit(3), F.lit(5), 4, "gray").alias("g")).first()
    assert (row["z"], row["g"], row["c"], row["p"]) == (want["z"], want["g"], "wide", [3.0, 6.0])


def test_hilbert_table_equals_the_key(spark):
    d, r = 4, 3
    table = {(x["state"], x["s_local"]): x["canonical"] for x in planner.hilbert_align_table(spark, r).collect()}
    s = curves.encode(F.col("i"), F.col("j"), d, "hilbert")
    state = curves.walk(F.shiftright("i", r), F.shiftright("j", r), d - r, "hilbert")[1]
    for x in grid(spark, d).select((s % 64).alias("s"), state.alias("q"), curves.align_key(F.col("i"), F.col("j"), d, r, "hilbert").alias("k")).collect():
        assert table[x["q"], x["s"]] == x["k"]
    with pytest.raises(ValueError, match="too large"):
        planner.hilbert_align_table(spark, 10)


def test_planner():
    plan = plan_product(1000, 1000, 1000)
    planner.check_exact(50, 50, plan, 1000)
    with pytest.raises(ArithmeticError):
        planner.check_exact(1e7, 1e7, plan, 1000)
    meta = MatrixMeta(1 << 16, 1 << 16, 1024, 1024, 6)
    assert planner.partitions(meta, "fast15", 2) > planner.partitions(meta, "fast15", 0) == 256
    assert planner.group_tiles(1, 8 << 20, 1 << 30) and not planner.group_tiles(4, 8 << 20, 1 << 30)


def test_gram_grows_by_deltas(spark):
    a, _ = matrices(12, 6, 1)
    b, _ = matrices(12, 6, 1, seed=9)
    first = gemm(elem(spark, a), elem(spark, a), (6, 12, 6), trans_a=True)
    grown = streaming.grow_gram(first, elem(spark, a), elem(spark, b), (12, 6))
    assert (dense(grown, (6, 6)) == (a + b).T @ (a + b)).all()


def test_versions_are_idempotent(spark, tmp_path):
    one = spark.createDataFrame([(0, 0, [1])], "ti bigint, tj bigint, blk array<bigint>")
    two = spark.createDataFrame([(0, 0, [2])], "ti bigint, tj bigint, blk array<bigint>")
    for batch, k in ((one, 0), (two, 1), (two, 1)):
        streaming.write_versions(batch, k, str(tmp_path / "v"))
    stored = spark.read.parquet(str(tmp_path / "v"))
    assert stored.count() == 2 and streaming.latest_versions(stored).first()["blk"] == [2]


def test_stored_tiles_by_box(spark, tmp_path):
    a, _ = matrices(30, 20, 1)
    meta = MatrixMeta(30, 20, 4, 3, 3, "hilbert")
    path = str(tmp_path / "m")
    sink.write_tiles(to_tiles(elem(spark, a), meta), path)
    source.register_sources(spark)
    got = spark.read.format("tiled_matrix").option("box", "5,14,6,12").load(path)
    assert {(r["ti"], r["tj"]) for r in got.collect()} == {(i, j) for i in (1, 2, 3) for j in (2, 3)}
    x = spark.read.format("tiled_matrix").load(path)
    assert (dense(from_tiles(TiledMatrix(x, meta)), (30, 20)) == a).all()
    rows = {r["i"]: r["vec"] for r in (sink.write_rowvec(elem(spark, a), 20, str(tmp_path / "v")), spark.read.parquet(str(tmp_path / "v")).collect())[1]}
    assert all((np.array(v) == a[i]).all() for i, v in rows.items())


def test_bands_and_pruning(spark):
    a, _ = matrices(17, 23, 1)
    meta = MatrixMeta(17, 23, 3, 4, 3)
    tiles = to_tiles(elem(spark, a), meta).tiles
    i, j = np.indices(a.shape)
    for lo, hi in ((0, 0), (0, 17), (-30, -1), (2, 5)):
        assert (dense(ranges.band_elements(tiles, meta, lo, hi), a.shape) == np.where((i - j >= lo) & (i - j <= hi), a, 0)).all()
    kept = {(r["ti"], r["tj"]) for r in ranges.prune(tiles, 8.5).collect()}
    assert kept == {(p // 3, q // 4) for p, q in zip(*np.nonzero(np.abs(a) > 8.5), strict=True)}


def test_views_and_sql_functions(spark):
    sqlfuncs.register_functions(spark)
    row = spark.sql("SELECT curve_row(curve_z(70000, 12345)) AS i, curve_col(curve_z(70000, 12345)) AS j, curve_hilbert(9, 4, 4) AS h").first()
    want = spark.range(1).select(curves.encode(F.lit(9), F.lit(4), 4, "hilbert").alias("h")).first()
    assert tuple(row) == (70000, 12345, want["h"])
    a, _ = matrices(9, 6, 1)
    sqlfuncs.register_views(spark, {"m": elem(spark, a)})
    assert tuple(spark.table("m_shape").first()) == (9, 6, np.count_nonzero(a), "squat")
    assert abs(spark.table("m_norm").first()["frobenius"] - np.linalg.norm(a)) < 1e-9
    assert spark.table("m_rows").count() == 9 and spark.table("m_steps").count() == np.count_nonzero(a[:, 1:] * a[:, :-1])
    blocks = spark.createDataFrame([([3.0, 4.0],), ([12.0],)], "blk array<double>")
    assert blocks.selectExpr("frobenius(blk) AS f").first()["f"] == 13.0


def test_late_rows_are_counted(spark, tmp_path):
    folder = tmp_path / "in"
    schema = "event_id bigint, ts timestamp, user_id bigint, event_type string"
    days = [["2024-01-01 00:00:00"], ["2024-01-05 00:00:00"], ["2024-01-01 01:00:00", "2024-01-05 01:00:00"], ["2024-01-06 00:00:00"]]
    query = None
    for k, some in enumerate(days):
        spark.createDataFrame([(10 * k + x, t, 1, "a") for x, t in enumerate(some)], "event_id bigint, ts string, user_id bigint, event_type string").selectExpr("event_id", "CAST(ts AS TIMESTAMP) AS ts", "user_id", "event_type").coalesce(1).write.mode("append").parquet(str(folder))
        events = spark.readStream.schema(schema).parquet(str(folder))
        query = streaming.tumbling(events).writeStream.outputMode("append").format("noop").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        query.awaitTermination()
        assert streaming.late_rows(query) == (1 if k == 2 else 0)


def test_rate_source(spark):
    query = streaming.stream_rate(spark, 50).writeStream.format("memory").queryName("rate_rows").start()
    try:
        for _ in range(60):
            if query.lastProgress and spark.table("rate_rows").count():
                break
            query.processAllAvailable()
    finally:
        query.stop()
    assert spark.table("rate_rows").where("user_id BETWEEN 0 AND 14 AND event_type LIKE 'type%'").count() == spark.table("rate_rows").count() > 0


def test_quadrant_spread(spark):
    a, _ = matrices(16, 16, 1)
    tiles = cluster(to_tiles(elem(spark, a), MatrixMeta(16, 16, 1, 1, 4)), 4).tiles
    spread = [r["partitions"] for r in quadrant_spread(tiles, 4, 1).collect()]
    assert len(spread) == 4 and sum(spread) <= 4 + 3  # ranges of the curve: each boundary adds one at most
