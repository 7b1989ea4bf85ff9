"""Every registered query of the engine against its SQL oracle on the smallest tables."""

from __future__ import annotations

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tests.conftest import same_rows
from tilecurve.layout.tiling import MatrixMeta, TiledMatrix, relayout, tile_position
from tilecurve.workloads import catalogue
from tilecurve.workloads.query_layouts import position_sql

SLOW = {"mm_engine_tree", "mm_serial"}


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_all_have_oracles():
    assert set(catalogue.QUERIES) - set(catalogue.SQL) == {"error_growth"}


@pytest.mark.parametrize("name", sorted(set(catalogue.SQL) - SLOW))
def test_query(spark, duck, sf_dir, name):
    same_rows(catalogue.QUERIES[name](spark, sf_dir), duck.sql(catalogue.SQL[name]))


@pytest.mark.parametrize("name", ("user_type_profile", "brand_size", "label_by_source", "role_pairs", "mm_shape_lean_wide", "mm_chain_region_segment", "cosine_topk", "doc_similarity"))
def test_no_window_without_partition(spark, sf_dir, name):
    plan = catalogue.QUERIES[name](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
    for line in plan.splitlines():
        if line.lstrip(" +-:").startswith("Window "):  # expressions, then partition, then order
            assert line.count("], [") >= 2, line


def test_error_grows_slowly(spark, sf_dir):
    rows = {(r["alg"], r["levels"]): r["rel_err"] for r in catalogue.QUERIES["error_growth"](spark, sf_dir).collect()}
    assert all(0 <= e < 1e-12 for e in rows.values()) and {k[0] for k in rows} == {"std8", "fast18", "fast15"}
    assert rows["fast15", 2] >= rows["std8", 2]


@pytest.mark.parametrize("name", ("quadrant_scan", "box_scan", "tile_keys_source", "occupancy"))
def test_scans_that_find_rows(spark, name):
    """On the smallest tables some of these boxes are empty, so that equal results say nothing."""
    sf_dir = "/root/testdata/sf0.01"
    duck = duckdb.connect()
    duck.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{sf_dir}/lineitem.parquet'")
    found = catalogue.QUERIES[name](spark, sf_dir)
    assert not found.isEmpty()
    same_rows(found, duck.sql(catalogue.SQL[name]))


def _lineitem(spark, folder, rows) -> tuple[str, duckdb.DuckDBPyConnection]:
    """A lineitem table of (part, supplier, quantity) rows."""
    schema = "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber bigint, l_quantity double"
    path = f"{folder}/lineitem.parquet"
    spark.createDataFrame([(k, p, s, 1, float(q)) for k, (p, s, q) in enumerate(rows)], schema).write.parquet(path)
    duck = duckdb.connect()
    duck.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{path}/*.parquet'")
    return str(folder), duck


#: keys inside and far outside the grids of the smallest tables
FAR = [(p, s, 1 + (p + s) % 7) for p in (1, 255, 300, 700, 2047, 2048, 9000, 20000, 33100, 33400, 120000) for s in (1, 30, 63, 127, 128, 999, 2048, 2078, 6000)]


def test_roundtrip_keeps_cells_of_large_keys(spark, tmp_path):
    folder, duck = _lineitem(spark, tmp_path, FAR)
    found = catalogue.QUERIES["roundtrip"](spark, folder)
    assert found.count() == len(FAR)
    same_rows(found, duck.sql(catalogue.SQL["roundtrip"]))


def test_relayout_of_tiles_beyond_the_grid(spark, tmp_path):
    folder, duck = _lineitem(spark, tmp_path, FAR)
    same_rows(catalogue.QUERIES["relayout"](spark, folder), duck.sql(catalogue.SQL["relayout"]))


@pytest.mark.parametrize("curve", ("z", "u", "x", "gray"))
def test_positions_by_definition_beyond_the_grid(spark, duck, curve):
    cells = spark.range(40 * 40).selectExpr("id div 40 AS i", "id % 40 AS j")
    meta = MatrixMeta(16, 16, 2, 2, 3, curve)
    found = cells.select("i", "j", tile_position(F.col("i"), F.col("j"), meta).alias("pos"))
    same_rows(found, duck.sql(position_sql(curve, "SELECT x.i, y.j FROM range(40) x(i), range(40) y(j)", 3)))


def test_relayout_moves_tiles(spark):
    """Rows lie in the order of the new curve: sorted inside partitions that do not overlap."""
    tiles = spark.range(256).selectExpr("id % 16 AS ti", "id div 16 AS tj", "0L AS s", "1L AS nnz", "array(1.0D) AS blk")
    moved = relayout(TiledMatrix(tiles, MatrixMeta(16, 16, 1, 1, 4, "hilbert")), "gray")
    found = [[r["s"] for r in part] for part in moved.tiles.rdd.glom().collect()]
    assert [s for part in found for s in part] == list(range(256))


def test_tile_keys_meet_only_their_own_tiles(spark, tmp_path):
    folder, duck = _lineitem(spark, tmp_path, FAR)
    found = catalogue.QUERIES["tile_keys_source"](spark, folder)
    assert not found.isEmpty()
    same_rows(found, duck.sql(catalogue.SQL["tile_keys_source"]))


#: products whose operands travel as packs of cells
PACKED = ("mm_skip_zero", "cobuy", "cosupply", "gram_embeddings", "cosine_topk", "doc_similarity", "user_cooccurrence", "page_tag_similarity")


@pytest.mark.parametrize("name", PACKED)
def test_no_dense_tiles_are_sent(spark, sf_dir, name):
    plan = catalogue.QUERIES[name](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
    assert "blk" not in plan and "pos" in plan


def test_empty_tiles_without_an_exchange_of_the_grid(spark, tmp_path):
    """Full, mixed and empty rows of the grid; the plan exchanges rows of the grid and occupied tiles, no cells of the grid."""
    folder, duck = _lineitem(spark, tmp_path, [(0, s, 1) for s in range(8)] + [(9, 3, 2), (17, 7, 1), (21, 0, 0)])
    found = catalogue.QUERIES["zero_tile_pruning"](spark, folder)
    same_rows(found, duck.sql(catalogue.SQL["zero_tile_pruning"]))
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftAnti" not in plan and plan.splitlines()[1].lstrip(" +-:").startswith(("Project", "Generate")) and "array_except" in plan
