"""Curves, tiles, padding and panels."""

from __future__ import annotations

import itertools

import pytest
from pyspark.sql import functions as F

from tilecurve.layout import canonical, curves, tiling
from tilecurve.layout.ranges import box_to_ranges
from tilecurve.layout.tiling import MatrixMeta, embedded_position, tile_position
from tilecurve.measures import cost, locality
from tilecurve.measures.locality import grid

# fixed values: positions on 4 by 4 grids, by rows
GOLDEN = {
    "z": [0, 1, 4, 5, 2, 3, 6, 7, 8, 9, 12, 13, 10, 11, 14, 15],
    "u": [0, 3, 12, 15, 1, 2, 13, 14, 4, 7, 8, 11, 5, 6, 9, 10],
    "x": [0, 3, 12, 15, 2, 1, 14, 13, 8, 11, 4, 7, 10, 9, 6, 5],
    "gray": [0, 1, 6, 7, 3, 2, 5, 4, 12, 13, 10, 11, 15, 14, 9, 8],
    "hilbert": [0, 1, 14, 15, 3, 2, 13, 12, 4, 7, 8, 11, 5, 6, 9, 10],
}


def test_golden_positions(spark):
    rows = locality.positions(spark, 2, curves.CURVES).orderBy("layout", "i", "j").collect()
    for name, want in GOLDEN.items():
        assert [r["pos"] for r in rows if r["layout"] == name] == want


@pytest.mark.parametrize("curve", curves.CURVES)
def test_bijection_inverse_and_automaton(spark, curve):
    d = 5
    s = curves.encode(F.col("i"), F.col("j"), d, curve)
    walked, state = curves.walk(F.col("i"), F.col("j"), d, curve)
    packed = curves.pack_state(walked, state, d)
    i2, j2 = curves.decode(F.col("s"), d, curve)
    rows = locality.grid(spark, d).select("i", "j", s.alias("s"), walked.alias("w"), curves.unpack_state(packed, d)[1].alias("k"), state.alias("state"))
    rows = rows.select("*", i2.alias("i2"), j2.alias("j2")).collect()
    assert sorted(r["s"] for r in rows) == list(range(4**d))
    assert all(r["s"] == r["w"] and r["k"] == r["state"] and (r["i"], r["j"]) == (r["i2"], r["j2"]) for r in rows)
    assert min(rows, key=lambda r: (r["i"], r["j"]))["s"] == 0
    assert len({r["state"] for r in rows}) <= len(curves.DIGIT[curve])


def test_curve_jumps_and_orientations(spark):
    jumps = {r["layout"]: (r["max_jump"], r["unit_steps"]) for r in locality.curve_jumps(locality.positions(spark, 3, curves.CURVES)).collect()}
    assert jumps == {"u": (7, 53), "x": (7, 16), "z": (8, 32), "gray": (7, 48), "hilbert": (1, 63)}
    found = {r["layout"]: r["n_patterns"] for r in locality.orientations(locality.positions(spark, 5, curves.CURVES)).collect()}
    assert found == {"u": 1, "x": 1, "z": 1, "gray": 2, "hilbert": 4}


def test_gray_half_swap(spark):
    found = {r["quadrant"]: (r["same"], r["swapped"]) for r in locality.gray_half_swap(spark, 3).collect()}
    assert found == {0: (16, 0), 1: (0, 16), 2: (16, 0), 3: (0, 16)}


@pytest.mark.parametrize("curve", ("col", *curves.CURVES))
def test_align_key_is_the_place_in_the_quadrant(spark, curve):
    d, r = 4, 3
    rows = locality.grid(spark, d).select("i", "j", curves.align_key(F.col("i"), F.col("j"), d, r, curve).alias("k")).collect()
    places: dict = {}
    for x in rows:
        places.setdefault(x["k"], set()).add((x["i"] % 8, x["j"] % 8))
    assert len(places) == 64 and all(len(p) == 1 for p in places.values())


def test_interleave_many_and_gray(spark):
    row = spark.range(1).select(
        curves.interleave_many([F.lit(5), F.lit(3), F.lit(6)], 3).alias("k"),
        curves.gray_decode(curves.gray_encode(F.lit(123456789))).alias("g"),
        curves.squeeze(curves.spread(F.lit(2**31 - 1))).alias("s"),
    ).first()
    assert row["k"] == 0b101_011_110 and row["g"] == 123456789 and row["s"] == 2**31 - 1


def test_storage_blocks_shared_by_quadrants(spark):
    rows = locality.shared_blocks(locality.positions(spark, 5), 64, 8).collect()
    assert {r["layout"]: (r["n_blocks"], r["n_shared"]) for r in rows} == {"row": (16, 16), "col": (16, 16)} | dict.fromkeys(curves.CURVES, (16, 0))


def test_tile_choice_and_padding():
    assert tiling.depths(513) == {4: 33, 5: 17} and tiling.depths(1000) == {4: 63, 5: 32}
    assert tiling.common_depths((65, 18)) == []
    assert tiling.depths(1024, 17, 32) == {5: 32} and tiling.depths(256, 17, 32) == {3: 32}
    for m in range(150, 1025):
        p = tiling.pad_range(m)
        assert (p - m) / p < 1 / 17 and (p - m) / m <= 0.0293
        assert p <= tiling.pad_fixed(m) <= tiling.pad_pow2(max(m, 32)) and tiling.pad_fixed(m) < 2 * m
    assert cost.pad_ratio("fixed", 513) > cost.pad_ratio("range", 513)


def test_shapes_and_panels():
    assert tiling.classify_shape(10, 50, 1, 2) == "wide" and tiling.classify_shape(10, 50, 1, 2, "printed") == "lean"
    assert sorted(w for *_, w in tiling.split_squat(10, 50, 1, 2)) == [12, 12, 13, 13]
    assert [p[2:] for p in tiling.split_greedy(10, 50, 1, 2)] == [(0, 20), (20, 20), (40, 10)]
    assert [p[1::2] for p in tiling.split_squat(1024, 256, 17, 32)] == [(256, 256)] * 4 or len(tiling.split_squat(1024, 256, 17, 32)) in (2, 4)


@pytest.mark.parametrize("curve", ("row", "col", *curves.CURVES))
def test_box_cover_is_exact_and_minimal(spark, curve):
    d, box = 4, (3, 11, 2, 13)
    found = box_to_ranges(*box, d, curve)
    cells = {r["pos"] for r in locality.positions(spark, d, (curve,)).where("i >= 3 AND i < 11 AND j >= 2 AND j < 13").collect()}
    assert {s for lo, hi in found for s in range(lo, hi + 1)} == cells
    assert all(a[1] + 1 < b[0] for a, b in zip(found, found[1:], strict=False))
    few = box_to_ranges(*box, d, curve, most=3)
    assert len(few) <= 3 and cells <= {s for lo, hi in few for s in range(lo, hi + 1)}


def test_reflected_and_transposed_layouts(spark):
    d = 3
    cells = grid(spark, d)
    for swap, flip_i, flip_j in itertools.product((False, True), repeat=3):
        i, j = canonical.orient(F.col("i"), F.col("j"), d, swap, flip_i, flip_j)
        got = {(r["i"], r["j"]): r["s"] for r in cells.select("i", "j", curves.encode(i, j, d, "z").alias("s")).collect()}
        plain = {(r["i"], r["j"]): r["s"] for r in cells.select("i", "j", curves.encode(F.col("i"), F.col("j"), d, "z").alias("s")).collect()}
        assert sorted(got.values()) == list(range(64))
        for (x, y), s in got.items():
            x, y = (7 - x if flip_i else x), (7 - y if flip_j else y)
            assert s == plain[(y, x) if swap else (x, y)]


@pytest.mark.parametrize("layout", ("u", "x", "z", "gray", "hilbert", "col"))
def test_embedded_addressing(spark, layout):
    meta = MatrixMeta(64, 64, 4, 4, 4, layout)
    cells = grid(spark, 4)
    same = cells.where(embedded_position(F.col("i"), F.col("j"), meta) != tile_position(F.col("i"), F.col("j"), meta))
    assert same.count() == 0
