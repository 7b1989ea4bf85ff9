"""Recipes, engines, kernels, baselines and options against numpy."""

from __future__ import annotations

import itertools
import os

import numpy as np
import pytest

from tilecurve.baselines.direct import direct_elements, direct_local, direct_tiles
from tilecurve.baselines.odd_sizes import overlap_multiply, peel_multiply
from tilecurve.durable import BlockStore
from tilecurve.layout.tiling import MatrixMeta, TiledMatrix, from_tiles, to_tiles
from tilecurve.measures import cost, locality
from tilecurve.multiply import leaf
from tilecurve.multiply.gemm import chain_order, gemm, plan_product
from tilecurve.multiply.recipes import FAST18_MISPRINT, RECIPES, kronecker, recipe_identity
from tilecurve.multiply.serial import SCHEDULE, live_blocks, serial_multiply


def elem(spark, x: np.ndarray):
    i, j = np.nonzero(x)
    rows = [(int(a), int(b), float(x[a, b])) for a, b in zip(i, j, strict=True)]
    return spark.createDataFrame(rows, "i bigint, j bigint, v double")


def dense(df, shape) -> np.ndarray:
    out = np.zeros(shape)
    for r in df.collect():
        out[r["i"], r["j"]] += r["v"]
    return out


def matrices(m: int, k: int, n: int, seed: int = 1):
    rng = np.random.default_rng(seed)
    return rng.integers(-9, 10, (m, k)).astype(float), rng.integers(-9, 10, (k, n)).astype(float)


@pytest.mark.parametrize("name", RECIPES)
def test_recipe_identities_and_counts(spark, name):
    rows = recipe_identity(spark, RECIPES[name]).collect()
    assert len(rows) == 64 and all(r["coef"] == r["expected"] for r in rows)
    assert (RECIPES[name].products, RECIPES[name].additions) == {"std8": (8, 4), "fast18": (7, 18), "fast15": (7, 15)}[name]


def test_misprinted_sign_fails(spark):
    assert any(r["coef"] != r["expected"] for r in recipe_identity(spark, FAST18_MISPRINT).collect())


def test_kronecker_is_the_composed_map():
    for name, recipe in RECIPES.items():
        two = {(p, q): c for p, q, c in kronecker(name, "left", 2)}
        one = {(p, q): c for p, q, c in kronecker(name, "left", 1)}
        for p1, q1, p2, q2 in itertools.product(range(recipe.products), range(4), range(recipe.products), range(4)):
            assert two.get((p1 * recipe.products + p2, q1 * 4 + q2), 0) == one.get((p1, q1), 0) * one.get((p2, q2), 0)


@pytest.mark.parametrize("engine", ("flat", "level", "suffix", "tree"))
@pytest.mark.parametrize("alg", RECIPES)
def test_engines(spark, alg, engine):
    a, b = matrices(21, 19, 23)
    c = gemm(elem(spark, a), elem(spark, b), (21, 19, 23), algorithm=alg, engine=engine, layout="hilbert", tile=(3, 6), levels=1 if engine == "tree" else None)
    assert (dense(c, (21, 23)) == a @ b).all()


@pytest.mark.parametrize("leaf", ("loops", "elements", "udtf"))
def test_kernels(spark, leaf):  # noqa: F811
    a, b = matrices(10, 12, 9)
    c = gemm(elem(spark, a), elem(spark, b), (10, 12, 9), algorithm="fast18", leaf=leaf, tile=(3, 6), levels=1)
    assert (dense(c, (10, 9)) == a @ b).all()


@pytest.mark.parametrize("dims", [(1, 1, 1), (1, 64, 1), (64, 1, 40), (7, 31, 13), (130, 9, 11), (9, 130, 8), (6, 11, 140)])
def test_sizes_and_panels(spark, dims):
    m, k, n = dims
    a, b = matrices(m, k, n)
    c = gemm(elem(spark, a), elem(spark, b), dims, algorithm="fast15", tile=(3, 8))
    assert (dense(c, (m, n)) == a @ b).all()


def test_empty_zero_and_repeated_cells(spark):
    none = spark.createDataFrame([], "i bigint, j bigint, v double")
    a, b = matrices(6, 6, 6)
    assert gemm(none, elem(spark, b), (6, 6, 6)).count() == 0
    assert gemm(none, none, (0, 3, 2)).count() == 0
    twice = elem(spark, a).unionByName(elem(spark, a)).unionByName(spark.createDataFrame([(0, 0, None)], "i bigint, j bigint, v double"))
    assert (dense(gemm(twice, elem(spark, b), (6, 6, 6)), (6, 6)) == 2 * a @ b).all()


@pytest.mark.parametrize(("ta", "tb"), list(itertools.product((False, True), repeat=2)))
def test_options(spark, ta, tb):
    a, b = matrices(9, 7, 8)
    x, y = (a.T if ta else a), (b.T if tb else b)
    c0, _ = matrices(9, 8, 1, seed=3)
    got = gemm(elem(spark, x), elem(spark, y), (9, 7, 8), c=elem(spark, c0), alpha=2.0, beta=-3.0, trans_a=ta, trans_b=tb, tile=(2, 4), skip_zero=True)
    assert (dense(got, (9, 8)) == 2 * a @ b - 3 * c0).all()


@pytest.mark.parametrize("dims", [(9, 9, 9), (8, 9, 8), (9, 8, 8), (8, 8, 9), (13, 11, 7), (12, 12, 12)])
def test_odd_sizes(spark, dims):
    m, k, n = dims
    a, b = matrices(m, k, n)
    for multiply, more in ((peel_multiply, {}), (peel_multiply, {"static": True}), (overlap_multiply, {})):
        got = multiply(elem(spark, a), elem(spark, b), dims, truncate=4, **more)
        assert (dense(got, (m, n)) == a @ b).all()


def test_direct(spark):
    a, b = matrices(11, 6, 9)
    x, y = elem(spark, a), elem(spark, b)
    assert (dense(direct_elements(x, y), (11, 9)) == a @ b).all()
    assert (dense(direct_tiles(x, y, (11, 6, 9), (2, 4)), (11, 9)) == a @ b).all()
    assert (direct_local(x, y, (11, 6, 9)) == a @ b).all()
    with pytest.raises(ValueError, match="too large"):
        direct_local(x, y, (10**4, 10**4, 10**4))


@pytest.mark.parametrize("levels", [1, 2])
def test_serial_schedule(spark, levels):
    assert live_blocks() == (7, 15, 2) and cost.temporaries() == {"serial": 2, "parallel": 15}
    for step in SCHEDULE:
        assert step[0] in ("X", "Y", "C0", "C1", "C2", "C3")
    a, b = matrices(16, 16, 16)
    meta = MatrixMeta(16, 16, 4, 4, 2)
    store, stored = BlockStore(spark), []
    put = store.put
    store.put = lambda name, df: (put(name, df), stored.append(set(store.paths)))[0]
    c = serial_multiply(to_tiles(elem(spark, a), meta).tiles, to_tiles(elem(spark, b), meta).tiles, levels, 2, (4, 4, 4), store)
    assert (dense(from_tiles(TiledMatrix(c, meta)), (16, 16)) == a @ b).all()
    # after every step: per level at most two spare blocks and the four of the result; at the end only the result
    for names in stored:
        for node in {n.rpartition(".")[0] for n in names}:
            own = {n.rpartition(".")[2] for n in names if n.rpartition(".")[0] == node}
            assert own <= {"X", "Y", "C0", "C1", "C2", "C3"}
    assert set(store.paths) == {"C0", "C1", "C2", "C3"} and 0 < sum(store.sizes.values()) < store.peak
    assert {os.path.basename(p) for p in os.listdir(store.top.removeprefix("file:"))} == {os.path.basename(p) for p in store.paths.values()}


def test_long_inner_dimension_in_bounded_parts(spark):
    """Parts hold the sums of side * side tiles and the tiles of one inner index, whatever the inner size."""
    assert leaf.cuboid(16384, (64, 64, 64)) == (32, 128) and leaf.cuboid(4, (64, 64, 64)) == (4, 4)
    side, inner = leaf.cuboid(10**6, (64, 64, 64))
    assert 8 * side * side * 64 * 64 <= leaf.OUT_BYTES and 8 * side * inner * 64 * 128 <= leaf.IN_BYTES
    rng = np.random.default_rng(3)
    a, b = rng.integers(-9, 10, (6, 200)).astype(float), rng.integers(-9, 10, (200, 10)).astype(float)
    tiles = lambda x, r, c, names: [(0, i, j, x[i * r : (i + 1) * r, j * c : (j + 1) * c].T.ravel().tolist()) for i in range(x.shape[0] // r) for j in range(x.shape[1] // c) if (i + j) % 5] if names else None
    left = spark.createDataFrame(tiles(a, 2, 4, True), "path bigint, ti bigint, tk bigint, blk array<double>")
    right = spark.createDataFrame(tiles(b, 4, 5, True), "path bigint, tk bigint, tj bigint, blk array<double>")
    for k in range(0, 50):  # tiles that are missing are zero
        for i in range(3):
            if (i + k) % 5 == 0:
                a[2 * i : 2 * i + 2, 4 * k : 4 * k + 4] = 0
        for j in range(2):
            if (k + j) % 5 == 0:
                b[4 * k : 4 * k + 4, 5 * j : 5 * j + 5] = 0
    for part in ((1, 7), (2, 50), (3, 1), (64, 64)):
        got = np.zeros((6, 10))
        for r in leaf.leaf_products(left, right, (2, 4, 5), 50, part=part).collect():
            got[2 * r["ti"] : 2 * r["ti"] + 2, 5 * r["tj"] : 5 * r["tj"] + 5] += np.array(r["blk"]).reshape(5, 2).T
        assert (got == a @ b).all()


def test_counts_and_footprints(spark):
    assert [sum(cost.op_counts(a, 512, 3)[k] for a in (name,)) for name in RECIPES for k in (0, 1)] == [134217728, 133955584, 89915392, 95367168, 89915392, 94224384]
    for alg, total, worst in (("std8", 512, 8), ("fast18", 1000, 27), ("fast15", 1728, 64)):
        rows = locality.footprint_counts(spark, alg, 3).collect()
        assert sum(r["n_a"] for r in rows) == sum(r["n_b"] for r in rows) == total
        assert max(r["n_a"] for r in rows) == worst
        if alg == "fast18":
            assert all((r["n_a"] == 27) == (r["i"] == r["j"]) for r in rows)
    par = {a: cost.work_span(a, 1008, 4)[2] for a in RECIPES}
    assert 39 < par["std8"] < 43 and all(22 < par[a] < 25 for a in ("fast18", "fast15"))
    assert all(cost.critical_path(a, 1024, 4) < cost.work_span(a, 1024, 4)[1] for a in RECIPES)
    assert [locality.leaf_leading_dim("std8", "col", 1024, 64, 2), locality.leaf_leading_dim("fast15", "col", 1024, 64, 2), locality.leaf_leading_dim("fast15", "z", 1024, 64, 2)] == [1024, 256, 64]


def test_plans_and_chains():
    assert plan_product(1000, 1000, 1000).shape == (63, 63, 63) and plan_product(1200, 1200, 1200).shape == (38, 38, 38)
    lean = plan_product(2000, 64, 2000)
    assert len(lean.rows) > 1 and len(lean.inner) == 1
    assert chain_order([10, 1000, 2, 500]) == [(0, 0, 1), (0, 1, 2)]


def test_no_cartesian_and_pruned_scan(spark, tmp_path):
    from tilecurve.io.sink import write_tiles
    from tilecurve.io.source import read_tiles

    a, b = matrices(16, 16, 16)
    plan = gemm(elem(spark, a), elem(spark, b), (16, 16, 16), tile=(2, 4))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    meta = MatrixMeta(16, 16, 2, 2, 3, "hilbert")
    write_tiles(to_tiles(elem(spark, a), meta), str(tmp_path / "m"))
    back = read_tiles(spark, str(tmp_path / "m"), box=(0, 8, 0, 8))
    text = back.tiles._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in text and "s" in text.split("PushedFilters", 1)[1]
    assert back.meta == meta and (dense(from_tiles(back), (16, 16))[:8, :8] == a[:8, :8]).all()
