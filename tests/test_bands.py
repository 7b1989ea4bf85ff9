"""Products by bands against numpy, with bands, blocks and strips small enough that all of them are cut."""

from __future__ import annotations

import numpy as np
import pytest

from tests.test_products import dense, elem, matrices
from tilecurve.multiply import bands
from tilecurve.multiply.gemm import gemm, gram_elements, gram_sums, gram_top
from tilecurve.workloads import catalogue


def sparse(m: int, k: int, share: float, seed: int = 3) -> np.ndarray:
    rng = np.random.default_rng(seed)
    return np.where(rng.random((m, k)) < share, rng.integers(-9, 10, (m, k)), 0).astype(float)


@pytest.fixture(params=[0.0, 15.0, 1e6])
def small_parts(request, monkeypatch):
    """The parameter makes strips expanded, as is cheaper, or dense."""
    monkeypatch.setattr(bands, "band_rows", lambda m, size: 16)
    monkeypatch.setattr(bands, "inner_block", lambda k: 32)
    monkeypatch.setattr(bands, "SPARSE_NS", request.param)
    monkeypatch.setattr(bands, "STRIP", 64)
    monkeypatch.setattr(bands, "PACK_CELLS", 100)


@pytest.mark.parametrize("shape", [(70, 20, 0.9), (70, 200, 0.05), (1, 1, 1.0)])
def test_gram_by_bands(spark, small_parts, shape):
    x = sparse(*shape)
    want = x @ x.T
    cells = elem(spark, x)
    found = gram_elements(cells).collect()
    assert {(r["i"], r["j"]): r["v"] for r in found} == {(i, j): want[i, j] for i, j in zip(*np.nonzero(want), strict=True)}
    assert len(found) == np.count_nonzero(want)
    np.testing.assert_array_equal(dense(gram_elements(cells, upper=True), want.shape), np.triu(want, 1))


@pytest.mark.parametrize("share", [0.9, 0.1])
def test_row_sums_and_best_by_bands(spark, small_parts, share):
    x = sparse(60, 50, share)
    x[7] = x[33] = x[50]  # ties
    x[20] = 0
    g = x @ x.T
    off = g - np.diag(np.diag(g))
    sums = {r["i"]: (r["others"], r["total"]) for r in gram_sums(elem(spark, x)).collect()}
    assert sums == {i: (np.count_nonzero(off[i]), off[i].sum()) for i in range(60) if off[i].any()}
    best = {(r["i"], r["rank"]): (r["j"], r["v"]) for r in gram_top(elem(spark, x), 4).collect()}
    want = {}
    for i in range(60):
        order = sorted((j for j in range(60) if off[i, j]), key=lambda j: (-off[i, j], j))
        want |= {(i, n + 1): (j, off[i, j]) for n, j in enumerate(order[:4])}
    assert best == want


@pytest.mark.parametrize("turned", [(False, False), (True, False), (False, True), (True, True)])
def test_skip_zero_by_bands(spark, small_parts, turned):
    a, b = sparse(50, 90, 0.1), sparse(90, 70, 0.1, 4)
    a[:, 32:64] = 0  # an inner block only the right operand has
    left, right = (a.T if turned[0] else a), (b.T if turned[1] else b)
    found = gemm(elem(spark, left), elem(spark, right), (50, 90, 70), algorithm="std8", skip_zero=True, trans_a=turned[0], trans_b=turned[1])
    np.testing.assert_array_equal(dense(found, (50, 70)), a @ b)


def test_repeated_cells_and_nulls_by_bands(spark):
    rows = [(0, 1, 2.0), (0, 1, 3.0), (2, 1, 1.0), (2, 0, None), (3, 5, 4.0)]
    cells = spark.createDataFrame(rows, "i bigint, j bigint, v double")
    assert {(r["i"], r["j"]): r["v"] for r in gram_elements(cells).collect()} == {(0, 0): 25.0, (0, 2): 5.0, (2, 0): 5.0, (2, 2): 1.0, (3, 3): 16.0}
    assert gram_elements(cells.where("i > 9")).isEmpty()


def test_packs_go_only_where_their_inner_block_is(spark):
    """16 copies of one matrix with keys of their own, two copies a band: no pack leaves its band."""
    cells = spark.range(4096 * 16).selectExpr("id div 32 AS i", "(id div 4096) * 1024 + id % 32 AS k", "1.0D AS v")
    sent = bands.deal(cells, None, True).packs.select("gi", "gj", "kk", "n").collect()
    assert {(r["gi"], r["gj"], r["kk"]) for r in sent} == {(c // 2, c // 2, c) for c in range(16)}
    assert sum(r["n"] for r in sent) == 4096 * 16


def dealt(monkeypatch) -> list:
    """What is dealt out from now on."""
    seen, deal = [], bands.deal
    monkeypatch.setattr(bands, "deal", lambda *a: seen.append(deal(*a)) or seen[-1])
    return seen


@pytest.mark.parametrize("values", [3, 1000])
def test_best_of_rows_and_columns_from_half_the_parts(spark, monkeypatch, values):
    """Bands of several strips and more columns than a sample's; with three values nearly all products are ties."""
    monkeypatch.setattr(bands, "band_rows", lambda m, size: 200)
    monkeypatch.setattr(bands, "STRIP", 200 * 16)
    x = np.random.default_rng(5).integers(-values, values, (450, 6)).astype(float)
    x[300:] = np.sort(x[300:], axis=0)  # products that grow with the row
    x[10], x[440, 1:] = 0, 0
    g = x @ x.T
    np.fill_diagonal(g, 0)
    seen = dealt(monkeypatch)
    found = {(r["i"], r["rank"]): (r["j"], r["v"]) for r in gram_top(elem(spark, x), 5).collect()}
    want = {}
    for i in range(450):
        order = sorted((j for j in range(450) if g[i, j]), key=lambda j: (-g[i, j], j))
        want |= {(i, n + 1): (j, g[i, j]) for n, j in enumerate(order[:5])}
    assert found == want
    assert seen[0].packs.where("gi > gj").isEmpty()


def test_single_precision_only_where_it_is_exact(spark):
    kind = lambda *rows: bands.exact_kind(*[(np.arange(len(v)), np.array(v, float)) for v in rows])
    assert kind([2000, 3], [-2000]) is np.float32
    assert kind([5000], [5000]) is kind([0.5], [1]) is kind([float(1 << 25)], [0]) is np.float64
    x = np.full((70, 40), 4099.0)
    assert set(np.unique(dense(gram_elements(elem(spark, x)), (70, 70)))) == {40 * 4099.0**2}
    x = np.full((70, 40), 500.0)  # each product is exact, the sum of a row's is not
    assert {(r["others"], r["total"]) for r in gram_sums(elem(spark, x + np.arange(70)[:, None] % 2)).collect()} == {(69, float(40 * 500 * (34 * 500 + 35 * 501))), (69, float(40 * 501 * (35 * 500 + 34 * 501)))}


@pytest.mark.parametrize("algorithm", ("std8", "fast18", "fast15"))
def test_recipe_inside_a_task(algorithm):
    for m, k, n in ((8, 8, 8), (7, 5, 9), (1, 6, 4), (33, 64, 130)):
        a, b = matrices(m, k, n)
        for levels in range(4):
            np.testing.assert_array_equal(bands.recipe_product(a, b, algorithm, levels), a @ b)


@pytest.mark.parametrize("turned", [(False, False), (True, False), (False, True), (True, True)])
def test_panels_of_both_sides_travel_by_bands(spark, monkeypatch, turned):
    """200 by 4 by 180 is cut in dozens of panels a side; a row goes to each band of columns, not to each panel."""
    a, b = matrices(200, 4, 180)
    a[150], b[:, 7] = 0, 0
    left, right = (a.T if turned[0] else a), (b.T if turned[1] else b)
    monkeypatch.setattr(bands, "band_rows", lambda m, size: 64)
    seen = dealt(monkeypatch)
    c = elem(spark, a[:, :3][:180])
    found = gemm(elem(spark, left), elem(spark, right), (200, 4, 180), c=c, alpha=2.0, beta=3.0, tile=(3, 8), algorithm="fast18", trans_a=turned[0], trans_b=turned[1])
    want = 2 * (a @ b)
    want[:180, :3] += 3 * a[:180, :3]
    np.testing.assert_array_equal(dense(found, (200, 180)), want)
    sent = {r["of"]: r["n"] for r in seen[0].packs.groupBy("of").sum("n").withColumnRenamed("sum(n)", "n").collect()}
    assert sent == {1: 3 * np.count_nonzero(a), 0: 4 * np.count_nonzero(b)}
    inside = gemm(elem(spark, left), elem(spark, right), (190, 3, 170), tile=(3, 8), trans_a=turned[0], trans_b=turned[1])
    np.testing.assert_array_equal(dense(inside, (190, 170)), a[:190, :3] @ b[:3, :170])


@pytest.mark.parametrize("upper", (False, True))
def test_whole_numbers_leave_the_tasks(spark, small_parts, upper):
    x = sparse(70, 20, 0.5)
    found = gram_elements(elem(spark, x), upper, whole=True)
    assert dict(found.dtypes) == {"i": "bigint", "j": "bigint", "v": "bigint"}
    np.testing.assert_array_equal(dense(found, (70, 70)), np.triu(x @ x.T, 1) if upper else x @ x.T)


@pytest.mark.parametrize("name", ("doc_similarity", "user_cooccurrence", "page_tag_similarity"))
def test_similarities_are_not_worked_over_row_by_row(spark, sf_dir, name):
    """Names, types and zeros are settled in the task that forms the product: above it the plan only renames."""
    plan = catalogue.QUERIES[name](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString().split("MapInArrow")[0]
    assert "round" not in plan and "cast" not in plan and "Filter" not in plan


def test_lean_by_wide_panels_are_sent_as_packs(spark, sf_dir):
    plan = catalogue.QUERIES["mm_panels_lean_wide"](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
    assert "blk" not in plan and "pos" in plan
