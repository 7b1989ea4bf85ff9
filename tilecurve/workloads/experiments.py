"""The experiments, re-expressed: each returns a DataFrame of measurements (or of positions).

Sizes are parameters; the defaults are the ones the measurements are reported for, `smoke` ones
run in seconds.  Operands are whole-number folds of lineitem, converted inside the timed region.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession

from tilecurve.baselines.direct import direct_tiles
from tilecurve.baselines.odd_sizes import overlap_multiply, peel_multiply
from tilecurve.durable import BlockStore
from tilecurve.layout.curves import LAYOUTS
from tilecurve.layout.tiling import MatrixMeta, TiledMatrix, cluster, from_tiles, to_tiles
from tilecurve.measures import cost, locality
from tilecurve.measures.timing import seconds, stage_metrics, timed
from tilecurve.multiply.gemm import gemm, plan_product
from tilecurve.multiply.leaf import KERNELS
from tilecurve.multiply.recipes import RECIPES
from tilecurve.multiply.serial import serial_multiply
from tilecurve.workloads import sources as src

SMOKE = (64, 128)
FULL = (500, 1000, 1200)
COLUMNS = "workload string, alg string, layout string, n bigint, t bigint, d bigint, cores bigint, variant string, seconds double"


class Bench:
    """Operands held once; measurements gathered as rows."""

    def __init__(self, spark: SparkSession, sf_dir: str, workload: str, repeats: int = 3):
        self.spark, self.sf_dir, self.workload, self.repeats = spark, sf_dir, workload, repeats
        self.rows: list[tuple] = []
        self._held: dict[tuple, DataFrame] = {}

    def operand(self, query: str) -> DataFrame:
        if query not in self._held:
            df = src.load(self.spark, self.sf_dir, query).persist()
            df.count()
            self._held[query] = df
        return self._held[query]

    def square(self, n: int) -> tuple[DataFrame, DataFrame]:
        return self.operand(src.fold_a(n)), self.operand(src.fold_b(n))

    def take(self, make: Callable[[], DataFrame], n: int, alg: str, layout: str, t: int = 0, d: int = 0, variant: str = "") -> float:
        # mean of ten below 500 and minimum of three above; one run each where one is asked for
        s = timed(make, n, self.repeats, 10 if self.repeats >= 3 else self.repeats)
        self.rows.append((self.workload, alg, layout, n, t, d, self.spark.sparkContext.defaultParallelism, variant, s))
        return s

    def result(self) -> DataFrame:
        for df in self._held.values():
            df.unpersist()
        return self.spark.createDataFrame(self.rows, COLUMNS)


def sweep_layout_algorithm(spark: SparkSession, sf_dir: str, ns: Iterable[int] = SMOKE, layouts: Iterable[str] = LAYOUTS, repeats: int = 3, levels: int | None = None) -> DataFrame:
    """Recipes by layouts by sizes; run under local[1..4] for the scaling curves."""
    b = Bench(spark, sf_dir, "layout_algorithm", repeats)
    for n in ns:
        x, y = b.square(n)
        plan = plan_product(n, n, n)
        for alg in RECIPES:
            for layout in layouts:
                b.take(lambda: gemm(x, y, (n, n, n), algorithm=alg, layout=layout, levels=levels), n, alg, layout, plan.shape[0], plan.d)  # noqa: B023
        b.take(lambda: direct_tiles(x, y, (n, n, n)), n, "direct", "col", variant="direct")  # noqa: B023
    return b.result()


def sweep_tile(spark: SparkSession, sf_dir: str, n: int = 1024, tiles: Iterable[int] = (1, 2, 4, 6, 8, 12, 16, 24, 32, 48, 64, 96, 128, 192, 256, 384, 512), repeats: int = 3) -> DataFrame:
    """The size at which the recursion stops; std8 on z, no padding, n = 1024 and 1536.  Tiles that do not halve n
    exactly are left out; tile 1 is the product of elements.  variant `direct`: one block product."""
    b = Bench(spark, sf_dir, "tile_size", repeats)
    x, y = b.square(n)
    for t in tiles:
        if n % t == 0 and (n // t) & (n // t - 1) == 0:
            options = {"leaf": "elements", "levels": 0} if t == 1 else {}
            b.take(lambda: gemm(x, y, (n, n, n), algorithm="std8", tile=t, **options), n, "std8", "z", t, (n // t).bit_length() - 1)  # noqa: B023
    b.take(lambda: direct_tiles(x, y, (n, n, n)), n, "direct", "col", variant="direct")
    return b.result()


def sweep_robustness(spark: SparkSession, sf_dir: str, ns: Iterable[int] = range(1000, 1049, 8), repeats: int = 3) -> DataFrame:
    """Times over neighbouring sizes; timing.fluctuation sums them up."""
    b = Bench(spark, sf_dir, "robustness", repeats)
    for n in ns:
        x, y = b.square(n)
        for alg in ("std8", "fast18"):
            for layout in ("col", "z"):
                b.take(lambda: gemm(x, y, (n, n, n), algorithm=alg, layout=layout, levels=1), n, alg, layout)  # noqa: B023
    return b.result()


def padding_study(spark: SparkSession, sizes: Iterable[int] = range(150, 1025)) -> DataFrame:
    """Padded size and padded volume a policy."""
    rows = [(p, m, cost.padded(p, m), (cost.padded(p, m) / m) ** 3) for m in sizes for p in ("range", "fixed", "pow2")]
    return spark.createDataFrame(rows, "policy string, m bigint, padded bigint, work_ratio double")


def padded_products(spark: SparkSession, sf_dir: str, ns: Iterable[int] = (150, 257), repeats: int = 3) -> DataFrame:
    """W5, timed: tile range against fixed tiles."""
    b = Bench(spark, sf_dir, "padding", repeats)
    for n in ns:
        x, y = b.square(n)
        for variant, tile in (("range", None), ("fixed", 32)):
            b.take(lambda: gemm(x, y, (n, n, n), algorithm="fast15", tile=tile, levels=1), n, "fast15", "z", variant=variant)  # noqa: B023
    return b.result()


def lean_wide(spark: SparkSession, sf_dir: str, repeats: int = 1) -> DataFrame:
    """Embeddings times their transpose and the other way round."""
    b = Bench(spark, sf_dir, "lean_wide", repeats)
    e = b.operand(src.EMBQ)
    m = e.count() // 64
    for variant, dims, ta, tb in (("lean_wide", (m, 64, m), False, True), ("wide_lean", (64, m, 64), True, False)):
        b.take(lambda: gemm(e, e, dims, trans_a=ta, trans_b=tb), m, "fast15", "z", variant=variant)  # noqa: B023
    return b.result()


def shape_pairs(spark: SparkSession, sf_dir: str, repeats: int = 1) -> DataFrame:
    """The nine pairs of shapes."""
    from tilecurve.workloads.query_products import QUERIES

    b = Bench(spark, sf_dir, "shape_pairs", repeats)
    for name in sorted(q for q in QUERIES if q.startswith("mm_shape_")):
        b.take(lambda: QUERIES[name](spark, sf_dir), 0, "fast18", "z", variant=name.removeprefix("mm_shape_"))  # noqa: B023
    return b.result()


def _serial(x: DataFrame, y: DataFrame, n: int, layout: str = "z", store: BlockStore | None = None) -> DataFrame:
    """The memory-saving schedule, one level; operands lie in the shared folder in the order of the layout."""
    plan = plan_product(n, n, n, panels=False)
    t, levels = plan.shape[0], min(1, plan.d)
    meta = MatrixMeta(n, n, t, t, plan.d, layout)
    store = store or BlockStore(x.sparkSession)
    a, b = (store.put(name, cluster(to_tiles(e, meta), 4).tiles) for name, e in (("A", x), ("B", y)))
    c = serial_multiply(a, b, levels, plan.d, plan.shape, store)
    return from_tiles(TiledMatrix(c, meta))


def compare_serial(spark: SparkSession, sf_dir: str, ns: Iterable[int] = (150, 151), repeats: int = 3, truncate: int = 64, serial: bool = True) -> DataFrame:
    """Padded against peeling and overlapping, which recurse down to `truncate`; the memory-saving schedule on z and col.

    timing.ratio_to(rows, "peel") gives the published ratios.
    """
    b = Bench(spark, sf_dir, "serial", repeats)
    for n in ns:
        x, y = b.square(n)
        b.take(lambda: gemm(x, y, (n, n, n), algorithm="fast15"), n, "padded", "z")  # noqa: B023
        for layout in ("z", "col") if serial else ():
            b.take(lambda: _serial(x, y, n, layout), n, "serial", layout)  # noqa: B023
        b.take(lambda: peel_multiply(x, y, (n, n, n), truncate), n, "peel", "row")  # noqa: B023
        b.take(lambda: overlap_multiply(x, y, (n, n, n), truncate), n, "overlap", "row")  # noqa: B023
    return b.result()


def compare_rectangular(spark: SparkSession, sf_dir: str, ms: Iterable[int] = (150,), inner: int = 1000, repeats: int = 1, truncate: int = 64) -> DataFrame:
    """M by inner times inner by m."""
    b = Bench(spark, sf_dir, "rectangular", repeats)
    for m in ms:
        x, y = b.operand(src.fold(m, inner)), b.operand(src.fold(inner, m, "b"))
        dims = (m, inner, m)
        b.take(lambda: gemm(x, y, dims, algorithm="fast15"), m, "padded", "z")  # noqa: B023
        b.take(lambda: peel_multiply(x, y, dims, truncate), m, "peel", "row")  # noqa: B023
        b.take(lambda: overlap_multiply(x, y, dims, truncate), m, "overlap", "row")  # noqa: B023
    return b.result()


def conversion_share(spark: SparkSession, sf_dir: str, ns: Iterable[int] = SMOKE, repeats: int = 3) -> DataFrame:
    """Time of conversion alone and of the whole product; timing.part_of gives the share."""
    b = Bench(spark, sf_dir, "conversion", repeats)
    for n in ns:
        x, y = b.square(n)
        plan = plan_product(n, n, n)
        meta = MatrixMeta(n, n, plan.shape[0], plan.shape[2], plan.d)
        b.take(lambda: from_tiles(to_tiles(x, meta)).unionByName(from_tiles(to_tiles(y, meta))), n, "convert", "z", variant="convert")  # noqa: B023
        b.take(lambda: gemm(x, y, (n, n, n)), n, "fast15", "z", variant="whole")  # noqa: B023
    return b.result()


def leaf_ablation(spark: SparkSession, sf_dir: str, ns: Iterable[int] = (64,), algs: Iterable[str] = ("std8", "fast15"), repeats: int = 1) -> DataFrame:
    """Leaf kernels."""
    b = Bench(spark, sf_dir, "leaf", repeats)
    for n in ns:
        x, y = b.square(n)
        for alg in algs:
            for leaf in KERNELS:
                b.take(lambda: gemm(x, y, (n, n, n), algorithm=alg, leaf=leaf, levels=1, tile=(9, 16)), n, alg, "z", variant=leaf)  # noqa: B023
    return b.result()


def work_span_table(spark: SparkSession, n: int = 1008, d: int = 4) -> DataFrame:
    """Work, span and their ratio for a whole call, and the depth that the recipe alone imposes."""
    rows = [(a, *map(float, cost.work_span(a, n, d)), cost.critical_path(a, n, d)) for a in RECIPES]
    return spark.createDataFrame(rows, "alg string, work double, span double, parallelism double, critical_path double")


def locality_picture(spark: SparkSession, alg: str, levels: int = 3) -> DataFrame:
    """Elements of A and B behind each element of the result."""
    return locality.footprint(spark, alg, levels)


def layout_picture(spark: SparkSession, layout: str, d: int = 3) -> str:
    """Positions as text."""
    n = 1 << d
    rows = locality.positions(spark, d, (layout,)).collect()
    at = {(r["i"], r["j"]): r["pos"] for r in rows}
    width = len(str(n * n - 1)) + 1
    return "\n".join("".join(f"{at[i, j]:{width}d}" for j in range(n)) for i in range(n))


def gemm_options(spark: SparkSession, sf_dir: str, n: int = 96) -> DataFrame:
    """Alpha, beta and the four pairs of transposes."""
    b = Bench(spark, sf_dir, "options", 1)
    x, y = b.square(n)
    for ta in (False, True):
        for tb in (False, True):
            b.take(lambda: gemm(x, y, (n, n, n), c=x, alpha=2.0, beta=3.0, trans_a=ta, trans_b=tb), n, "fast15", "z", variant="nt"[ta] + "nt"[tb])  # noqa: B023
    return b.result()


def addressing_ablation(spark: SparkSession, sf_dir: str, n: int = 128, repeats: int = 3) -> DataFrame:
    """Conversion to tiles with positions worked out once an element, once a tile, or a digit a level."""
    b = Bench(spark, sf_dir, "addressing", repeats)
    x, _ = b.square(n)
    t, d = plan_product(n, n, n).shape[0], plan_product(n, n, n).d
    for layout in ("z", "hilbert"):
        meta = MatrixMeta(n, n, t, t, d, layout)
        for variant in ("naive", "incremental", "embedded"):
            b.take(lambda: to_tiles(x, meta, addressing=variant).tiles, n, "convert", layout, t, d, variant)  # noqa: B023
    return b.result()


def space_ablation(spark: SparkSession, sf_dir: str, n: int = 128) -> DataFrame:
    """Spare blocks of the two schedules, the bytes that were live at most, and times.

    The parallel schedule's bytes are what its two expansions and its products hold: 7/4 of each matrix.
    """
    x, y = src.load(spark, sf_dir, src.fold_a(n)), src.load(spark, sf_dir, src.fold_b(n))
    spare, store = cost.temporaries(), BlockStore(spark)
    took = seconds(lambda: _serial(x, y, n, store=store))
    plan = plan_product(n, n, n, panels=False)
    matrix = 8 * (plan.shape[0] << plan.d) ** 2
    rows = [("parallel", spare["parallel"], 3 * 7 * matrix // 4, seconds(lambda: gemm(x, y, (n, n, n), levels=1))), ("serial", spare["serial"], store.peak, took)]
    return spark.createDataFrame(rows, "schedule string, spare_blocks bigint, peak_bytes bigint, seconds double")


def communication(spark: SparkSession, sf_dir: str, n: int = 256) -> DataFrame:
    """Rows and bytes that each stage of a product writes into exchanges, by recipe and levels."""
    x, y = src.load(spark, sf_dir, src.fold_a(n)), src.load(spark, sf_dir, src.fold_b(n))
    rows = []
    for alg in RECIPES:
        for levels in (0, 1, 2):
            for m in stage_metrics(spark, lambda: gemm(x, y, (n, n, n), algorithm=alg, levels=levels)):  # noqa: B023
                rows.append((alg, levels, m["stage"], m["tasks"], m["rows_written"], m["bytes_written"]))
    return spark.createDataFrame(rows, "alg string, levels bigint, stage bigint, tasks bigint, rows_written bigint, bytes_written bigint")
