"""Queries over positions: curves, inverses, steps, dilation, bits, symmetry."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.layout import curves
from tilecurve.layout.canonical import col_offset, row_offset, split_index
from tilecurve.layout.tiling import MatrixMeta, layout_coords, layout_offset
from tilecurve.measures import locality

D = 5


def cells(spark: SparkSession, sf_dir: str, n: int = 32) -> DataFrame:
    """Cells that occur as (part, supplier) keys modulo n."""
    return spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(F.expr(f"l_partkey % {n}").alias("i"), F.expr(f"l_suppkey % {n}").alias("j")).distinct()


CELLS = "SELECT DISTINCT l_partkey % 32 AS i, l_suppkey % 32 AS j FROM lineitem"


def bit(x: str, b: str) -> str:
    return f"(({x} >> CAST({b} AS INTEGER)) & 1)"


def pair_sql(high: str, low: str, d: int) -> str:
    """Interleaved bits as a sum."""
    return " + ".join(f"({bit(high, str(b))} * {1 << (2 * b + 1)} + {bit(low, str(b))} * {1 << (2 * b)})" for b in range(d))


def gray_sql(x: str) -> str:
    return f"xor({x}, {x} >> 1)"


def curve_sql(curve: str, i: str, j: str, d: int) -> str:
    """Position on a bit curve: the written-out definition."""
    if curve == "z":
        return pair_sql(i, j, d)
    if curve == "u":
        return pair_sql(j, f"xor({i}, {j})", d)
    if curve == "x":
        return pair_sql(f"xor({i}, {j})", j, d)
    if curve == "gray":
        # bit b of the decoded number is the parity of all bits of the interleaved Gray codes from b up
        w = f"({pair_sql(gray_sql(i), gray_sql(j), d)})"
        return " + ".join(f"(bit_count({w} >> {b}) % 2) * {1 << b}" for b in range(2 * d))
    if curve == "row":
        return f"{i} * {1 << d} + {j}"
    return f"{j} * {1 << d} + {i}"


def hilbert_sql(source: str, d: int) -> str:
    """i, j, pos by a recursive walk over the levels."""
    rows = ", ".join(f"({k}, {q}, {curves.DIGIT['hilbert'][k][q]}, {curves.NEXT['hilbert'][k][q]})" for k in range(4) for q in range(4))
    return f"""WITH RECURSIVE cell AS ({source}), auto(state, q, digit, nxt) AS (VALUES {rows}),
walk AS (SELECT i, j, CAST({d - 1} AS BIGINT) AS b, CAST(0 AS BIGINT) AS state, CAST(0 AS BIGINT) AS pos FROM cell
 UNION ALL SELECT i, j, b - 1, CAST(nxt AS BIGINT), pos * 4 + digit FROM walk JOIN auto ON auto.state = walk.state AND q = {bit("i", "b")} * 2 + {bit("j", "b")} WHERE b >= 0)
SELECT i, j, pos FROM walk WHERE b = -1"""


def position_sql(curve: str, source: str, d: int) -> str:
    if curve == "hilbert":
        return hilbert_sql(source, d)
    return f"SELECT i, j, CAST({curve_sql(curve, 'i', 'j', d)} AS BIGINT) AS pos FROM ({source})"


def all_sql(d: int, layouts: tuple[str, ...]) -> str:
    n = 1 << d
    grid = f"SELECT CAST(a AS BIGINT) AS i, CAST(b AS BIGINT) AS j FROM range({n}) x(a), range({n}) y(b)"
    return " UNION ALL ".join(f"SELECT '{c}' AS layout, i, j, pos FROM ({position_sql(c, grid, d)})" for c in layouts)


QUERIES: dict = {}
SQL: dict = {}
for _c in ("row", "col", *curves.CURVES):
    QUERIES[f"pos_{_c}"] = lambda s, d, c=_c: cells(s, d).select("i", "j", curves.encode(F.col("i"), F.col("j"), D, c).alias("pos"))
    SQL[f"pos_{_c}"] = position_sql(_c, CELLS, D)
for _c in curves.CURVES:

    def _inverse(spark: SparkSession, sf_dir: str, c: str = _c) -> DataFrame:
        placed = cells(spark, sf_dir).select("i", "j", curves.encode(F.col("i"), F.col("j"), D, c).alias("pos"))
        i, j = curves.decode(F.col("pos"), D, c)
        return placed.select("i", "j", i.alias("i2"), j.alias("j2"))

    def _automaton(spark: SparkSession, sf_dir: str, c: str = _c) -> DataFrame:
        s, state = curves.walk(F.col("i"), F.col("j"), D, c)
        packed = curves.pack_state(s, state, D)
        back, _ = curves.unpack_state(packed, D)
        return cells(spark, sf_dir).select("i", "j", back.alias("pos"))

    QUERIES[f"pos_inverse_{_c}"] = _inverse
    SQL[f"pos_inverse_{_c}"] = f"SELECT i, j, i AS i2, j AS j2 FROM ({CELLS})"
    QUERIES[f"pos_automaton_{_c}"] = _automaton
    SQL[f"pos_automaton_{_c}"] = position_sql(_c, CELLS, D)


def pos_embedded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hilbert positions by appending a digit a level, as the recursion does."""
    packed = F.lit(0).cast("bigint")
    rows = cells(spark, sf_dir).withColumn("s", packed)
    for level in range(D):
        b = D - 1 - level
        q = F.expr(f"((i >> {b}) & 1) * 2 + ((j >> {b}) & 1)")
        rows = rows.withColumn("s", curves.descend(F.col("s"), q, level, "hilbert"))
    return rows.select("i", "j", curves.unpack_state(F.col("s"), D)[0].alias("pos"))


QUERIES["pos_embedded"] = pos_embedded
SQL["pos_embedded"] = position_sql("hilbert", CELLS, D)


def canonical_inverse(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tilecurve.layout.canonical import canonical_coords

    out = None
    for order, offset in (("row", row_offset), ("col", col_offset)):
        c = canonical_coords(offset(F.col("i"), F.col("j"), 32, 40), 32, 40, order)
        one = cells(spark, sf_dir).select(F.lit(order).alias("layout"), "i", "j", c["i"].alias("i2"), c["j"].alias("j2"))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["canonical_inverse"] = canonical_inverse
SQL["canonical_inverse"] = f"SELECT o AS layout, i, j, i AS i2, j AS j2 FROM ({CELLS}), (VALUES ('row'), ('col')) x(o)"


def tile_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    (ti, fi), (tj, fj) = split_index(F.col("i"), 17), split_index(F.col("j"), 23)
    return cells(spark, sf_dir, 200).select("i", "j", ti.alias("ti"), tj.alias("tj"), fi.alias("fi"), fj.alias("fj"))


QUERIES["tile_split"] = tile_split
SQL["tile_split"] = "SELECT i, j, i // 17 AS ti, j // 23 AS tj, i % 17 AS fi, j % 23 AS fj FROM (SELECT DISTINCT l_partkey % 200 AS i, l_suppkey % 200 AS j FROM lineitem)"

_META = MatrixMeta(48, 80, 3, 5, 4)


def _offsets(curve: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        meta = MatrixMeta(48, 80, 3, 5, 4, curve)
        placed = cells(spark, sf_dir).select("i", "j", layout_offset(F.col("i"), F.col("j"), meta).alias("pos"))
        i, j = layout_coords(F.col("pos"), meta)
        return placed.select("i", "j", "pos", i.alias("i2"), j.alias("j2"))

    return run


def _offset_sql(curve: str) -> str:
    tiles = "SELECT DISTINCT i // 3 AS i, j // 5 AS j FROM cells"
    return f"""WITH cells AS ({CELLS}), t AS ({position_sql(curve, "SELECT * FROM tiles_", 4).replace("WITH RECURSIVE", "WITH RECURSIVE", 1)})
SELECT c.i, c.j, t.pos * 15 + (c.j % 5) * 3 + c.i % 3 AS pos, c.i AS i2, c.j AS j2 FROM cells c JOIN t ON t.i = c.i // 3 AND t.j = c.j // 5""".replace("SELECT * FROM tiles_", tiles)


for _c in ("z", "hilbert", "gray"):
    QUERIES[f"layout_offset_{_c}"] = _offsets(_c)
    SQL[f"layout_offset_{_c}"] = _offset_sql(_c)

_ALL = ("row", "col", *curves.CURVES)
_PLACED = all_sql(D, _ALL)
_STEPS = f"""SELECT layout, axis, step, count(*) AS cnt FROM (
 SELECT layout, 'column' AS axis, pos - lag(pos) OVER (PARTITION BY layout, i ORDER BY j) AS step FROM ({_PLACED})
 UNION ALL SELECT layout, 'row', pos - lag(pos) OVER (PARTITION BY layout, j ORDER BY i) FROM ({_PLACED})) WHERE step IS NOT NULL GROUP BY 1, 2, 3"""
QUERIES["neighbour_steps"] = lambda s, d: locality.neighbour_steps(locality.positions(s, D))
SQL["neighbour_steps"] = _STEPS
QUERIES["dilation"] = lambda s, d: locality.dilation(locality.positions(s, D))
SQL["dilation"] = f"SELECT layout, axis, CAST(sum(abs(step) * cnt) AS BIGINT) AS sum_step, max(abs(step)) AS max_step, CAST(sum(cnt) AS BIGINT) AS cnt FROM ({_STEPS}) GROUP BY 1, 2"
QUERIES["curve_jumps"] = lambda s, d: locality.curve_jumps(locality.positions(s, 3))
SQL["curve_jumps"] = f"""SELECT layout, max(g) AS max_jump, count(*) FILTER (g = 1) AS unit_steps FROM (SELECT layout, abs(i - lag(i) OVER w) + abs(j - lag(j) OVER w) AS g
 FROM ({all_sql(3, _ALL)}) WINDOW w AS (PARTITION BY layout ORDER BY pos)) GROUP BY 1"""
QUERIES["orientations"] = lambda s, d: locality.orientations(locality.positions(s, D, curves.CURVES))
SQL["orientations"] = "SELECT * FROM (VALUES ('u', CAST(1 AS BIGINT)), ('x', 1), ('z', 1), ('gray', 2), ('hilbert', 4)) t(layout, n_patterns)"
QUERIES["gray_half_swap"] = lambda s, d: locality.gray_half_swap(s, 3)
SQL["gray_half_swap"] = f"""WITH c AS (SELECT (i // 4) * 2 + j // 4 AS quadrant, i % 4 AS i, j % 4 AS j, pos % 16 AS s FROM ({all_sql(3, ("gray",))}))
SELECT c.quadrant, count(*) FILTER (c.s = f.s) AS same, count(*) FILTER (c.s = (f.s + 8) % 16) AS swapped FROM c JOIN c f ON f.quadrant = 0 AND f.i = c.i AND f.j = c.j GROUP BY 1"""
QUERIES["bit_locality"] = lambda s, d: locality.bit_locality(s, 4)
_P4 = all_sql(4, curves.CURVES)
SQL["bit_locality"] = f"""WITH p AS ({_P4}), f AS (SELECT layout AS curve, 'i' AS axis, u, a.pos AS x, b.pos AS y FROM p a JOIN range(4) r(u) ON true JOIN p b USING (layout) WHERE b.i = xor(a.i, CAST(1 << u AS BIGINT)) AND b.j = a.j
 UNION ALL SELECT layout, 'j', u, a.pos, b.pos FROM p a JOIN range(4) r(u) ON true JOIN p b USING (layout) WHERE b.j = xor(a.j, CAST(1 << u AS BIGINT)) AND b.i = a.i)
SELECT curve, axis, CAST(u AS BIGINT) AS u, CAST(min(b) AS BIGINT) AS lowest, CAST(max(b) AS BIGINT) AS highest FROM f JOIN range(8) s(b) ON (xor(x, y) >> CAST(b AS INTEGER)) & 1 = 1 GROUP BY 1, 2, 3"""


def incremental_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Steps inside tiles of 3 by 5 on the hilbert layout: 1 down, the tile height to the right."""
    meta = MatrixMeta(48, 80, 3, 5, 4, "hilbert")
    grid = spark.range(48 * 80).select(F.expr("id div 80").alias("i"), F.expr("id % 80").alias("j"))
    placed = grid.select(F.concat_ws("/", F.expr("i div 3"), F.expr("j div 5")).alias("layout"), "i", "j", layout_offset(F.col("i"), F.col("j"), meta).alias("pos"))
    return locality.neighbour_steps(placed).groupBy("axis", "step").agg(F.sum("cnt").alias("cnt"))


QUERIES["incremental_steps"] = incremental_steps
SQL["incremental_steps"] = "SELECT * FROM (VALUES ('row', CAST(1 AS BIGINT), CAST(256 * 2 * 5 AS BIGINT)), ('column', 3, 256 * 3 * 4)) t(axis, step, cnt)"
QUERIES["position_table"] = lambda s, d: locality.positions(s, 2)
SQL["position_table"] = all_sql(2, _ALL)
