"""How layouts place neighbours, quadrants and boxes; what recipes read for each result element."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecurve.layout import curves
from tilecurve.layout.canonical import div
from tilecurve.multiply.recipes import RECIPES, table


def grid(spark: SparkSession, d: int) -> DataFrame:
    """All cells (i, j) of a grid of 2**d a side."""
    n = 1 << d
    return spark.range(n * n).select(F.expr(f"id div {n}").alias("i"), F.expr(f"id % {n}").alias("j"))


def positions(spark: SparkSession, d: int, layouts: tuple[str, ...] = ("row", *curves.LAYOUTS)) -> DataFrame:
    """layout, i, j, pos."""
    cells, out = grid(spark, d), None
    for name in layouts:
        one = cells.select(F.lit(name).alias("layout"), "i", "j", curves.encode(F.col("i"), F.col("j"), d, name).alias("pos"))
        out = one if out is None else out.unionByName(one)
    return out


def neighbour_steps(placed: DataFrame) -> DataFrame:
    """layout, axis, step, cnt: position differences of cells one apart.  placed: layout, i, j, pos."""
    across, down = Window.partitionBy("layout", "i").orderBy("j"), Window.partitionBy("layout", "j").orderBy("i")
    right = placed.select("layout", F.lit("column").alias("axis"), (F.col("pos") - F.lag("pos").over(across)).alias("step"))
    below = placed.select("layout", F.lit("row").alias("axis"), (F.col("pos") - F.lag("pos").over(down)).alias("step"))
    return right.unionByName(below).where("step IS NOT NULL").groupBy("layout", "axis", "step").agg(F.count("*").alias("cnt"))


def dilation(placed: DataFrame) -> DataFrame:
    """layout, axis, sum_step, max_step, cnt of absolute steps; the mean is sum_step / cnt."""
    steps = neighbour_steps(placed).withColumn("step", F.abs("step"))
    return steps.groupBy("layout", "axis").agg(F.sum(F.col("step") * F.col("cnt")).alias("sum_step"), F.max("step").alias("max_step"), F.sum("cnt").alias("cnt"))


def curve_jumps(placed: DataFrame) -> DataFrame:
    """layout, max_jump, unit_steps: Manhattan distances of cells that follow each other."""
    by = Window.partitionBy("layout").orderBy("pos")
    jump = F.abs(F.col("i") - F.lag("i").over(by)) + F.abs(F.col("j") - F.lag("j").over(by))
    return placed.withColumn("jump", jump).groupBy("layout").agg(F.max("jump").alias("max_jump"), F.count_if(F.col("jump") == 1).alias("unit_steps"))


def bit_locality(spark: SparkSession, d: int) -> DataFrame:
    """curve, axis, u, lowest, highest: bits of the position that change with bit u of an index."""
    out = None
    for name in curves.CURVES:
        for u in range(d):
            for axis in ("i", "j"):
                flip = lambda c, a=axis, u=u: F.col(c).bitwiseXOR(F.lit(1 << u).cast("bigint")) if c == a else F.col(c)
                gap = curves.encode(F.col("i"), F.col("j"), d, name).bitwiseXOR(curves.encode(flip("i"), flip("j"), d, name))
                bits = F.filter(F.sequence(F.lit(0), F.lit(2 * d - 1)), lambda b: F.call_function("bit_get", F.col("gap"), b) == 1)
                one = grid(spark, d).select(gap.alias("gap")).distinct().select(F.array_min(bits).alias("lo"), F.array_max(bits).alias("hi"))
                one = one.agg(F.min("lo").cast("bigint").alias("lowest"), F.max("hi").cast("bigint").alias("highest"))
                one = one.select(F.lit(name).alias("curve"), F.lit(axis).alias("axis"), F.lit(u).cast("bigint").alias("u"), "lowest", "highest")
                out = one if out is None else out.unionByName(one)
    return out


def orientations(placed: DataFrame) -> DataFrame:
    """layout, n_patterns: distinct orders of the cells of aligned 2 by 2 squares."""
    squares = placed.groupBy("layout", div(F.col("i"), 2).alias("a"), div(F.col("j"), 2).alias("b")).agg(F.min("pos").alias("lo"))
    met = placed.withColumn("a", div(F.col("i"), 2)).withColumn("b", div(F.col("j"), 2)).join(squares, ["layout", "a", "b"])
    one = met.groupBy("layout", "a", "b").agg(F.array_sort(F.collect_list(F.struct(F.expr("i % 2"), F.expr("j % 2"), F.col("pos") - F.col("lo")))).alias("pattern"))
    return one.groupBy("layout").agg(F.count_distinct("pattern").alias("n_patterns"))


def gray_half_swap(spark: SparkSession, d: int) -> DataFrame:
    """quadrant, same, swapped: cells whose order in the quadrant is the NW one, or that turned by half."""
    h, size = 1 << (d - 1), 1 << (2 * d - 2)
    low = curves.encode(F.col("i"), F.col("j"), d, "gray").bitwiseAND(F.lit(size - 1).cast("bigint"))
    cells = grid(spark, d).select((F.expr(f"i div {h}") * 2 + F.expr(f"j div {h}")).alias("quadrant"), F.expr(f"i % {h}").alias("i"), F.expr(f"j % {h}").alias("j"), low.alias("s"))
    first = cells.where("quadrant = 0").select("i", "j", F.col("s").alias("s0"))
    met = cells.join(first, ["i", "j"])
    return met.groupBy("quadrant").agg(F.count_if(F.col("s") == F.col("s0")).alias("same"), F.count_if(F.col("s") == (F.col("s0") + size // 2) % size).alias("swapped"))


def shared_blocks(placed: DataFrame, block: int, quadrant: int) -> DataFrame:
    """layout, n_blocks, n_shared: storage blocks of `block` positions that hold more than one quadrant of `quadrant` cells a side."""
    each = placed.groupBy("layout", div(F.col("pos"), block).alias("block")).agg(F.count_distinct(div(F.col("i"), quadrant), div(F.col("j"), quadrant)).alias("quadrants"))
    return each.groupBy("layout").agg(F.count("*").alias("n_blocks"), F.count_if(F.col("quadrants") > 1).alias("n_shared"))


def quadrant_spread(tiles: DataFrame, d: int, level: int) -> DataFrame:
    """quadrant, partitions: in how many partitions each quadrant of a stored matrix lies."""
    q = curves.interleave(F.shiftright("ti", d - level), F.shiftright("tj", d - level))
    return tiles.select(q.alias("quadrant"), F.spark_partition_id().alias("part")).groupBy("quadrant").agg(F.count_distinct("part").alias("partitions"))


def in_boxes(placed: DataFrame, boxes: DataFrame) -> DataFrame:
    """placed cells inside boxes (box, i0, i1, j0, j1; upper bounds excluded)."""
    inside = (F.col("i") >= F.col("i0")) & (F.col("i") < F.col("i1")) & (F.col("j") >= F.col("j0")) & (F.col("j") < F.col("j1"))
    return placed.join(F.broadcast(boxes), inside).select("layout", "box", "pos")


def box_ranges(placed: DataFrame, boxes: DataFrame) -> DataFrame:
    """layout, box, n_ranges: runs of neighbouring positions that a box needs."""
    by = Window.partitionBy("layout", "box").orderBy("pos")
    cells = in_boxes(placed, boxes).withColumn("gap", F.col("pos") - F.lag("pos").over(by))
    return cells.groupBy("layout", "box").agg(F.count_if(F.col("gap").isNull() | (F.col("gap") > 1)).alias("n_ranges"))


def blocks_touched(placed: DataFrame, boxes: DataFrame, block: int) -> DataFrame:
    return in_boxes(placed, boxes).groupBy("layout", "box").agg(F.count_distinct(div(F.col("pos"), block)).alias("n_blocks"))


def _support(spark: SparkSession, alg: str, side: str, levels: int) -> DataFrame:
    """cq, sq: quadrant paths of the operand that a quadrant path of the result reads."""
    out = table(spark, RECIPES[alg].side("out")).select("p", F.col("q").alias("cq"))
    part = table(spark, RECIPES[alg].side(side)).select("p", F.col("q").alias("sq"))
    one = F.broadcast(out.join(part, "p").select("cq", "sq").distinct())
    deep = one
    for _ in range(levels - 1):
        step = one.select(F.col("cq").alias("c1"), F.col("sq").alias("s1"))
        deep = deep.crossJoin(step).select((F.col("cq") * 4 + F.col("c1")).alias("cq"), (F.col("sq") * 4 + F.col("s1")).alias("sq"))
    return deep


def footprint(spark: SparkSession, alg: str, levels: int) -> DataFrame:
    """i, j, side, si, sj: elements of A and B that the algorithm reads for each result element."""
    parts = None
    for side, name in (("left", "A"), ("right", "B")):
        s = _support(spark, alg, side, levels)
        (i, j), (si, sj) = curves.deinterleave(F.col("cq")), curves.deinterleave(F.col("sq"))
        one = s.select(i.alias("i"), j.alias("j"), F.lit(name).alias("side"), si.alias("si"), sj.alias("sj"))
        parts = one if parts is None else parts.unionByName(one)
    return parts


def footprint_counts(spark: SparkSession, alg: str, levels: int) -> DataFrame:
    each = footprint(spark, alg, levels)
    return each.groupBy("i", "j").agg(F.count_if(F.col("side") == "A").alias("n_a"), F.count_if(F.col("side") == "B").alias("n_b"))


def leaf_leading_dim(alg: str, layout: str, n: int, t: int, level: int) -> int:
    """Stride between columns of a leaf operand: t in tiles, n in column order, n / 2**l in a temporary."""
    if layout != "col":
        return t
    return n if alg == "std8" else max(t, n >> level)


