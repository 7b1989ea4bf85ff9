"""fast15 in an order that needs two spare blocks: one product at a time, parked in the result.

A step is (destination, operation, first, second).  Destinations are the quadrants of the result
and the spare blocks X (left sums) and Y (right sums).  Every step writes its destination to a
block store, which frees what the destination held before; after the last use of a spare block
it is dropped, so that no more than the live blocks of the schedule are ever stored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.durable import BlockStore
from tilecurve.layout import curves
from tilecurve.multiply import leaf as leaves
from tilecurve.multiply.blocks import sum_blocks

# fixed values: the schedule; A0..A3, B0..B3, C0..C3 are quadrants NW, NE, SW, SE
SCHEDULE = [
    ("X", "-", "A0", "A2"),
    ("Y", "-", "B3", "B1"),
    ("C2", "*", "X", "Y"),
    ("X", "+", "A2", "A3"),
    ("Y", "-", "B1", "B0"),
    ("C3", "*", "X", "Y"),
    ("X", "-", "X", "A0"),
    ("Y", "-", "B3", "Y"),
    ("C1", "*", "X", "Y"),
    ("X", "-", "A1", "X"),
    ("C0", "*", "X", "B3"),
    ("X", "*", "A0", "B0"),
    ("C1", "+", "X", "C1"),
    ("C2", "+", "C1", "C2"),
    ("C1", "+", "C1", "C3"),
    ("C3", "+", "C2", "C3"),
    ("C1", "+", "C1", "C0"),
    ("Y", "-", "B2", "Y"),
    ("C0", "*", "A3", "Y"),
    ("C2", "+", "C2", "C0"),
    ("C0", "*", "A1", "B2"),
    ("C0", "+", "X", "C0"),
]


def live_blocks(schedule: list[tuple[str, str, str, str]] = SCHEDULE) -> tuple[int, int, int]:
    """(products, additions, most spare blocks alive at once); the result's quadrants are not spare."""
    spare = {dst for dst, *_ in schedule if dst[0] not in "C"}
    spans = {}
    for name in spare:
        uses = [k for k, (dst, _, a, b) in enumerate(schedule) if name in (dst, a, b)]
        spans[name] = (uses[0], uses[-1])
    most = max(sum(lo <= k <= hi for lo, hi in spans.values()) for k in range(len(schedule)))
    return sum(s[1] == "*" for s in schedule), sum(s[1] != "*" for s in schedule), most


def parallel_live_blocks() -> int:
    """Blocks of one node when all sums and products live at once: four sums a side and seven products."""
    return 4 + 4 + 7


def _quadrants(df: DataFrame, d: int) -> list[DataFrame]:
    mask = F.lit((1 << (d - 1)) - 1).cast("bigint")
    digit = curves.interleave(F.shiftright("ti", d - 1), F.shiftright("tj", d - 1))
    return [df.where(digit == q).select(F.col("ti").bitwiseAND(mask).alias("ti"), F.col("tj").bitwiseAND(mask).alias("tj"), "blk") for q in range(4)]


def _sum(a: DataFrame, b: DataFrame, sign: int) -> DataFrame:
    rows = a.withColumn("coef", F.lit(1)).unionByName(b.withColumn("coef", F.lit(sign)))
    return sum_blocks(rows, ["ti", "tj"], "coef", how="native")


def last_uses(schedule: list[tuple[str, str, str, str]] = SCHEDULE) -> dict[int, list[str]]:
    """Spare blocks that can be dropped after each step."""
    out: dict[int, list[str]] = {}
    for name in {dst for dst, *_ in schedule if dst[0] != "C"}:
        out.setdefault(max(k for k, (dst, _, x, y) in enumerate(schedule) if name in (dst, x, y)), []).append(name)
    return out


def serial_multiply(a: DataFrame, b: DataFrame, levels: int, d: int, shape: tuple[int, int, int], store: BlockStore | None = None, node: str = "") -> DataFrame:
    """a, b: ti, tj, blk.  One block is made at a time; store (None: one of its own) tells the bytes that were live.

    The quadrants of the result stay in the store under `node`C0..C3.
    """
    store = store or BlockStore(a.sparkSession)
    if levels == 0:
        zero = F.lit(0).cast("bigint").alias("path")
        left = a.select(zero, "ti", F.col("tj").alias("tk"), "blk")
        right = b.select(zero, F.col("ti").alias("tk"), "tj", "blk")
        return leaves.leaf_products(left, right, shape, 1 << d).select("ti", "tj", "blk")
    env = {f"A{q}": x for q, x in enumerate(_quadrants(a, d))} | {f"B{q}": x for q, x in enumerate(_quadrants(b, d))}
    ends = last_uses()
    for k, (dst, op, x, y) in enumerate(SCHEDULE):
        below = f"{node}{k}."
        made = serial_multiply(env[x], env[y], levels - 1, d - 1, shape, store, below) if op == "*" else _sum(env[x], env[y], 1 if op == "+" else -1)
        env[dst] = store.put(node + dst, made)
        for name in [*(node + n for n in ends.get(k, ())), *(f"{below}C{q}" for q in range(4))]:
            store.drop(name)
    out = None
    for q in range(4):
        i, j = q >> 1, q & 1
        moved = env[f"C{q}"].select((F.col("ti") + (i << (d - 1))).alias("ti"), (F.col("tj") + (j << (d - 1))).alias("tj"), "blk")
        out = moved if out is None else out.unionByName(moved)
    return out
