"""Recursive recipes as data: which quadrants a product reads, and which products a quadrant sums.

Quadrants are 0..3 for NW, NE, SW, SE.  `left[p]` and `right[p]` map quadrants to coefficients,
`out[q]` maps products to coefficients.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache
from itertools import product as cartesian

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Recipe:
    name: str
    left: tuple[dict[int, int], ...]
    right: tuple[dict[int, int], ...]
    out: tuple[dict[int, int], ...]
    additions: int

    @property
    def products(self) -> int:
        return len(self.left)

    def side(self, which: str) -> list[tuple[int, int, int]]:
        """(product, quadrant, coefficient) of `left`, `right` or `out`."""
        if which == "out":
            return [(p, q, c) for q, row in enumerate(self.out) for p, c in row.items()]
        return [(p, q, c) for p, row in enumerate(getattr(self, which)) for q, c in row.items()]


# fixed values: the three recipes
STD8 = Recipe(
    "std8",
    left=({0: 1}, {1: 1}, {2: 1}, {3: 1}, {0: 1}, {1: 1}, {2: 1}, {3: 1}),
    right=({0: 1}, {2: 1}, {0: 1}, {2: 1}, {1: 1}, {3: 1}, {1: 1}, {3: 1}),
    out=({0: 1, 1: 1}, {4: 1, 5: 1}, {2: 1, 3: 1}, {6: 1, 7: 1}),
    additions=4,
)
FAST18 = Recipe(
    "fast18",
    left=({0: 1, 3: 1}, {2: 1, 3: 1}, {0: 1}, {3: 1}, {0: 1, 1: 1}, {2: 1, 0: -1}, {1: 1, 3: -1}),
    right=({0: 1, 3: 1}, {0: 1}, {1: 1, 3: -1}, {2: 1, 0: -1}, {3: 1}, {0: 1, 1: 1}, {2: 1, 3: 1}),
    out=({0: 1, 3: 1, 4: -1, 6: 1}, {2: 1, 4: 1}, {1: 1, 3: 1}, {0: 1, 1: -1, 2: 1, 5: 1}),
    additions=18,
)
FAST15 = Recipe(
    "fast15",
    left=({0: 1}, {1: 1}, {2: 1, 3: 1}, {2: 1, 3: 1, 0: -1}, {0: 1, 2: -1}, {0: 1, 1: 1, 2: -1, 3: -1}, {3: 1}),
    right=({0: 1}, {2: 1}, {1: 1, 0: -1}, {0: 1, 1: -1, 3: 1}, {3: 1, 1: -1}, {3: 1}, {1: 1, 2: 1, 0: -1, 3: -1}),
    out=({0: 1, 1: 1}, {0: 1, 2: 1, 3: 1, 5: 1}, {0: 1, 3: 1, 4: 1, 6: 1}, {0: 1, 2: 1, 3: 1, 4: 1}),
    additions=15,
)
#: fast18 with the sign that the survey's defect D1 names: the identities must fail
FAST18_MISPRINT = Recipe("fast18_misprint", (*FAST18.left[:4], {0: 1, 1: -1}, *FAST18.left[5:]), FAST18.right, FAST18.out, 18)

RECIPES = {r.name: r for r in (STD8, FAST18, FAST15)}

# fixed values: fast15's sums in stages, (name, first, sign, second); each is made once and used again
STAGES_LEFT = [("s1", 2, 1, 3), ("s2", "s1", -1, 0), ("s3", 0, -1, 2), ("s4", 1, -1, "s2")]
STAGES_RIGHT = [("t1", 1, -1, 0), ("t2", 3, -1, "t1"), ("t3", 3, -1, 1), ("t4", 2, -1, "t2")]
STAGES_OUT = [("u1", 0, 1, 1), ("u2", 0, 1, 3), ("u3", "u2", 1, 4), ("u4", "u3", 1, 6), ("u5", "u3", 1, 2), ("u6", "u2", 1, 2), ("u7", "u6", 1, 5)]
OPERANDS_LEFT = [0, 1, "s1", "s2", "s3", "s4", 3]
OPERANDS_RIGHT = [0, 2, "t1", "t2", "t3", 3, "t4"]
RESULTS = ["u1", "u7", "u4", "u5"]


def staged(recipe: Recipe, side: str) -> tuple[list, list] | None:
    """(stages, what each product or quadrant takes) where sums are shared; None otherwise."""
    if recipe.name != "fast15":
        return None
    return {"left": (STAGES_LEFT, OPERANDS_LEFT), "right": (STAGES_RIGHT, OPERANDS_RIGHT), "out": (STAGES_OUT, RESULTS)}[side]


@lru_cache(maxsize=64)
def kronecker(name: str, side: str, levels: int) -> list[tuple[int, int, int]]:
    """(path, quadrant path, coefficient) of `levels` recursion steps: digits base `products` and base 4."""
    recipe = RECIPES[name]
    out = [(0, 0, 1)]
    for _ in range(levels):
        out = [(a * recipe.products + p, b * 4 + q, c * d) for (a, b, c), (p, q, d) in cartesian(out, recipe.side(side))]
    return out


def table(spark: SparkSession, rows: list[tuple[int, int, int]]) -> DataFrame:
    """A coefficient table; its size is a constant of the recipe and the number of levels."""
    return spark.createDataFrame(rows, "p bigint, q bigint, coef int")


def recipe_identity(spark: SparkSession, recipe: Recipe) -> DataFrame:
    """cq, aq, bq, coef, expected: the 64 bilinear identities of a recipe."""
    u, v, w = (table(spark, recipe.side(s)) for s in ("left", "right", "out"))
    grid = spark.range(64).select(F.expr("id div 16").alias("cq"), F.expr("(id div 4) % 4").alias("aq"), F.expr("id % 4").alias("bq"))
    met = (
        u.select("p", F.col("q").alias("aq"), F.col("coef").alias("cu"))
        .join(v.select("p", F.col("q").alias("bq"), F.col("coef").alias("cv")), "p")
        .join(w.select("p", F.col("q").alias("cq"), F.col("coef").alias("cw")), "p")
        .groupBy("cq", "aq", "bq")
        .agg(F.sum(F.col("cu") * F.col("cv") * F.col("cw")).alias("coef"))
    )
    expected = ((F.expr("cq div 2") == F.expr("aq div 2")) & (F.expr("aq % 2") == F.expr("bq div 2")) & (F.expr("bq % 2") == F.expr("cq % 2"))).cast("bigint")
    return grid.join(met, ["cq", "aq", "bq"], "left").select("cq", "aq", "bq", F.coalesce("coef", F.lit(0)).cast("bigint").alias("coef"), expected.alias("expected"))


def recipe_costs() -> list[tuple[str, int, int, int, int, int]]:
    """name, products, additions, non-zeros of left, right and out."""
    return [(r.name, r.products, r.additions, *(len(r.side(s)) for s in ("left", "right", "out"))) for r in RECIPES.values()]
