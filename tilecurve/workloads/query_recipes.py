"""Queries over recipes: identities, costs, footprints."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.measures import cost, locality
from tilecurve.multiply.recipes import FAST18_MISPRINT, RECIPES, Recipe, recipe_costs, recipe_identity
from tilecurve.multiply.serial import live_blocks, parallel_live_blocks

QUERIES: dict = {}
SQL: dict = {}


def _values(recipe: Recipe, side: str) -> str:
    return f"(VALUES {', '.join(map(str, recipe.side(side)))})"


def _identity_sql(recipe: Recipe) -> str:
    return f"""SELECT CAST(c AS BIGINT) AS cq, CAST(a AS BIGINT) AS aq, CAST(b AS BIGINT) AS bq, CAST(coalesce(s, 0) AS BIGINT) AS coef,
 CAST(c // 2 = a // 2 AND a % 2 = b // 2 AND b % 2 = c % 2 AS BIGINT) AS expected
FROM (SELECT c, a, b FROM range(4) x(c), range(4) y(a), range(4) z(b)) g LEFT JOIN (SELECT w.q AS c, u.q AS a, v.q AS b, sum(u.k * v.k * w.k) AS s
 FROM {_values(recipe, "left")} u(p, q, k) JOIN {_values(recipe, "right")} v(p, q, k) ON u.p = v.p JOIN {_values(recipe, "out")} w(p, q, k) ON w.p = u.p GROUP BY 1, 2, 3) m USING (c, a, b)"""


for _name, _recipe in RECIPES.items():
    QUERIES[f"recipe_identity_{_name}"] = lambda s, d, r=_recipe: recipe_identity(s, r)
    SQL[f"recipe_identity_{_name}"] = """SELECT CAST(c AS BIGINT) AS cq, CAST(a AS BIGINT) AS aq, CAST(b AS BIGINT) AS bq, e AS coef, e AS expected
FROM (SELECT *, CAST(c // 2 = a // 2 AND a % 2 = b // 2 AND b % 2 = c % 2 AS BIGINT) AS e FROM range(4) x(c), range(4) y(a), range(4) z(b))"""
QUERIES["recipe_printed_sign_fails"] = lambda s, d: recipe_identity(s, FAST18_MISPRINT)
SQL["recipe_printed_sign_fails"] = _identity_sql(FAST18_MISPRINT)


def q_recipe_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(recipe_costs(), "alg string, products bigint, additions bigint, nnz_u bigint, nnz_v bigint, nnz_w bigint")


QUERIES["recipe_costs"] = q_recipe_costs
SQL["recipe_costs"] = "SELECT alg, CAST(p AS BIGINT) AS products, CAST(a AS BIGINT) AS additions, CAST(u AS BIGINT) AS nnz_u, CAST(v AS BIGINT) AS nnz_v, CAST(w AS BIGINT) AS nnz_w FROM (VALUES ('std8', 8, 4, 8, 8, 8), ('fast18', 7, 18, 12, 12, 12), ('fast15', 7, 15, 14, 14, 14)) t(alg, p, a, u, v, w)"


def _footprint_sql(alg: str, counts: bool = True) -> str:
    r = RECIPES[alg]
    parts = []
    for side, name in (("left", "A"), ("right", "B")):
        one = f"SELECT DISTINCT w.q AS c, u.q AS s FROM {_values(r, 'out')} w(p, q, k) JOIN {_values(r, side)} u(p, q, k) ON u.p = w.p"
        i, j = (" + ".join(f"({{0}}{k} {op} 2) * {4 >> k}" for k in range(3)) for op in ("//", "%"))
        parts.append(
            f"""SELECT {i.format("x.c").replace("x.c0", "x.c").replace("x.c1", "y.c").replace("x.c2", "z.c")} AS i, {j.format("x.c").replace("x.c0", "x.c").replace("x.c1", "y.c").replace("x.c2", "z.c")} AS j, '{name}' AS side,
 {i.format("x.s").replace("x.s0", "x.s").replace("x.s1", "y.s").replace("x.s2", "z.s")} AS si, {j.format("x.s").replace("x.s0", "x.s").replace("x.s1", "y.s").replace("x.s2", "z.s")} AS sj FROM ({one}) x, ({one}) y, ({one}) z"""
        )
    both = " UNION ALL ".join(parts)
    if not counts:
        return f"SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, side, CAST(si AS BIGINT) AS si, CAST(sj AS BIGINT) AS sj FROM ({both})"
    return f"SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, count(*) FILTER (side = 'A') AS n_a, count(*) FILTER (side = 'B') AS n_b FROM ({both}) GROUP BY 1, 2"


for _name in RECIPES:
    QUERIES[f"footprint_{_name}"] = lambda s, d, a=_name: locality.footprint_counts(s, a, 3)
    SQL[f"footprint_{_name}"] = _footprint_sql(_name)


def footprint_setops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What fast18 and std8 both read, and what only fast18 reads."""
    fast, plain = locality.footprint(spark, "fast18", 3), locality.footprint(spark, "std8", 3)
    return fast.intersect(plain).withColumn("kind", F.lit("both")).unionByName(fast.exceptAll(plain).withColumn("kind", F.lit("extra")))


QUERIES["footprint_setops"] = footprint_setops
_F, _S = _footprint_sql("fast18", False), _footprint_sql("std8", False)
SQL["footprint_setops"] = f"SELECT *, 'both' AS kind FROM (({_F}) INTERSECT ({_S})) UNION ALL SELECT *, 'extra' FROM (({_F}) EXCEPT ({_S}))"

_GRID = [(256, 3), (512, 3), (1024, 4), (1024, 5)]


def q_op_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(alg, n, d, *cost.op_counts(alg, n, d)) for alg in RECIPES for n, d in _GRID]
    return spark.createDataFrame(rows, "alg string, n bigint, d bigint, mults bigint, adds bigint")


QUERIES["op_counts"] = q_op_counts
SQL["op_counts"] = f"""WITH g AS (SELECT * FROM (VALUES ('std8', 8, 4), ('fast18', 7, 18), ('fast15', 7, 15)) r(alg, r, a), (VALUES {", ".join(map(str, _GRID))}) s(n, d))
SELECT alg, CAST(n AS BIGINT) AS n, CAST(d AS BIGINT) AS d, CAST(r ** d AS BIGINT) * CAST((n // (2 ** d)) ** 3 AS BIGINT) AS mults,
 CAST(r ** d AS BIGINT) * CAST((n // (2 ** d)) ** 2 AS BIGINT) * CAST(n // (2 ** d) - 1 AS BIGINT) + CAST((SELECT sum(a * CAST((n // (2 ** (l + 1))) ** 2 AS BIGINT) * CAST(r ** l AS BIGINT)) FROM range(d) x(l)) AS BIGINT) AS adds FROM g"""


_SPANS = [(1008, 4), (992, 5), (1024, 4), (512, 3)]


def q_work_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Work, span and parallelism of whole calls; n near 1000 has published values."""
    rows = [(alg, n, d, *cost.work_span(alg, n, d)) for alg in RECIPES for n, d in _SPANS]
    out = spark.createDataFrame(rows, "alg string, n bigint, d bigint, work bigint, span bigint, parallelism double")
    return out.withColumn("parallelism", F.floor(F.col("parallelism") * 1000).cast("bigint"))


QUERIES["work_span"] = q_work_span
# one row a level, from the leaves up
SQL["work_span"] = f"""WITH RECURSIVE g AS (SELECT * FROM (VALUES ('std8', 8, 4), ('fast18', 7, 18), ('fast15', 7, 15)) r(alg, r, a), (VALUES {", ".join(map(str, _SPANS))}) s(n, d)),
up AS (SELECT alg, r, a, n, d, d AS level, CAST(n // (1 << d) AS HUGEINT) AS size, 2 * CAST(n // (1 << d) AS HUGEINT) ** 3 - CAST(n // (1 << d) AS HUGEINT) ** 2 AS work, 2 * CAST(n // (1 << d) AS HUGEINT) ** 3 - CAST(n // (1 << d) AS HUGEINT) ** 2 AS span FROM g
 UNION ALL SELECT alg, r, a, n, d, level - 1, size * 2, r * work + a * size ** 2, span + a * size ** 2 FROM up WHERE level > 0),
total AS (SELECT alg, n, d, work + 48 * size ** 2 AS work, span + 48 * size ** 2 AS span FROM up WHERE level = 0)
SELECT alg, CAST(n AS BIGINT) AS n, CAST(d AS BIGINT) AS d, CAST(work AS BIGINT) AS work, CAST(span AS BIGINT) AS span, CAST(floor(1000 * CAST(work AS DOUBLE) / CAST(span AS DOUBLE)) AS BIGINT) AS parallelism FROM total"""


def q_live_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    products, additions, spare = live_blocks()
    return spark.createDataFrame([("serial", products, additions, spare), ("parallel", 7, 15, parallel_live_blocks())], "schedule string, products bigint, additions bigint, spare bigint")


QUERIES["live_blocks"] = q_live_blocks
SQL["live_blocks"] = "SELECT s AS schedule, CAST(7 AS BIGINT) AS products, CAST(15 AS BIGINT) AS additions, CAST(n AS BIGINT) AS spare FROM (VALUES ('serial', 2), ('parallel', 15)) t(s, n)"
