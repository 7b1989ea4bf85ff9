"""Functions for SQL text: native ones where SQL can say it, Arrow and table functions elsewhere."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.layout.curves import DIGIT, NEXT
from tilecurve.layout.ranges import box_to_ranges
from tilecurve.layout.tiling import T_MAX, T_MIN
from tilecurve.multiply.leaf import multiply_tiles

_SPREAD = "{x}"
for _shift, _mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
    _SPREAD = f"(({_SPREAD} | shiftleft({_SPREAD}, {_shift})) & {_mask}L)"


_GATHER = "({x} & 6148914691236517205L)"  # the even bits
for _shift, _mask in ((1, 0x3333333333333333), (2, 0x0F0F0F0F0F0F0F0F), (4, 0x00FF00FF00FF00FF), (8, 0x0000FFFF0000FFFF), (16, 0x00000000FFFFFFFF)):
    _GATHER = f"(({_GATHER} | shiftright({_GATHER}, {_shift})) & {_mask}L)"


def hilbert_positions(i: np.ndarray, j: np.ndarray, d: int) -> np.ndarray:
    """Positions on a grid of 2**d a side, a digit a level."""
    digit, following = np.array(DIGIT["hilbert"]), np.array(NEXT["hilbert"])
    s, state = np.zeros(len(i), np.int64), np.zeros(len(i), np.int64)
    for b in range(d - 1, -1, -1):
        q = ((i >> b) & 1) * 2 + ((j >> b) & 1)
        s, state = s * 4 + digit[state, q], following[state, q]
    return s


def register_functions(spark: SparkSession) -> None:
    """curve_z(i, j), curve_u, curve_x, curve_gray, curve_hilbert(i, j, d), curve_row(s) and curve_col(s) of z, shape_class(m, n), tile_mul(a, b, t_r, t_k, t_c), box_ranges(...)."""
    one = _SPREAD.format(x="v")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION spread_bits(v BIGINT) RETURNS BIGINT RETURN {one}")
    for name, hi, lo in (("z", "i", "j"), ("u", "j", "i ^ j"), ("x", "i ^ j", "j"), ("gray", "i ^ shiftright(j, 1)", "i ^ j")):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION curve_{name}(i BIGINT, j BIGINT) RETURNS BIGINT RETURN shiftleft(spread_bits({hi}), 1) | spread_bits({lo})")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION gather_bits(v BIGINT) RETURNS BIGINT RETURN {_GATHER.format(x='v')}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION curve_row(s BIGINT) RETURNS BIGINT RETURN gather_bits(shiftright(s, 1))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION curve_col(s BIGINT) RETURNS BIGINT RETURN gather_bits(s)")
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION shape_class(m BIGINT, n BIGINT) RETURNS STRING RETURN "
        f"CASE WHEN m * {T_MIN} > n * {T_MAX} THEN 'lean' WHEN n * {T_MIN} > m * {T_MAX} THEN 'wide' ELSE 'squat' END"
    )

    @F.pandas_udf("array<double>")
    def tile_mul(a: pd.Series, b: pd.Series, t_r: pd.Series, t_k: pd.Series, t_c: pd.Series) -> pd.Series:
        return pd.Series([multiply_tiles(np.asarray(x), np.asarray(y), r, k, c) for x, y, r, k, c in zip(a, b, t_r, t_k, t_c, strict=True)])

    @F.pandas_udf("double")
    def frobenius(blk: pd.Series) -> float:
        return float(np.sqrt(sum(float(np.dot(x, x)) for x in blk)))

    @F.pandas_udf("bigint")
    def curve_hilbert(i: pd.Series, j: pd.Series, d: pd.Series) -> pd.Series:
        out = np.zeros(len(i), np.int64)
        for depth in d.unique():
            at = (d == depth).to_numpy()
            out[at] = hilbert_positions(i.to_numpy()[at], j.to_numpy()[at], int(depth))
        return pd.Series(out)

    class BoxRanges:
        def eval(self, i0, i1, j0, j1, d, curve):  # noqa: ANN001, ANN202
            yield from box_to_ranges(i0, i1, j0, j1, d, curve)

    spark.udf.register("curve_hilbert", curve_hilbert)
    spark.udf.register("tile_mul", tile_mul)
    spark.udf.register("frobenius", frobenius)
    spark.udtf.register("box_ranges", F.udtf(BoxRanges, returnType="lo bigint, hi bigint"))


def register_views(spark: SparkSession, matrices: dict[str, DataFrame]) -> None:
    """Element relations as views, and every measure of a matrix as a view beside it: NAME_shape, NAME_rows, NAME_steps, NAME_norm."""
    for name, df in matrices.items():
        df.createOrReplaceTempView(name)
        spark.sql(f"CREATE OR REPLACE TEMPORARY VIEW {name}_shape AS SELECT max(i) + 1 AS m, max(j) + 1 AS n, count(*) AS cells, shape_class(max(i) + 1, max(j) + 1) AS kind FROM {name}")
        spark.sql(f"CREATE OR REPLACE TEMPORARY VIEW {name}_rows AS SELECT i, count(*) AS cells, sum(v) AS total FROM {name} GROUP BY i")
        spark.sql(f"CREATE OR REPLACE TEMPORARY VIEW {name}_steps AS SELECT x.i, x.j, curve_z(x.i, y.j) - curve_z(x.i, x.j) AS step FROM {name} x JOIN {name} y ON y.i = x.i AND y.j = x.j + 1")
        spark.sql(f"CREATE OR REPLACE TEMPORARY VIEW {name}_norm AS SELECT sqrt(sum(v * v)) AS frobenius, max(abs(v)) AS largest FROM {name}")
