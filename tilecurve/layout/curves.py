"""Positions along five space-filling curves as expressions that Catalyst compiles.

`z`, `u`, `x` and `gray` are bit interleavings; `hilbert` runs a four-state automaton over the
bit pairs from the top, unrolled.  Grids have 2**d by 2**d cells, d <= 31 (hilbert: d <= 30).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from tilecurve.layout.canonical import col_offset, row_offset

CURVES = ("u", "x", "z", "gray", "hilbert")
LAYOUTS = ("col", *CURVES)

# fixed values: quadrant order (digit) and next state by quadrant NW, NE, SW, SE, one entry a state
DIGIT = {
    "z": [(0, 1, 2, 3)],
    "u": [(0, 3, 1, 2)],
    "x": [(0, 3, 2, 1)],
    "gray": [(0, 1, 3, 2), (2, 3, 1, 0)],
    "hilbert": [(0, 3, 1, 2), (0, 1, 3, 2), (2, 3, 1, 0), (2, 1, 3, 0)],
}
NEXT = {
    "z": [(0, 0, 0, 0)],
    "u": [(0, 0, 0, 0)],
    "x": [(0, 0, 0, 0)],
    "gray": [(0, 1, 0, 1), (0, 1, 0, 1)],
    "hilbert": [(1, 2, 0, 0), (0, 1, 3, 1), (2, 0, 2, 3), (3, 3, 1, 2)],
}

#: (shift, mask) of the rounds that put a zero between neighbouring bits
_ROUNDS = [(16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)]


def _long(x: Column | int) -> Column:
    return (x if isinstance(x, Column) else F.lit(x)).cast("bigint")


def spread(x: Column) -> Column:
    """Bit k of x moves to bit 2k."""
    x = _long(x)
    for shift, mask in _ROUNDS:
        x = x.bitwiseOR(F.shiftleft(x, shift)).bitwiseAND(F.lit(mask))
    return x


def squeeze(x: Column) -> Column:
    """Inverse of spread; odd bits of x are ignored."""
    x = _long(x).bitwiseAND(F.lit(_ROUNDS[-1][1]))
    masks = [m for _, m in _ROUNDS[:-1]][::-1] + [0x00000000FFFFFFFF]
    for (shift, _), mask in zip(_ROUNDS[::-1], masks, strict=True):
        x = x.bitwiseOR(F.shiftright(x, shift)).bitwiseAND(F.lit(mask))
    return x


def interleave(high: Column, low: Column) -> Column:
    return F.shiftleft(spread(high), 1).bitwiseOR(spread(low))


def interleave_many(columns: list[Column], d: int) -> Column:
    """Interleaving of k coordinates of d bits each, the first on top (k * d <= 62)."""
    k, out = len(columns), F.lit(0).cast("bigint")
    for b in range(d):
        for p, c in enumerate(columns):
            bit = F.shiftright(_long(c), b).bitwiseAND(F.lit(1).cast("bigint"))
            out = out.bitwiseOR(F.shiftleft(bit, b * k + (k - 1 - p)))
    return out


def deinterleave(s: Column) -> tuple[Column, Column]:
    return squeeze(F.shiftright(_long(s), 1)), squeeze(s)


def gray_encode(x: Column) -> Column:
    x = _long(x)
    return x.bitwiseXOR(F.shiftright(x, 1))


def gray_decode(x: Column) -> Column:
    rounds = F.array(*[F.lit(1 << k) for k in range(6)])
    return F.aggregate(rounds, _long(x), lambda acc, shift: acc.bitwiseXOR(F.call_function("shiftright", acc, shift)))


def _packed(rows: list[tuple[int, ...]]) -> int:
    """Two bits an entry, entry q of state k at bit 8k + 2q."""
    out = sum(v << (8 * k + 2 * q) for k, row in enumerate(rows) for q, v in enumerate(row))
    return out - (1 << 64) if out >= 1 << 63 else out


def _pick(table: int, state: Column, q: Column) -> Column:
    at = (F.shiftleft(state, 3) + F.shiftleft(q, 1)).cast("int")
    return F.call_function("shiftrightunsigned", F.lit(table).cast("bigint"), at).bitwiseAND(F.lit(3).cast("bigint"))


def walk(i: Column, j: Column, d: int, curve: str) -> tuple[Column, Column]:
    """(position, final state) by the automaton of any of the five curves: the reference form."""
    digits, nexts = _packed(DIGIT[curve]), _packed(NEXT[curve])
    i, j, one = _long(i), _long(j), F.lit(1).cast("bigint")
    state, s = F.lit(0).cast("bigint"), F.lit(0).cast("bigint")
    for b in range(d - 1, -1, -1):
        q = F.shiftleft(F.shiftright(i, b).bitwiseAND(one), 1).bitwiseOR(F.shiftright(j, b).bitwiseAND(one))
        s = F.shiftleft(s, 2).bitwiseOR(_pick(digits, state, q))
        state = _pick(nexts, state, q)
    return s, state


def unwalk(s: Column, d: int, curve: str) -> tuple[Column, Column]:
    """(i, j) by the inverse automaton."""
    quadrant = [tuple(row.index(v) for v in range(4)) for row in DIGIT[curve]]
    after = [tuple(NEXT[curve][k][q] for q in quadrant[k]) for k in range(len(quadrant))]
    quadrants, nexts = _packed(quadrant), _packed(after)
    s, state = _long(s), F.lit(0).cast("bigint")
    i = j = F.lit(0).cast("bigint")
    for b in range(d - 1, -1, -1):
        digit = F.shiftright(s, 2 * b).bitwiseAND(F.lit(3).cast("bigint"))
        q = _pick(quadrants, state, digit)
        i = F.shiftleft(i, 1).bitwiseOR(F.shiftright(q, 1))
        j = F.shiftleft(j, 1).bitwiseOR(q.bitwiseAND(F.lit(1).cast("bigint")))
        state = _pick(nexts, state, digit)
    return i, j


def encode(i: Column, j: Column, d: int, curve: str) -> Column:
    """Position of cell (i, j); `row` and `col` are taken on the grid."""
    i, j = _long(i), _long(j)
    if curve == "z":
        return interleave(i, j)
    if curve == "u":
        return interleave(j, i.bitwiseXOR(j))
    if curve == "x":
        return interleave(i.bitwiseXOR(j), j)
    if curve == "gray":
        return interleave(i.bitwiseXOR(F.shiftright(j, 1)), i.bitwiseXOR(j))
    if curve == "hilbert":
        return walk(i, j, d, curve)[0]
    if curve in ("row", "col"):
        return (row_offset if curve == "row" else col_offset)(i, j, 1 << d, 1 << d)
    raise ValueError(f"no curve {curve!r}")


def decode(s: Column, d: int, curve: str) -> tuple[Column, Column]:
    """(i, j) of a position."""
    s = _long(s)
    if curve == "z":
        return deinterleave(s)
    if curve == "u":
        j, both = deinterleave(s)
        return both.bitwiseXOR(j), j
    if curve == "x":
        both, j = deinterleave(s)
        return both.bitwiseXOR(j), j
    if curve == "gray":
        high, low = deinterleave(s)
        j = gray_decode(high.bitwiseXOR(low))
        return low.bitwiseXOR(j), j
    if curve == "hilbert":
        return unwalk(s, d, curve)
    if curve in ("row", "col"):
        a, b = F.shiftright(s, d), s.bitwiseAND(F.lit((1 << d) - 1).cast("bigint"))
        return (a, b) if curve == "row" else (b, a)
    raise ValueError(f"no curve {curve!r}")


def pack_state(s: Column, state: Column, d: int) -> Column:
    """Position and orientation in one BIGINT (2d + 2 <= 62)."""
    return F.shiftleft(_long(state), 2 * d).bitwiseOR(_long(s))


def unpack_state(packed: Column, d: int) -> tuple[Column, Column]:
    return packed.bitwiseAND(F.lit((1 << (2 * d)) - 1).cast("bigint")), F.shiftright(packed, 2 * d)


def descend(packed: Column, q: Column, level: int, curve: str) -> Column:
    """Embedded addressing: packed position at `level`, one quadrant step further down."""
    s, state = unpack_state(packed, level)
    return pack_state(F.shiftleft(s, 2).bitwiseOR(_pick(_packed(DIGIT[curve]), state, q)), _pick(_packed(NEXT[curve]), state, q), level + 1)


def align_key(ti: Column, tj: Column, d: int, r: int, curve: str) -> Column:
    """Equal for tiles at equal places of any two quadrants of 2**r by 2**r tiles.

    One orientation: the low part of the position.  gray: the low part, turned by half where the
    quadrant has the other orientation.  hilbert: the low part is mapped to the place it has in
    the first orientation, by walking the low bits from the first state.
    """
    low = F.lit((1 << (2 * r)) - 1).cast("bigint")
    if curve == "gray":
        s = encode(ti, tj, d, curve)
        _, state = walk(F.shiftright(_long(ti), r), F.shiftright(_long(tj), r), d - r, curve)
        half = F.when(state != 0, F.lit(1 << (2 * r - 1) if r else 0)).otherwise(0).cast("bigint")
        return (s.bitwiseAND(low) + half).bitwiseAND(low)
    if curve == "hilbert":
        mask = F.lit((1 << r) - 1).cast("bigint")
        return walk(_long(ti).bitwiseAND(mask), _long(tj).bitwiseAND(mask), r, curve)[0]
    if curve in ("row", "col"):
        mask = F.lit((1 << r) - 1).cast("bigint")
        return encode(_long(ti).bitwiseAND(mask), _long(tj).bitwiseAND(mask), r, curve)
    return encode(ti, tj, d, curve).bitwiseAND(low)
