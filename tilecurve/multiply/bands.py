"""Products of sparse or narrow operands by bands of rows, without dense tiles on the wire.

Cells are packed where they are read: positions and values of one band of rows and one block of inner
indices, compressed.  A pack is sent to the bands of the other operand that hold a cell of the same inner
block, and to no others.  A task gets all packs of one pair of bands, works out its part of the product strip
by strip, and hands each strip to a visitor: nothing is summed in a further exchange.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecurve.durable import checkpointed
from tilecurve.multiply.recipes import RECIPES

#: cells of a band; rows of a band at most; bands a side at least, where there are rows for it; inner blocks at most
BAND_CELLS, BAND_ROWS, BANDS, INNER_BLOCKS = 1 << 21, 1 << 15, 8, 128
#: cells that are packed at once, cells of a strip of the result, cells of a strip's operand
PACK_CELLS, STRIP, OPERAND = 1 << 20, 1 << 19, 1 << 23
#: columns of a strip whose elements are all given out
NARROW = 1 << 11
#: whole numbers up to this are exact in single precision
SINGLE_LIMIT = float(1 << 24)
#: nanoseconds of a multiplication in a dense product and of one that is expanded
DENSE_NS, SPARSE_NS = 0.05, 15.0
PACKS = "g bigint, kk bigint, n bigint, pos binary, val binary"


def squeezed(x: np.ndarray) -> bytes:
    """Eight-byte values by planes of bytes, of which most are zero."""
    return zlib.compress(np.ascontiguousarray(x.view(np.uint8).reshape(-1, 8).T).tobytes(), 1)


def unsqueezed(data: bytes, n: int, kind: str) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(zlib.decompress(data), np.uint8).reshape(8, n).T).view(kind).ravel()


def shape_and_size(cells: DataFrame) -> tuple[int, int, int]:
    """(rows, inner size, cells) of cells i, k, v."""
    r = cells.agg(F.max("i"), F.max("k"), F.count("*")).first()
    return (-1 if r[0] is None else r[0]) + 1, (-1 if r[1] is None else r[1]) + 1, r[2]


def band_rows(m: int, size: int) -> int:
    """Rows of a band: by its cells, and few enough that a small product is spread."""
    fit = BAND_CELLS // max(1, -(-size // max(1, m)))
    return max(1, min(fit, BAND_ROWS, max(64, -(-m // BANDS))))


def inner_block(k: int) -> int:
    return max(1024, -(-k // INNER_BLOCKS))


def packed(cells: DataFrame, side: int, inner: int) -> DataFrame:
    """g, kk, n, pos, val: cells of band g (side rows) and inner block kk, as far as one task holds them."""

    def emit(held: list[np.ndarray]) -> pa.RecordBatch:
        i, k = (np.concatenate([h[x] for h in held]) for x in (0, 1))
        v = np.concatenate([h[2] for h in held])
        g, kk = i // side, k // inner
        place = (i - g * side) * inner + (k - kk * inner)
        order = np.lexsort((place, kk, g))
        g, kk, place, v = g[order], kk[order], place[order], v[order]
        ends = [0, *(np.flatnonzero((np.diff(g) != 0) | (np.diff(kk) != 0)) + 1), len(g)]
        spans = list(zip(ends[:-1], ends[1:], strict=True))
        starts = ends[:-1]
        columns = [pa.array(g[starts]), pa.array(kk[starts]), pa.array([b - a for a, b in spans], pa.int64())]
        columns += [pa.array([squeezed(np.diff(place[a:b], prepend=0)) for a, b in spans], pa.binary()), pa.array([squeezed(v[a:b]) for a, b in spans], pa.binary())]
        return pa.RecordBatch.from_arrays(columns, ["g", "kk", "n", "pos", "val"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            if len(batch):
                held.append(tuple(batch[c].to_numpy() for c in ("i", "k", "v")))
                n += len(batch)
            if n >= PACK_CELLS:
                yield emit(held)
                held, n = [], 0
        if held:
            yield emit(held)

    return cells.mapInArrow(run, PACKS)


class Visitor:
    """Takes strips of a part of the product and makes elements of them.  mirror: the part also stands for the one across the diagonal."""

    schema = "i bigint, j bigint, v double"
    kinds = (pa.int64(), pa.int64(), pa.float64())
    #: strips hold all columns of a part, where an operand's strip has room for them
    wide = False

    def __init__(self, upper: bool = False, whole: bool = False, product: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None):
        """upper: only elements i < j; whole: rounded to whole numbers; product: of two dense strips, in place of numpy's."""
        self.upper, self.whole, self.product = upper, whole, product
        if whole:
            self.schema, self.kinds = "i bigint, j bigint, v bigint", (pa.int64(),) * 3

    def start(self, rows: np.ndarray, columns: np.ndarray, mirror: bool) -> None:
        self.mirror = mirror

    def strip(self, rows: np.ndarray, columns: np.ndarray, block: np.ndarray, at: slice) -> Iterator[tuple]:
        if self.whole:
            block = np.rint(block)
        kept = block != 0
        if self.upper and rows[-1] >= columns[0]:
            kept &= rows[:, None] < columns
        yield self.elements(rows, columns, block, kept)
        if self.mirror and not self.upper:
            yield self.elements(columns, rows, block.T, kept.T)

    def elements(self, rows: np.ndarray, columns: np.ndarray, block: np.ndarray, kept: np.ndarray) -> tuple:
        each = np.count_nonzero(kept, axis=1)
        j, v = np.tile(columns, len(rows)), block.ravel()
        if each.sum() < len(j):
            kept = kept.ravel()
            j, v = j[kept], v[kept]
        return np.repeat(rows, each), j, v.astype(np.int64 if self.whole else np.float64)

    def end(self) -> Iterator[tuple]:
        return iter(())


class RowSums(Visitor):
    """i, others, total: other rows whose product with row i is not zero, and the sum of these products."""

    schema = "i bigint, others bigint, total double"
    wide = True

    def start(self, rows: np.ndarray, columns: np.ndarray, mirror: bool) -> None:
        self.mirror, self.columns = mirror, columns
        self.count, self.sum = np.zeros(len(columns), np.int64), np.zeros(len(columns))

    def strip(self, rows: np.ndarray, columns: np.ndarray, block: np.ndarray, at: slice) -> Iterator[tuple]:
        if not self.mirror:
            block = np.where(rows[:, None] != columns, block, 0.0)
        yield rows, np.count_nonzero(block, axis=1), block.sum(1, np.float64)
        if self.mirror:
            self.count[at] += np.count_nonzero(block, axis=0)
            self.sum[at] += block.sum(0, np.float64)

    def end(self) -> Iterator[tuple]:
        if self.mirror:
            yield self.columns, self.count, self.sum


def _first(i: np.ndarray, j: np.ndarray, v: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each i the `most` cells of the largest v, ties to smaller j, in this order."""
    order = np.lexsort((j, -v, i))
    i, j, v = i[order], j[order], v[order]
    first = np.flatnonzero(np.diff(i, prepend=-1))
    ok = np.arange(len(i)) - np.repeat(first, np.diff(np.append(first, len(i)))) < most
    return i[ok], j[ok], v[ok]


class Best(Visitor):
    """i, j, v: the `most` largest products of each row with others in a strip, ties to smaller j; zeros take no part.

    A part that also stands for the one across the diagonal has the best of its columns too: those held so far set
    a least product for each column, below which nothing is taken up.
    """

    wide = True
    #: the bound of a row comes from one column in so many
    SAMPLE = 8

    def __init__(self, most: int):
        super().__init__()
        self.most = most

    def start(self, rows: np.ndarray, columns: np.ndarray, mirror: bool) -> None:
        self.mirror, self.columns = mirror, columns
        self.least, self.held, self.n = np.full(len(columns), -np.inf), [], 0

    def _bound(self, block: np.ndarray, axis: int) -> np.ndarray:
        """At most the product that is last among the best."""
        if block.shape[axis] <= self.most:
            return np.full(block.shape[1 - axis], -np.inf)
        return np.partition(block, block.shape[axis] - self.most, axis).take(-self.most, axis)

    def _pruned(self) -> None:
        j, i, v = _first(*(np.concatenate([h[x] for h in self.held]) for x in range(3)), self.most)
        last = np.flatnonzero(np.diff(j, append=-1))
        full = last[np.bincount(j, minlength=1)[j[last]] == self.most]
        self.least[j[full]] = v[full]
        self.held, self.n = [(j, i, v)], len(j)

    def strip(self, rows: np.ndarray, columns: np.ndarray, block: np.ndarray, at: slice) -> Iterator[tuple]:
        taken = block != 0
        if not self.mirror:
            taken &= rows[:, None] != columns
        block = np.where(taken, block, -np.inf)
        some = block[:, : max(1, block.shape[1] // self.SAMPLE)] if block.shape[1] > 4 * self.SAMPLE * self.most else block
        x, y = np.nonzero((block >= self._bound(some, 1)[:, None]) & taken)
        x, y, v = _first(x, y, block[x, y], self.most)
        yield rows[x], columns[y], v
        if self.mirror:
            least = self.least[at]
            if not np.isfinite(least).all():
                least = np.maximum(least, np.nextafter(self._bound(block, 0), -np.inf))
            x, y = np.nonzero((block > least) & taken)  # rows come in ascending order: an equal product is of a larger one
            self.held.append((y + at.start, rows[x], block[x, y]))
            self.n += len(x)
            if self.n > 4 * self.most * len(self.columns):
                self._pruned()

    def end(self) -> Iterator[tuple]:
        if self.mirror and self.n:
            self._pruned()
            j, i, v = self.held[0]
            yield self.columns[j], i, v


def recipe_product(x: np.ndarray, y: np.ndarray, algorithm: str, levels: int) -> np.ndarray:
    """x y by so many levels of a recipe; odd sides get a row or column of zeros."""
    if levels == 0 or min(*x.shape, y.shape[1]) < 2:
        return x @ y
    (m, k), n, recipe = x.shape, y.shape[1], RECIPES[algorithm]
    x, y = (np.pad(z, [(0, s % 2) for s in z.shape]) if z.shape[0] % 2 or z.shape[1] % 2 else z for z in (x, y))

    def quadrants(z: np.ndarray) -> list[np.ndarray]:
        h, w = z.shape[0] // 2, z.shape[1] // 2
        return [z[:h, :w], z[:h, w:], z[h:, :w], z[h:, w:]]

    def summed(parts: list[np.ndarray], coefficients: dict[int, int]) -> np.ndarray:
        (first, c), *rest = coefficients.items()
        out = parts[first] if c == 1 and not rest else c * parts[first]
        for q, c in rest:
            out = np.add(out, parts[q], out=out) if c == 1 else np.subtract(out, parts[q], out=out)
        return out

    a, b = quadrants(x), quadrants(y)
    made = [recipe_product(summed(a, l), summed(b, r), algorithm, levels - 1) for l, r in zip(recipe.left, recipe.right, strict=True)]
    out = np.empty((x.shape[0], y.shape[1]))
    for q, c in zip(quadrants(out), recipe.out, strict=True):
        q[:] = summed(made, c)
    return out[:m, :n]


def _merged(i: np.ndarray, k: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cells by (i, k), repeated ones summed."""
    order = np.lexsort((k, i))
    i, k, v = i[order], k[order], v[order]
    new = np.flatnonzero(np.concatenate([[True], (np.diff(i) != 0) | (np.diff(k) != 0)]))
    return (i, k, v) if len(new) == len(i) else (i[new], k[new], np.add.reduceat(v, new))


def exact_kind(left: tuple, right: tuple) -> type:
    """Single precision for (row, value) cells of whole numbers whose products, and all sums on the way to them, are exact in it."""
    norms = [np.sqrt(np.bincount(i, v * v).max()) for i, v in (left, right)]
    whole = norms[0] * norms[1] < SINGLE_LIMIT / 2 and max(norms) < SINGLE_LIMIT and all((v == np.rint(v)).all() for _, v in (left, right))
    return np.float32 if whole else np.float64


def strips(left: tuple, right: tuple, visitor: Visitor, mirror: bool) -> Iterator[tuple]:
    """What the visitor makes of the product of left and right cells (i, k, v)."""
    uk = np.intersect1d(left[1], right[1])
    if not len(uk):
        return

    def met(cells: tuple) -> tuple:
        at = np.minimum(np.searchsorted(uk, cells[1]), len(uk) - 1)
        ok = uk[at] == cells[1]
        ids, row = np.unique(cells[0][ok], return_inverse=True)
        return ids, row, at[ok], cells[2][ok]

    (rows, li, lk, lv), (columns, rj, rk, rv) = met(left), met(right)
    visitor.start(rows, columns, mirror)
    each = np.bincount(rk, minlength=len(uk))
    made = each[lk]  # products a left cell takes part in
    bounds = np.searchsorted(li, np.arange(len(rows) + 1))
    if visitor.product or float(len(rows)) * len(uk) * len(columns) * DENSE_NS <= float(made.sum()) * SPARSE_NS:
        product, kind = visitor.product or np.matmul, np.float64 if visitor.product else exact_kind((li, lv), (rj, rv))
        width = max(1, min(len(columns), OPERAND // len(uk), len(columns) if visitor.wide else NARROW))
        height = max(1, min(len(rows), STRIP // width, OPERAND // len(uk)))
        starts = np.searchsorted(rj, np.arange(len(columns) + 1))
        for c in range(0, len(columns), width):
            e = min(c + width, len(columns))
            part = slice(starts[c], starts[e])
            y = np.zeros((len(uk), e - c), kind)
            y[rk[part], rj[part] - c] = rv[part]
            for r in range(0, len(rows), height):
                s = min(r + height, len(rows))
                part = slice(bounds[r], bounds[s])
                x = np.zeros((s - r, len(uk)), kind)
                x[li[part] - r, lk[part]] = lv[part]
                yield from visitor.strip(rows[r:s], columns[c:e], product(x, y), slice(c, e))
    else:
        order = np.argsort(rk, kind="stable")
        rj, rv, first = rj[order], rv[order], np.concatenate([[0], np.cumsum(each)])
        n, cost = len(columns), np.concatenate([[0], np.cumsum(made)])[bounds]
        height = max(1, 4 * STRIP // n)
        r = 0
        while r < len(rows):
            s = min(r + height, len(rows), max(r + 1, int(np.searchsorted(cost, cost[r] + 4 * STRIP))))
            part = slice(bounds[r], bounds[s])
            times, total = made[part], int(cost[s] - cost[r])
            at = np.arange(total) + np.repeat(first[lk[part]] - (np.cumsum(times) - times), times)
            place = np.repeat((li[part] - r) * n, times) + rj[at]
            block = np.bincount(place, np.repeat(lv[part], times) * rv[at], (s - r) * n)
            yield from visitor.strip(rows[r:s], columns, block.reshape(s - r, n), slice(0, n))
            r = s
    yield from visitor.end()


@dataclass(frozen=True)
class Dealt:
    """Packs by the pair of bands they are sent to, and how they were cut."""

    packs: DataFrame
    parts: int
    sides: tuple[int, int]
    inner: int


def deal(a: DataFrame, b: DataFrame | None, half: bool) -> Dealt:
    """Packs of a and b: gi, gj, of (1: left), kk, n, pos, val.  A pack goes to the bands of the other operand that hold its inner block."""
    typed = lambda x: x.where("i IS NOT NULL AND k IS NOT NULL AND v IS NOT NULL").select(*[F.col(c).cast(t).alias(c) for c, t in (("i", "bigint"), ("k", "bigint"), ("v", "double"))])
    a, same = typed(a), b is None
    b = a if same else typed(b)
    m, k, size = shape_and_size(a)
    n, k2, size2 = (m, k, size) if same else shape_and_size(b)
    side, side2, inner = band_rows(m, size), band_rows(n, size2), inner_block(min(k, k2))
    x = packed(a, side, inner)
    y = x if same else packed(b, side2, inner)
    if min(k, k2) <= inner:
        held = [(0, list(range(-(-m // side))), list(range(-(-n // side2))))]
    else:
        x = checkpointed(x)
        y = x if same else checkpointed(y)
        seen = [{r[0]: sorted(r[1]) for r in p.groupBy("kk").agg(F.collect_set("g")).collect()} for p in ((x,) if same else (x, y))]
        held = [(kk, seen[0][kk], seen[-1][kk]) for kk in seen[0] if kk in seen[-1]]
    bands = F.broadcast(a.sparkSession.createDataFrame(held, "kk bigint, rows array<bigint>, columns array<bigint>"))
    pairs = {(i, j) for _, rows, columns in held for i in rows for j in columns if not half or i <= j}
    l = x.join(bands, "kk").select(F.col("g").alias("gi"), F.explode("columns").alias("gj"), F.lit(1).alias("of"), "kk", "n", "pos", "val")
    r = y.join(bands, "kk").select(F.explode("rows").alias("gi"), F.col("g").alias("gj"), F.lit(0).alias("of"), "kk", "n", "pos", "val")
    both = l.unionByName(r.where("gi <> gj") if same else r)  # a part on the diagonal has one operand
    return Dealt(both.where("gi <= gj") if half else both, max(1, min(3 * len(pairs), 4096)), (side, side2), inner)


def band_products(a: DataFrame, b: DataFrame | None, visitor: Callable[[], Visitor], half: bool = False) -> DataFrame:
    """What visitors make of the product of a (i, k, v) with b (i, k, v: the columns of the product are its i).

    b None: a with itself.  half: parts below the diagonal are not formed (a with itself only).
    Cells may repeat (they add up) and hold nulls (zeros).
    """
    dealt, same = deal(a, b, half), b is None
    (side, side2), inner = dealt.sides, dealt.inner
    spread = dealt.packs.repartition(dealt.parts, "gi", "gj").sortWithinPartitions("gi", "gj")
    kinds, names = visitor().kinds, [c.split()[0] for c in visitor().schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one, key = visitor(), None
        held: tuple[list, list] = ([], [])

        def multiply() -> Iterator[pa.RecordBatch]:
            if key and held[1] and (held[0] or (same and key[0] == key[1])):
                left, right = (_merged(*(np.concatenate(c) for c in zip(*h, strict=True))) if h else None for h in (held[1], held[0]))
                for columns in strips(left, left if right is None else right, one, half and key[0] != key[1]):
                    if len(columns[0]):
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)
            held[0].clear()
            held[1].clear()

        for batch in batches:
            where = [batch[c].to_numpy() for c in ("gi", "gj", "of", "kk", "n")]
            for at in range(len(batch)):
                gi, gj, of, kk, count = (int(c[at]) for c in where)
                if (gi, gj) != key:
                    yield from multiply()
                    key = (gi, gj)
                place = np.cumsum(unsqueezed(batch["pos"][at].as_py(), count, "i8"))
                first = gi * side if of else gj * side2
                held[of].append((first + place // inner, kk * inner + place % inner, unsqueezed(batch["val"][at].as_py(), count, "f8")))
        yield from multiply()

    return spread.mapInArrow(run, visitor().schema)
