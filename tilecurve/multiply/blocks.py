"""Sums of blocks and streaming over groups of rows, in Arrow batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROWS_A_BATCH = 256


def blocks_of(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """(rows, values) of a column of arrays of one length."""
    a = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = a.flatten().to_numpy()
    return flat.reshape(len(a), len(flat) // max(1, len(a)))


def block_views(column: pa.Array) -> list[np.ndarray]:
    """Views of arrays of any lengths."""
    flat, ends = column.flatten().to_numpy(), column.offsets.to_numpy()
    ends = ends - ends[0]
    return [flat[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


def array_column(blocks: list[np.ndarray]) -> pa.ListArray:
    flat = np.concatenate(blocks) if blocks else np.empty(0)
    ends = np.concatenate([[0], np.cumsum([len(b) for b in blocks])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))


def by_groups(df: DataFrame, keys: list[str], visit: Callable[[tuple, pa.Table], Iterator[tuple]], names: list[str], schema: str, parts: int | None = None) -> DataFrame:
    """visit(key, rows) for each run of equal keys, in one Python pass over each partition.

    Rows are dealt and sorted by key first; visit yields rows whose last entry is a block.
    """
    spread = (df.repartition(parts, *keys) if parts else df.repartition(*keys)).sortWithinPartitions(*keys)

    def emit(rows: list[tuple]) -> pa.RecordBatch:
        columns = [pa.array([r[k] for r in rows], pa.int64()) for k in range(len(names) - 1)]
        return pa.RecordBatch.from_arrays([*columns, array_column([r[-1] for r in rows])], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []
        key, out = None, []
        for batch in batches:
            if not len(batch):
                continue
            columns = np.column_stack([batch[k].to_numpy() for k in keys])
            cuts = np.flatnonzero((columns[1:] != columns[:-1]).any(1)) + 1
            t = pa.Table.from_batches([batch])
            for lo, hi in zip([0, *cuts], [*cuts, len(batch)], strict=True):
                now = tuple(int(x) for x in columns[lo])
                if held and now != key:
                    out += visit(key, pa.concat_tables(held))
                    held = []
                key = now
                held.append(t.slice(lo, hi - lo))
                if len(out) >= ROWS_A_BATCH:
                    yield emit(out)
                    out = []
        if held:
            out += visit(key, pa.concat_tables(held))
        if out:
            yield emit(out)

    return spread.mapInArrow(run, schema)


def sum_blocks(df: DataFrame, keys: list[str], coef: str | None = None, how: str = "arrow") -> DataFrame:
    """keys, blk: the sum of coef * blk over equal keys.

    `arrow` streams numpy sums; `native` gathers the few blocks of a key (a constant of the
    recipe) and sums with array functions in the JVM.
    """
    rows = df.select(*keys, (F.col(coef) if coef else F.lit(1)).cast("double").alias("_c"), "blk")
    if how == "native":
        scaled = rows.withColumn("blk", F.transform("blk", lambda x: x * F.col("_c")))
        gathered = scaled.groupBy(*keys).agg(F.collect_list("blk").alias("all"))
        total = F.aggregate(F.slice("all", 2, F.size("all")), F.element_at("all", 1), lambda acc, x: F.zip_with(acc, x, lambda a, b: a + b))
        return gathered.select(*keys, total.alias("blk"))

    def visit(key: tuple, t: pa.Table) -> Iterator[tuple]:
        yield (*key, t["_c"].to_numpy() @ blocks_of(t["blk"]))

    typed = rows.select(*[F.col(k).cast("bigint").alias(k) for k in keys], "_c", "blk")
    return by_groups(typed, keys, visit, [*keys, "blk"], ", ".join(f"{k} bigint" for k in keys) + ", blk array<double>")


def gather_blocks(cells: DataFrame, keys: list[str], size: int, extra: str | None = None) -> DataFrame:
    """keys, nnz, blk from cells (keys, off, v): dense blocks of `size` values, repeated cells summed.

    Linear in cells and block sizes.  extra: a column whose least value a block is kept (as `extra`).
    """
    names = [*keys, *([extra] if extra else []), "nnz", "blk"]

    def visit(key: tuple, t: pa.Table) -> Iterator[tuple]:
        block = np.bincount(t["off"].to_numpy(), t["v"].to_numpy(), minlength=size)
        yield (*key, *([int(t[extra].to_numpy().min())] if extra else []), int(np.count_nonzero(block)), block)

    typed = cells.select(*[F.col(k).cast("bigint").alias(k) for k in keys], F.col("off").cast("bigint").alias("off"), F.col("v").cast("double").alias("v"), *([extra] if extra else []))
    return by_groups(typed, keys, visit, names, ", ".join(f"{k} bigint" for k in names[:-1]) + ", blk array<double>")
