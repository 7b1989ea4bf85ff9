"""Exact top-k inner products by the threshold algorithm over sorted per-dimension lists.

Rows are dealt into blocks; each block keeps one list per dimension, sorted by the component.
A query walks all lists in step, DEPTH entries at a time, from the end its sign favours, scores
every row it meets in full, and stops once the bound on unseen rows, the sum over dimensions of
the query component times the last component read, is below its k-th score.  A bound equal to
the k-th score does not stop the walk, so ties to smaller ids are exact.  Where the bound never
falls so low the lists are read to their end.  Every block gives its own k best; a window over
these few rows gives the result.

Row blocks stay where they are and packs of queries, the far smaller side, are sent to each of
them: a stated query set against all rows.  A task holds one row block and one pack of queries
at a time; neither side is broadcast.

Vectors that are null, or hold null or non-finite components, take no part; shorter vectors
count as if filled with zeros, empty ones as all zeros; rows whose id is null take no part.
Repeated ids are rows of their own (a query never meets a row of its own id); equal scores go to
the smaller id.  Columns of other names are ignored.  Sums beyond 2**53 are formed as whole
numbers; a score beyond 64 bits fails.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecurve.llm.common import shuffle_parts, table

K = 5
ROWS_A_BLOCK = 1 << 15
QUERIES_A_BLOCK = 512
DEPTH = 64
SCALE = 256
EXACT = float(1 << 53)


def usable(vector: Column) -> Column:
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(vector.isNotNull() & ~bad, F.lit(False))


def sorted_lists(x: np.ndarray) -> np.ndarray:
    """Per dimension (rows of the result) the row numbers by falling component."""
    return np.ascontiguousarray(np.argsort(-x, axis=0, kind="stable").T.astype(np.int32))


def threshold_search(x: np.ndarray, lists: np.ndarray, ids: np.ndarray, query: np.ndarray, own: int, k: int, step: int = DEPTH) -> tuple[list[tuple[int, int]], int]:
    """The k best (score, id) of rows not of id `own`, and how many rows were scored."""
    n = len(x)
    exact = float(np.abs(query).max(initial=0)) * float(np.abs(x).max(initial=0)) * max(1, x.shape[1]) < EXACT
    xs, q = (x, query) if exact else (x.astype(object), query.astype(object))
    up, down = np.flatnonzero(query > 0), np.flatnonzero(query < 0)
    first, last = lists[up], lists[down]
    unseen = np.ones(n, bool)
    scores, rows = xs[:0] @ q, ids[:0]
    scored, depth = 0, 0
    while True:
        at = min(n, depth + step)
        met = np.concatenate([first[:, depth:at].ravel(), last[:, n - at : n - depth].ravel()])
        if len(met) == 0 and at < n:  # no component of the query counts: all rows have score 0
            at = n
        fresh = np.unique(met[unseen[met]]) if len(met) else np.flatnonzero(unseen)
        if len(fresh):
            unseen[fresh] = False
            scored += len(fresh)
            other = fresh[ids[fresh] != own]
            scores, rows = np.concatenate([scores, xs[other] @ q]), np.concatenate([rows, ids[other]])
            if len(rows) > k and exact:  # whole numbers below 2**53: only the k-th score and above stay
                high = scores >= np.partition(scores, len(scores) - k)[len(scores) - k]
                scores, rows = scores[high], rows[high]
            order = np.lexsort((rows, -scores))[:k] if exact else sorted(range(len(rows)), key=lambda i: (-int(scores[i]), int(rows[i])))[:k]
            scores, rows = scores[order], rows[order]
        if at >= n:
            break
        if len(rows) == k:
            bound = (xs[first[:, at - 1], up] * q[up]).sum() + (xs[last[:, n - at], down] * q[down]).sum()
            if bound < scores[-1]:
                break
        depth = at
    return [(int(s), int(r)) for s, r in zip(scores, rows, strict=True)], scored


def _matrix(vectors: pa.ChunkedArray | pa.Array) -> np.ndarray:
    a = vectors.combine_chunks() if isinstance(vectors, pa.ChunkedArray) else vectors
    flat = a.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    sizes = np.diff(a.offsets.to_numpy())
    wide = int(sizes.max(initial=0))
    if len(sizes) and (sizes == wide).all():
        return flat.reshape(len(sizes), wide)
    out = np.zeros((len(sizes), wide))
    out[np.repeat(np.arange(len(sizes)), sizes), np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = flat
    return out


PACK = "block long, n long, width long, ids binary, data binary"


def _packed(key: tuple, group: pa.Table) -> pa.Table:
    x = _matrix(group["vector"])
    ids = group["vec_id"].to_numpy().astype(np.int64)
    return pa.table({"block": [key[0].as_py()], "n": [len(ids)], "width": [x.shape[1]], "ids": [ids.tobytes()], "data": [x.tobytes()]})


def _opened(row: dict) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(row["ids"], np.int64), np.frombuffer(row["data"], np.float64).reshape(row["n"], row["width"])


FOUND = "query_id long, vec_id long, score long, scored long"


def _met(k: int):
    """Rows sorted by block: a block's own rows come first, then the packs of queries it is asked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, ids, x, lists = None, np.empty(0, np.int64), np.empty((0, 0)), None
        for batch in batches:
            for row in batch.to_pylist():
                if not row["asked"]:
                    held, (ids, x) = row["block"], _opened(row)
                    lists = sorted_lists(x)
                    continue
                if held != row["block"]:
                    continue  # a block without rows
                asked, qs = _opened(row)
                qs = np.pad(qs, ((0, 0), (0, max(0, x.shape[1] - qs.shape[1]))))[:, : x.shape[1]]
                out: dict[str, list] = {"query_id": [], "vec_id": [], "score": [], "scored": []}
                for own, q in zip(asked.tolist(), qs, strict=True):
                    best, scored = threshold_search(x, lists, ids, q, own, k)
                    for s, r in best:
                        for c, v in zip(out, (own, r, s, scored), strict=True):
                            out[c].append(v)
                yield pa.RecordBatch.from_pydict(out, pa.schema([(c, pa.int64()) for c in out]))

    return run


def top_k(rows: DataFrame, queries: DataFrame, k: int = K, rows_a_block: int | None = None, queries_a_block: int = QUERIES_A_BLOCK) -> DataFrame:
    """rows, queries: vec_id long, vector array<double> of whole numbers.  query_id, rank, vec_id, score, scored.

    scored: how many rows of the block that holds vec_id the query scored.  Queries that repeat an
    id must repeat the vector too; each id is answered once.  rows_a_block (None: so many that
    every task has two blocks, ROWS_A_BLOCK at most) bounds what a task holds.
    """
    spark = rows.sparkSession
    n, m = rows.count(), queries.count()
    tasks = max(shuffle_parts(spark), spark.sparkContext.defaultParallelism)
    rows_a_block = rows_a_block or min(ROWS_A_BLOCK, max(1024, -(-n // (2 * tasks))))

    def packs(df: DataFrame, blocks: int) -> DataFrame:
        keyed = df.select((F.pmod(F.xxhash64("vec_id", "vector"), F.lit(blocks))).alias("block"), "vec_id", "vector")
        return keyed.groupBy("block").applyInArrow(_packed, PACK)

    blocks = max(1, -(-n // rows_a_block))
    left = packs(rows, blocks).withColumn("asked", F.lit(False))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    right = packs(queries.dropDuplicates(["vec_id"]), max(1, -(-m // queries_a_block))).withColumn("block", every).withColumn("asked", F.lit(True))
    met = left.unionByName(right).repartition(min(blocks, 4 * tasks), "block").sortWithinPartitions("block", "asked")
    by = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = met.mapInArrow(_met(k), FOUND).withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score", "scored")


def quantised(embeddings: DataFrame, scale: int = SCALE) -> DataFrame:
    ok = embeddings.where(F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v")).where(usable(F.col("v")))
    return ok.select("vec_id", F.transform("v", lambda x: F.floor(x * scale).cast("double")).alias("vector"))


def op4_threshold_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = quantised(table(spark, sf_dir, "embeddings"))
    return top_k(rows, rows.where(F.col("vec_id") % 50 == 0)).drop("scored")  # columns as in the SQL


_SQL = f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor({SCALE} * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, r.vec_id, CAST(list_sum(list_transform(list_zip(q.v, r.v), lambda p: p[1] * p[2])) AS BIGINT) AS score FROM v q JOIN v r ON q.vec_id % 50 = 0 AND q.vec_id <> r.vec_id),
k AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM k WHERE rank <= {K}"""

QUERIES = {"op4_threshold_top_k": op4_threshold_top_k}
SQL = {"op4_threshold_top_k": _SQL}
