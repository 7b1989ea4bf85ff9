"""Packing texts into length buckets whose boundaries minimise padding.

The histogram of lengths is one global aggregate with a row for every length that occurs, at
most as many as the longest text has words.  A dynamic program on the driver chooses at most
`buckets` boundaries; every text is padded to the boundary of its bucket, and batches of a
token budget are formed inside each bucket in the order of (doc_id, length).

Null text has length 0; texts of length 0 take a place in the lowest bucket.  Repeated rows
each take their own place; of equally good boundaries the earliest cut is taken.  Columns of other names are ignored.  An empty table gives
an empty result.  A text longer than the budget, however long, forms a batch of its own.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import materialise, placed, table, words

BUCKETS = 8
BUDGET = 16384


def optimal_boundaries(histogram: list[tuple[int, int]], buckets: int = BUCKETS) -> list[int]:
    """Upper bounds of at most `buckets` ranges of length with the least total padding.

    Divide and conquer over the monotone cut positions: O(buckets * D log D) for D lengths.
    Of equally good cuts the earliest is taken.
    """
    if not histogram:
        return []
    histogram = sorted(histogram)
    length = np.array([x for x, _ in histogram], np.int64)
    count = np.array([c for _, c in histogram], np.int64)
    d = len(length)
    below = np.concatenate([[0], np.cumsum(count)])
    # padding of a range = boundary * texts - tokens; the tokens are the same for every choice
    best = length * below[1:]
    cuts = []
    for _ in range(1, min(buckets, d)):
        nxt, cut = best.copy(), np.full(d, -1, np.int64)
        todo = [(0, d - 1, 0, d - 1)]
        while todo:
            lo, hi, a, b = todo.pop()
            if lo > hi:
                continue
            mid = (lo + hi) // 2
            top = min(mid - 1, b)
            at = a
            if top >= a:
                costs = best[a : top + 1] + length[mid] * (below[mid + 1] - below[a + 1 : top + 2])
                k = int(costs.argmin())
                at = a + k
                if costs[k] < nxt[mid]:
                    nxt[mid], cut[mid] = costs[k], at
            todo += [(lo, mid - 1, a, at), (mid + 1, hi, at, b)]
        cuts.append(cut)
        best = nxt
    bounds, at = [], d - 1
    for cut in reversed(cuts):
        if at < 0:
            break
        if cut[at] >= 0:
            bounds.append(int(length[at]))
            at = int(cut[at])
    bounds.append(int(length[at]))
    return sorted(bounds)


def length_histogram(docs: DataFrame) -> DataFrame:
    return docs.groupBy(F.col("n_tokens").alias("length")).agg(F.count("*").alias("texts"))


def pack(docs: DataFrame, buckets: int = BUCKETS, budget: int = BUDGET) -> DataFrame:
    """docs: doc_id, n_tokens.  Adds bucket, boundary, batch, slot (place in the batch), padding.

    Places inside a bucket come from a range-partitioned sort and per-partition counts, so no
    task sees a whole bucket; only (doc_id, n_tokens) are moved.
    """
    lengths = materialise(docs.select("doc_id", F.col("n_tokens").cast("long").alias("n_tokens")), "lengths")
    rows = length_histogram(lengths).toArrow()  # one row a length
    histogram = list(zip(rows["length"].to_pylist(), rows["texts"].to_pylist(), strict=True))
    bounds = optimal_boundaries(histogram, buckets)
    edges = F.array(*[F.lit(b).cast("long") for b in bounds]) if bounds else F.array().cast("array<bigint>")
    dealt = lengths.withColumn("bucket", F.size(F.filter(edges, lambda b: b < F.col("n_tokens"))))
    place = placed(dealt, "bucket", ["doc_id", "n_tokens"], "at")
    boundary = F.element_at(edges, F.col("bucket") + 1)
    each = F.greatest(F.lit(1), F.floor(F.lit(budget) / F.greatest(boundary, F.lit(1))))
    at = F.col("at")
    return place.select(
        "doc_id",
        "n_tokens",
        F.col("bucket").cast("long").alias("bucket"),
        boundary.alias("boundary"),
        F.floor(at / each).cast("long").alias("batch"),
        (at % each).cast("long").alias("slot"),
        (boundary - F.col("n_tokens")).alias("padding"),
    )


def token_lengths(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.size(words(F.col("text"))).cast("long").alias("n_tokens"))


def op1_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(token_lengths(table(spark, sf_dir, "documents")))


def _sql() -> str:
    """The dynamic program as one common table expression per bucket."""
    layers, k = [], BUCKETS
    layers.append("l1 AS (SELECT j, len * below AS cost, CAST(-1 AS BIGINT) AS cut FROM h)")
    for b in range(2, k + 1):
        layers.append(
            f"""l{b} AS (SELECT j, arg_min(cut, (cost, cut)) AS cut, min(cost) AS cost FROM (
            SELECT j, cost, CAST(-1 AS BIGINT) AS cut FROM l{b - 1}
            UNION ALL SELECT h.j, p.cost + h.len * (h.below - q.below), p.j FROM h JOIN l{b - 1} p ON p.j < h.j JOIN h q ON q.j = p.j) GROUP BY j)"""
        )
    trace = [f"t{k} AS (SELECT (SELECT max(j) FROM h) AS pos)"]
    bounds = []
    for b in range(k, 1, -1):
        trace.append(f"t{b - 1} AS (SELECT CASE WHEN l.cut >= 0 THEN l.cut ELSE t.pos END AS pos FROM t{b} t JOIN l{b} l ON l.j = t.pos)")
    for b in range(1, k + 1):
        bounds.append(f"SELECT pos FROM t{b}")
    return f"""
WITH d AS (SELECT doc_id, CAST(len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda w: w <> '')) AS BIGINT) AS n_tokens FROM documents),
g AS (SELECT n_tokens AS len, count(*) AS c FROM d GROUP BY 1),
h AS (SELECT row_number() OVER (ORDER BY len) - 1 AS j, len, CAST(sum(c) OVER (ORDER BY len) AS BIGINT) AS below FROM g),
{", ".join(layers)},
{", ".join(trace)},
e AS (SELECT DISTINCT len AS boundary FROM h WHERE j IN ({" UNION ALL ".join(bounds)})),
b AS (SELECT boundary, row_number() OVER (ORDER BY boundary) - 1 AS bucket, lag(boundary, 1, -1) OVER (ORDER BY boundary) AS above FROM e),
p AS (SELECT doc_id, n_tokens, bucket, boundary, row_number() OVER (PARTITION BY bucket ORDER BY doc_id, n_tokens) - 1 AS rn, greatest(1, {BUDGET} // greatest(boundary, 1)) AS each FROM d JOIN b ON n_tokens > above AND n_tokens <= boundary)
SELECT doc_id, n_tokens, CAST(bucket AS BIGINT) AS bucket, boundary, CAST(rn // each AS BIGINT) AS batch, CAST(rn % each AS BIGINT) AS slot, boundary - n_tokens AS padding FROM p"""


QUERIES = {"op1_length_buckets": op1_length_buckets}
SQL = {"op1_length_buckets": _sql()}
