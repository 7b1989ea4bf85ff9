"""Shared pieces of the text operators: tables, durable intermediates, word hashing."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The six ASCII white-space characters that separate words, as a character class.
WS_CLASS = r"[\x20\x09-\x0D]"
WS_CHARS = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only where a local session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    held = spark.sparkContext.getCheckpointDir()
    if not held:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tilecurve-"))
        held = spark.sparkContext.getCheckpointDir()
    return held


_WRITTEN: list[str] = []


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append(path)
    return spark.read.schema(df.schema).parquet(path)


def _delete(spark: SparkSession, path: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(path)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def final(df: DataFrame, label: str, mark: int) -> DataFrame:
    """df materialised, and all tables written since `mark = written()` deleted: df rested on them alone."""
    spent = _WRITTEN[mark:]
    out = materialise(df, label)
    for path in spent:
        _delete(df.sparkSession, path)
    _WRITTEN[mark:] = _WRITTEN[-1:]
    return out


def written() -> int:
    return len(_WRITTEN)


def discard(*tables: DataFrame) -> None:
    """Delete tables that materialise has written; nothing that is still to be read may rest on them."""
    for df in tables:
        spark = df.sparkSession
        top = shared_dir(spark).rstrip("/").split(":")[-1].lstrip("/")
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if f"/{top}/" in folder.replace("//", "/"):
                _delete(spark, folder)


def shuffle_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def parts_for(df: DataFrame, task_bytes: int) -> int:
    """Partitions for an exchange of df: as the session says, more where the plan's estimate of df asks for it."""
    estimate = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(shuffle_parts(df.sparkSession), estimate // task_bytes if estimate < 1 << 60 else 0)


def placed(df: DataFrame, group: str, order: list[str], name: str) -> DataFrame:
    """Adds each row's place (from 0) within its group, by `order`.

    A sort by ranges of (group, order) and the sizes of the ranges before: no task sees a whole
    group; rows of equal order are told apart by where they are read.  Groups may be null.
    """
    ranged = df.withColumn("_t", F.monotonically_increasing_id()).repartitionByRange(shuffle_parts(df.sparkSession), group, *order, "_t")
    cut = materialise(ranged.withColumn("_part", F.spark_partition_id()), "placed")
    sizes = cut.groupBy(F.col(group).alias("_g"), F.col("_part").alias("_p")).agg(F.count("*").alias("_n"))
    before = Window.partitionBy("_g").orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("_g", "_p", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    inside = Window.partitionBy(group, "_part").orderBy(*order, "_t")
    numbered = cut.withColumn("_r", F.row_number().over(inside))
    met = numbered.join(offsets, F.col(group).eqNullSafe(F.col("_g")) & (F.col("_part") == F.col("_p")))
    return met.withColumn(name, F.col("_o") + F.col("_r") - 1).drop("_g", "_p", "_o", "_r", "_part", "_t")


def words(text: Column) -> Column:
    """Words `[^\\x20\\x09-\\x0D]+` of a text; null gives an empty array."""
    split = F.split(F.coalesce(text, F.lit("")), f"{WS_CLASS}+")
    return F.filter(split, lambda w: w != "")


def crc_mod(column: str, mod: int) -> Column:
    """crc32 of an id written as text, modulo mod (null ids count as the empty text)."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % mod


# ---------------------------------------------------------------- word hashing in numpy

_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_GAMMA = np.uint64(0x9E3779B97F4A7C15)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit scrambler (splitmix finaliser)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= _MIX1
    x ^= x >> np.uint64(27)
    x *= _MIX2
    x ^= x >> np.uint64(31)
    return x


def _stream(n: int, seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64((np.arange(1, n + 1, dtype=np.uint64) + np.uint64(seed)) * _GAMMA) | np.uint64(1)


_WS = np.zeros(256, bool)
_WS[[32, 9, 10, 11, 12, 13]] = True
_BYTE = _stream(256, 1 << 20)
_BYTE[_WS] = 0
_BYTE_FOLDED = _BYTE.copy()
_BYTE_FOLDED[65:91] = _BYTE[97:123]
_POS = _stream(4096, 1 << 40)
_LANES = _stream(16, 1 << 50)


class WordHashes:
    """Hashes of the words of consecutive texts; bounds[k]:bounds[k+1] are those of text k."""

    __slots__ = ("hashes", "bounds")

    def __init__(self, hashes: np.ndarray, bounds: np.ndarray):
        self.hashes, self.bounds = hashes, bounds


def hash_words(data: np.ndarray, offsets: np.ndarray, fold: bool = True) -> WordHashes:
    """data: UTF-8 bytes; offsets: where each text begins, and the end. fold: A-Z as a-z."""
    global _POS
    n = len(data)
    if n == 0:
        return WordHashes(np.empty(0, np.uint64), np.zeros(len(offsets), np.int64))
    space = _WS[data]
    begins = np.empty(n, bool)
    begins[0] = True
    begins[1:] = space[:-1]
    begins[offsets[offsets < n]] = True
    begins &= ~space
    starts = np.flatnonzero(begins)
    if len(starts) == 0:
        return WordHashes(np.empty(0, np.uint64), np.zeros(len(offsets), np.int64))
    first = starts[0]
    lens = np.diff(np.append(starts, n))
    place = np.arange(n - first) - np.repeat(starts - first, lens)
    longest = int(lens.max())
    if longest > len(_POS):
        _POS = _stream(1 << longest.bit_length(), 1 << 40)
    values = (_BYTE_FOLDED if fold else _BYTE)[data[first:]] * _POS[place]
    return WordHashes(mix64(np.add.reduceat(values, starts - first)), np.searchsorted(starts, offsets))


def text_slices(texts: pa.Array, most: int = 1 << 18) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of whole texts of about `most` bytes."""
    texts = texts.combine_chunks() if isinstance(texts, pa.ChunkedArray) else texts
    if texts.null_count:
        texts = texts.fill_null("")
    texts = texts.cast(pa.large_string())
    n = len(texts)
    if n == 0:
        return
    offs = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1]
    raw = texts.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.empty(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + most, side="right")) - 1)
        yield i, j, data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        i = j


def shingle_sets(texts: pa.Array, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct hashes) of the width-word shingles of each text, A-Z folded.

    A text of fewer words has its whole word sequence as one shingle, a text without words none.
    """
    lanes = _LANES[:width]
    for i, j, data, offs in text_slices(texts):
        found = hash_words(data, offs)
        h, bounds = found.hashes, found.bounds
        m = len(h) - width + 1
        if m > 0:
            rolled = h[:m] * lanes[0]
            for k in range(1, width):
                rolled += h[k : k + m] * lanes[k]
            rolled = mix64(rolled)
        for k in range(j - i):
            a, b = int(bounds[k]), int(bounds[k + 1])
            if b - a >= width:
                yield i + k, np.unique(rolled[a : b - width + 1])
            elif b > a:
                with np.errstate(over="ignore"):
                    whole = (h[a:b] * lanes[: b - a]).sum(dtype=np.uint64) + _GAMMA * np.uint64(b - a)
                yield i + k, mix64(np.array([whole], np.uint64))
            else:
                yield i + k, np.empty(0, np.uint64)
