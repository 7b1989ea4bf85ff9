"""Sources: given tables, stored tiles, coordinate text files, index grids, and a data source of its own."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, InputPartition, LessThanOrEqual
from pyspark.sql.types import StructType

from tilecurve.layout.ranges import box_scan, box_to_ranges
from tilecurve.layout.tiling import MatrixMeta, TiledMatrix

ELEM = "i BIGINT, j BIGINT, v DOUBLE"
SIDECAR = "_matrix_meta"


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_coo(spark: SparkSession, path: str, fmt: str = "csv", **options) -> DataFrame:
    """Elements from csv, json, orc or parquet with the fixed schema."""
    return spark.read.schema(ELEM).options(**options).format(fmt).load(path)


def index_grid(spark: SparkSession, m: int, n: int) -> DataFrame:
    return spark.range(m * n).select(F.expr(f"id div {n}").alias("i"), F.expr(f"id % {n}").alias("j"))


def read_meta(spark: SparkSession, path: str) -> MatrixMeta:
    text = spark.read.text(f"{path}/{SIDECAR}").first()["value"]
    return MatrixMeta(**json.loads(text))


def read_tiles(spark: SparkSession, path: str, box: tuple[int, int, int, int] | None = None) -> TiledMatrix:
    """Stored tiles; a box (i0, i1, j0, j1) becomes ranges of s that prune files and row groups."""
    meta = read_meta(spark, path)
    tiles = spark.read.parquet(f"{path}/tiles")
    return TiledMatrix(tiles if box is None else box_scan(tiles, meta, *box), meta)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class PositionReader(DataSourceReader):
    """Positions and tile coordinates of a box, one partition a range; bounds on s are taken over."""

    def __init__(self, options: dict):
        self.d, self.curve = int(options["depth"]), options.get("curve", "z")
        box = [int(x) for x in options.get("box", f"0,{1 << self.d},0,{1 << self.d}").split(",")]
        self.ranges = box_to_ranges(*box, self.d, self.curve)
        self.box = box

    def pushFilters(self, filters):  # noqa: ANN001, ANN201, N802
        for f in filters:
            lo, hi = -1, 1 << 62
            if getattr(f, "attribute", None) == ("s",):
                if isinstance(f, GreaterThanOrEqual):
                    lo = f.value
                elif isinstance(f, LessThanOrEqual):
                    hi = f.value
                elif isinstance(f, EqualTo):
                    lo = hi = f.value
                else:
                    yield f
                    continue
                self.ranges = [(max(a, lo), min(b, hi)) for a, b in self.ranges if max(a, lo) <= min(b, hi)]
            else:
                yield f

    def partitions(self):  # noqa: ANN201
        return [_Range(a, b) for a, b in self.ranges] or [_Range(0, -1)]

    def read(self, partition):  # noqa: ANN001, ANN201
        from tilecurve.layout.curves import DIGIT, NEXT

        inverse = [[row.index(x) for x in range(4)] for row in DIGIT[self.curve]]
        i0, i1, j0, j1 = self.box
        for s in range(partition.lo, partition.hi + 1):
            i = j = state = 0
            for b in range(self.d - 1, -1, -1):
                q = inverse[state][(s >> (2 * b)) & 3]
                i, j, state = i * 2 + (q >> 1), j * 2 + (q & 1), NEXT[self.curve][state][q]
            if i0 <= i < i1 and j0 <= j < j1:
                yield (s, i, j)


class TileKeys(DataSource):
    """spark.read.format("tile_keys").option("depth", d).option("curve", c).option("box", "i0,i1,j0,j1")

    The keys of a tiled matrix, to be joined with stored tiles; a grid is never listed beyond the box.
    """

    @classmethod
    def name(cls) -> str:
        return "tile_keys"

    def schema(self) -> str:
        return "s bigint, ti bigint, tj bigint"

    def reader(self, schema: StructType) -> DataSourceReader:
        return PositionReader(self.options)


class TileReader(PositionReader):
    """The stored tiles of a box: each range of positions is a partition and a filter of its scan."""

    def __init__(self, options: dict):
        self.path = options["path"]
        root, where = self._store(f"{self.path}/{SIDECAR}")
        with root.open_input_stream(self._sidecar(root, where)) as f:
            meta = MatrixMeta(**json.loads(f.read()))
        box = options.get("box")
        if box:
            i0, i1, j0, j1 = (int(x) for x in box.split(","))
            box = f"{i0 // meta.t_r},{-(-i1 // meta.t_r)},{j0 // meta.t_c},{-(-j1 // meta.t_c)}"
        super().__init__({"depth": meta.d, "curve": meta.layout} | ({"box": box} if box else {}))

    @staticmethod
    def _store(path: str) -> tuple:
        from pyarrow import fs

        return fs.FileSystem.from_uri(path if "://" in path else f"file://{path.removeprefix('file:')}")

    @staticmethod
    def _sidecar(root, where: str) -> str:  # noqa: ANN001
        from pyarrow import fs

        found = root.get_file_info(where)
        if found.type == fs.FileType.File:
            return where
        return next(x.path for x in root.get_file_info(fs.FileSelector(where)) if x.base_name.startswith("part-"))

    def read(self, partition):  # noqa: ANN001, ANN201
        import pyarrow.dataset as ds

        root, where = self._store(f"{self.path}/tiles")
        s = ds.field("s")
        tiles = ds.dataset(where, filesystem=root, format="parquet", partitioning="hive")
        i0, i1, j0, j1 = self.box
        inside = (ds.field("ti") >= i0) & (ds.field("ti") < i1) & (ds.field("tj") >= j0) & (ds.field("tj") < j1)
        for batch in tiles.to_batches(columns=["s", "ti", "tj", "blk"], filter=(s >= partition.lo) & (s <= partition.hi) & inside):
            if len(batch):
                yield batch


class StoredTiles(DataSource):
    """spark.read.format("tiled_matrix").option("box", "i0,i1,j0,j1").load(path): tiles that meet a box of elements."""

    @classmethod
    def name(cls) -> str:
        return "tiled_matrix"

    def schema(self) -> str:
        return "s bigint, ti bigint, tj bigint, blk array<double>"

    def reader(self, schema: StructType) -> DataSourceReader:
        return TileReader(self.options)


def register_sources(spark: SparkSession) -> None:
    """Readers with pushFilters need the session's switch for filters of Python sources."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(TileKeys)
    spark.dataSource.register(StoredTiles)


def matrix_from_table(df: DataFrame, row: str, column: str, value: str | None = None, on_null: str = "zero") -> DataFrame:
    """Elements from any table: whole-number key columns, values summed (none: rows counted).

    on_null `zero` leaves rows with a null key or value out, `error` fails on them.
    """
    v = F.col(value).cast("double") if value else F.lit(1.0)
    picked = df.select(F.col(row).cast("bigint").alias("i"), F.col(column).cast("bigint").alias("j"), v.alias("v"))
    missing = F.col("i").isNull() | F.col("j").isNull() | F.col("v").isNull()
    if on_null == "error":
        picked = picked.withColumn("v", F.when(missing, F.raise_error(F.lit("null in a matrix"))).otherwise(F.col("v")))
    return picked.where(~missing | F.lit(on_null == "error")).groupBy("i", "j").agg(F.sum("v").alias("v"))


def ranked_keys(df: DataFrame, key: str) -> DataFrame:
    """key, rank: 0, 1, ... in the order of the keys, without a window over all of them.

    Keys are range-partitioned and numbered inside partitions; partition offsets are one row each.
    """
    from pyspark.sql import Window

    from tilecurve.durable import checkpointed

    keys = df.select(F.col(key).alias("key")).where("key IS NOT NULL").distinct()
    placed = checkpointed(keys.repartitionByRange("key").withColumn("part", F.spark_partition_id()))
    sizes = placed.groupBy("part").agg(F.count("*").alias("n"))
    before = sizes.alias("a").join(F.broadcast(sizes.alias("b")), F.col("b.part") < F.col("a.part"), "left")
    offsets = before.groupBy("a.part").agg(F.coalesce(F.sum("b.n"), F.lit(0)).alias("offset"))
    rn = F.row_number().over(Window.partitionBy("part").orderBy("key"))
    return placed.join(F.broadcast(offsets), "part").select("key", (rn - 1 + F.col("offset")).alias("rank"))
