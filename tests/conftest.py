from __future__ import annotations

import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[8]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def sf_dir() -> str:
    return SF


@pytest.fixture(scope="session")
def duck():
    import duckdb

    c = duckdb.connect()
    for path in Path(SF).glob("*.parquet"):
        c.sql(f"CREATE VIEW {path.stem} AS SELECT * FROM '{path}'")
    return c


def same_rows(df, relation) -> None:
    """Equal column names and equal rows in any order."""
    columns = sorted(df.columns)
    assert sorted(relation.columns) == columns
    key = lambda row: tuple("-" if v is None else f"{v:.9g}" if isinstance(v, float) else str(v) for v in row)
    ours = sorted(key([r[c] for c in columns]) for r in df.collect())
    names = relation.columns
    theirs = sorted(key([dict(zip(names, r, strict=True))[c] for c in columns]) for r in relation.fetchall())
    assert ours == theirs
