import os
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[1]
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def sf():
    return SF


@pytest.fixture(scope="session")
def duck():
    import duckdb

    c = duckdb.connect()
    for t in Path(SF).glob("*.parquet"):
        c.sql(f"create view {t.stem} as select * from '{t}'")
    return c


def same(df, relation):
    """Rows and column names equal, in any order; doubles to nine digits."""
    import math

    def cell(v):
        if v is None or isinstance(v, float) and math.isnan(v):
            return "none"
        if isinstance(v, float):
            return f"{v:.9g}"
        return str(v)

    def rows(values, columns):
        order = sorted(range(len(columns)), key=lambda i: columns[i])
        return sorted(tuple(cell(r[i]) for i in order) for r in values)

    assert sorted(df.columns) == sorted(relation.columns)
    a, b = rows([tuple(r) for r in df.collect()], df.columns), rows(relation.fetchall(), relation.columns)
    assert len(a) == len(b)
    for x, y in zip(a, b, strict=True):
        assert x == y
