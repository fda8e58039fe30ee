import os
import sys
from pathlib import Path

import duckdb
import pytest

ROOT = Path(__file__).resolve().parents[1]
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
DATA = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.driver.memory", "3g").config("spark.sql.adaptive.enabled", "true").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf():
    return DATA


@pytest.fixture(scope="session")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    return con


def plain(v):
    """Values of either engine in one form."""
    if v is None or v != v:
        return "NULL"
    if isinstance(v, float):
        return repr(int(v)) if v == int(v) else repr(round(v, 8))
    return repr(v)


def rows_of(columns, rows, order):
    at = [columns.index(c) for c in order]
    return sorted(tuple(plain(r[i]) for i in at) for r in rows)


@pytest.fixture(scope="session")
def agrees(spark, sf, duck):
    def check(run, sql):
        df = run(spark, sf)
        theirs = duck.sql(sql)
        order = sorted(df.columns)
        assert order == sorted(theirs.columns)
        assert rows_of(df.columns, df.collect(), order) == rows_of(theirs.columns, theirs.fetchall(), order)

    return check
