import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")
SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.maxMetadataStringLength", "100000")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for f in os.listdir(SMALL):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SMALL}/{f}'")
    return con


@pytest.fixture(scope="session")
def same(spark, duck):
    """Checks that a registered query and its SQL give the same rows."""

    def check(query, sql):
        df = query(spark, SMALL)
        got = [tuple(r) for r in df.collect()]
        found = duck.execute(sql)
        columns, want = [c[0] for c in found.description], found.fetchall()
        assert sorted(df.columns) == sorted(columns)
        order = [columns.index(c) for c in df.columns]
        key = lambda r: repr(r)
        assert sorted(got, key=key) == sorted((tuple(r[i] for i in order) for r in want), key=key)

    return check
