import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "4g")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("checkpoints")))
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def duck(sf):
    import os

    import duckdb

    c = duckdb.connect()
    for t in os.listdir(sf):
        c.execute(f"create view {t[:-8]} as select * from read_parquet('{sf}/{t}')")
    return c


@pytest.fixture(scope="session")
def same():
    """Compare a frame with SQL rows, columns by name, rows in any order."""

    def check(df, c, sql):
        q = c.sql(sql)
        cols = sorted(df.columns)
        assert cols == sorted(q.columns)
        ix = [q.columns.index(x) for x in cols]
        key = lambda r: tuple(map(str, r))
        assert sorted((tuple(r) for r in df.select(*cols).collect()), key=key) == sorted((tuple(r[i] for i in ix) for r in q.fetchall()), key=key)

    return check
