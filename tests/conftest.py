import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "3").config("spark.ui.enabled", "false").config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session


@pytest.fixture(scope="session")
def sf_dir():
    return "/root/testdata/sf0.001"


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    import decimal

    if isinstance(v, float):
        return round(v, 6)
    return float(v) if isinstance(v, decimal.Decimal) else v


@pytest.fixture(scope="session")
def same_as_sql(spark, sf_dir):
    """Runs a query and its SQL on the small tables and compares names and rows."""
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")

    def check(query, sql):
        df = query(spark, sf_dir)
        names = sorted(df.columns)
        got = sorted(repr(tuple(plain(r[c]) for c in names)) for r in df.collect())
        found = con.sql(sql)
        assert sorted(found.columns) == names
        at = [found.columns.index(c) for c in names]
        assert got == sorted(repr(tuple(plain(r[i]) for i in at)) for r in found.fetchall())

    return check
