"""One session for all tests, and the comparison of a query with its DuckDB counterpart."""

import os
import sys

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "4g")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


def plain(frame: pd.DataFrame) -> list[tuple]:
    """Rows as sorted tuples; numbers rounded, nulls alike."""

    def value(v):
        if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, (float, np.floating)) and np.isnan(v)):
            return "null"
        if isinstance(v, (bool, np.bool_, int, np.integer)):
            return str(int(v))
        if isinstance(v, (float, np.floating)):
            v = round(float(v), 7) + 0.0
            return str(int(v)) if v.is_integer() else repr(v)
        return str(list(v)) if isinstance(v, np.ndarray) else str(v)

    names = sorted(frame.columns)
    return sorted(tuple(value(v) for v in row) for row in frame[names].astype(object).itertuples(index=False, name=None))


@pytest.fixture(scope="session")
def duck():
    def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
        con = duckdb.connect()
        con.execute("set timezone = 'UTC'")
        for name in os.listdir(sf_dir):
            con.execute(f"create view {name.removesuffix('.parquet')} as select * from '{sf_dir}/{name}'")
        return con

    return connect


@pytest.fixture(scope="session")
def agrees(spark, duck):
    """Asserts that a registered query gives its oracle's rows on the smallest tables."""
    import __spark_entry__ as entry

    own, sql = entry.queries(), entry.oracle_sql()
    con = duck(SMALL)

    def check(name: str) -> None:
        got, due = own[name](spark, SMALL).toPandas(), con.execute(sql[name]).df()
        assert sorted(got.columns) == sorted(due.columns)
        assert plain(got) == plain(due)

    return check
