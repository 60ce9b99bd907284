"""One session for all tests, and the comparison of a query with its SQL twin."""

from __future__ import annotations

import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
DATA = "/root/testdata"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[8]").appName("tests").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("shared"))).getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


def _plain(value):
    import decimal

    if isinstance(value, float):
        return None if value != value else round(value, 6)
    if isinstance(value, decimal.Decimal):
        return float(value)
    return tuple(map(_plain, value)) if isinstance(value, (list, tuple)) else value


@pytest.fixture(scope="session")
def same_as_sql():
    """Asserts that a DataFrame has the rows of SQL over a folder's tables, or over given ones."""
    import duckdb

    def check(df, sql: str, sf_dir: str | None = None, tables: dict | None = None) -> None:
        con = duckdb.connect()
        for name in TABLES if sf_dir else ():
            con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{sf_dir}/{name}.parquet'")
        for name, arrow in (tables or {}).items():
            con.register(name, arrow)
        expected = con.sql(sql)
        columns = expected.columns
        rows = expected.fetchall()
        assert sorted(df.columns) == sorted(columns)
        got = sorted(repr([_plain(r[c]) for c in columns]) for r in df.collect())
        assert got == sorted(repr([_plain(v) for v in r]) for r in rows)

    return check
