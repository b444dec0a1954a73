from __future__ import annotations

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
        .config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def same_rows():
    """Compare a DataFrame with DuckDB SQL over the tables of a folder."""
    import duckdb
    import pandas as pd

    tables = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

    def plain(v):
        if v is None or pd.isna(v):
            return None
        v = v.item() if hasattr(v, "item") else v
        return int(v) if isinstance(v, float) and v.is_integer() else v  # a null makes integers doubles in pandas

    def rows(frame):
        columns = sorted(frame.columns)
        return sorted(repr([plain(v) for v in r]) for r in frame[columns].astype(object).itertuples(index=False))

    def check(df, sql: str, folder: str = SMALL):
        con = duckdb.connect()
        con.execute("SET TimeZone = 'UTC'")
        for t in tables:
            if os.path.exists(f"{folder}/{t}.parquet"):
                con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
        want, got = con.execute(sql).fetchdf(), df.toPandas()
        assert sorted(want.columns) == sorted(got.columns)
        assert rows(got) == rows(want)

    return check
