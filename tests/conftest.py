import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[4]").appName("tests").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "3g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


@pytest.fixture(scope="session")
def small_dir():
    return "/root/testdata/sf0.001"


def duck(sf_dir, names):
    import duckdb

    con = duckdb.connect()
    for n in names:
        con.execute(f"create view {n} as select * from '{sf_dir}/{n}.parquet'")
    return con


def rows(df):
    """Rows of a pandas frame in a form that compares across engines."""
    out = []
    for r in df[sorted(df.columns)].astype(object).where(df.notna(), None).values.tolist():
        out.append(tuple(None if v is None else round(float(v), 6) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in r))
    return sorted(out, key=str)
