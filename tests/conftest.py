import os
import sys
from pathlib import Path

import duckdb
import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))
SMALL = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")


@pytest.fixture(scope="session")
def spark():
    conf = {"spark.sql.shuffle.partitions": "8", "spark.driver.memory": "6g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC"}
    session = SparkSession.builder.master("local[8]").config(map=conf).getOrCreate()
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


def _canonical(value):
    if isinstance(value, float):
        return f"{value:.6g}"
    if isinstance(value, list):
        return str([_canonical(v) for v in value])
    return str(value)


@pytest.fixture(scope="session")
def same_as_sql():
    """Holds a query's rows against DuckDB's for its SQL on the tables of a folder."""

    def check(df, sql: str, sf_dir: str) -> None:
        con = duckdb.connect()
        for name in os.listdir(sf_dir):
            pattern = f"{sf_dir}/{name}/*.parquet" if os.path.isdir(f"{sf_dir}/{name}") else f"{sf_dir}/{name}"
            con.execute(f"CREATE VIEW {name.split('.')[0]} AS SELECT * FROM read_parquet('{pattern}')")
        got = con.execute(f"SELECT * FROM ({sql}) q")
        names = [c[0] for c in got.description]
        assert sorted(names) == sorted(df.columns)
        want = sorted(tuple(map(_canonical, r)) for r in got.fetchall())
        assert sorted(tuple(map(_canonical, r)) for r in df.select(*names).collect()) == want

    return check
