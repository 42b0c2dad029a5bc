import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]")
        .appName("tests")
        .config("spark.driver.memory", "4g")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("shared")))
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def compare(spark):
    """Runs a query and its SQL and compares rows without order."""
    duckdb = pytest.importorskip("duckdb")
    import pandas as pd

    from evenkeel.sources.tables import NAMES

    def text(x):
        return "null" if x is None or x is pd.NA or x != x else f"{x:.9g}" if isinstance(x, float) else str(x)

    def run(query, sql, sf_dir):
        con = duckdb.connect()
        for t in NAMES:
            con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
        a, b = query(spark, sf_dir).toPandas(), con.execute(sql).df()
        assert sorted(a.columns) == sorted(b.columns)
        rows = [sorted(tuple(text(x) for x in r) for r in df[sorted(df.columns)].itertuples(index=False)) for df in (a, b)]
        assert rows[0] == rows[1]

    return run
