import os
import sys

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "4g")
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def sf():
    return SF


@pytest.fixture(scope="session")
def duck():
    import duckdb

    c = duckdb.connect()
    for f in os.listdir(SF):
        path = f"{SF}/{f}"
        path = f"{path}/*.parquet" if os.path.isdir(path) else path
        c.execute(f"create view {f.split('.')[0]} as select * from '{path}'")
    return c


def rows(frame) -> list:
    """Rows as sorted tuples of text, by column name; floats to six places."""
    cols = sorted(frame.columns)

    def text(v):
        if v is None or v != v:
            return "null"
        return f"{float(v):.6f}" if isinstance(v, float) else str(v)

    return sorted(tuple(text(v) for v in r) for r in frame[cols].astype(object).itertuples(index=False))
