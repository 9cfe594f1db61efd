import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", f"file://{tmp_path_factory.mktemp('shared')}")
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def sf():
    return SF


def duck(sf_dir=SF, **tables):
    """A DuckDB connection with the given tables as views; keyword tables replace them."""
    import duckdb

    c = duckdb.connect()
    for f in os.listdir(sf_dir):
        if f[:-8] not in tables:
            c.sql(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{sf_dir}/{f}'")
    for name, frame in tables.items():
        c.register(name, frame)
    return c


def rows_of(df):
    """Column names in order and the sorted rows, in a form that both engines share."""
    import datetime
    import decimal

    def plain(v):
        if isinstance(v, decimal.Decimal):
            return float(v) if v != v.to_integral_value() else int(v)
        if isinstance(v, (list, tuple)):
            return tuple(plain(x) for x in v)
        if isinstance(v, datetime.datetime) and v.time() == datetime.time():
            return v.date()
        return v

    cols = sorted(df.columns)
    at = [df.columns.index(c) for c in cols]
    rows = df.collect() if hasattr(df, "collect") else df.fetchall()
    return cols, sorted((tuple(plain(r[i]) for i in at) for r in rows), key=repr)
