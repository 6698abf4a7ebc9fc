import os
import sys

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.host", "127.0.0.1")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("shared")))
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def sf_dir():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def duck(sf_dir):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def same_rows(got, want):
    """Compare two pandas frames as multisets of rows, columns by name; whole floats and ints are alike, floats to 6 places."""
    assert sorted(got.columns) == sorted(want.columns)

    def value(v):
        if v is None or v != v:
            return None
        if isinstance(v, float) or type(v).__name__.startswith("float"):
            return int(v) if float(v).is_integer() else round(float(v), 6)
        return int(v) if type(v).__name__.startswith(("int", "Int")) else v

    def rows(df):
        df = df[sorted(df.columns)].astype(object)
        return sorted(str(tuple(value(v) for v in r)) for r in df.where(df.notna(), None).itertuples(index=False, name=None))

    a, b = rows(got), rows(want)
    assert len(a) == len(b), (len(a), len(b))
    assert a == b, [x for x in zip(a, b, strict=True) if x[0] != x[1]][:3]
