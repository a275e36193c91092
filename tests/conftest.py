import os
import sys

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{DATA}/{t}.parquet'")
    return con


def same(df, relation) -> None:
    """Rows of a Spark and a DuckDB result, columns by name, in any order."""
    names = sorted(df.columns)
    assert names == sorted(relation.columns)
    text = lambda v: "null" if v is None else f"{float(v):.6g}" if isinstance(v, float) or type(v).__name__ == "Decimal" else str(v)
    ours = sorted(tuple(text(r[n]) for n in names) for r in df.collect())
    at = [relation.columns.index(n) for n in names]
    theirs = sorted(tuple(text(r[i]) for i in at) for r in relation.fetchall())
    assert ours == theirs
