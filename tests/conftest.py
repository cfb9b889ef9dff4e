import os
import sys
from pathlib import Path

import duckdb
import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).parents[1]))
DATA = "/root/testdata"


@pytest.fixture(scope="session")
def spark():
    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    s.sparkContext.setLogLevel("OFF")
    yield s


@pytest.fixture(scope="session")
def duck():
    c = duckdb.connect()
    for t in os.listdir(f"{DATA}/sf0.001"):
        c.sql(f"create view {t.split('.')[0]} as select * from '{DATA}/sf0.001/{t}'")
    return c


@pytest.fixture(scope="session")
def same(spark, duck):
    """Whether a query and its SQL agree on sf0.001."""

    def check(query, sql):
        df = query(spark, f"{DATA}/sf0.001")
        names = sorted(df.columns)
        rel = duck.sql(sql)
        order = sorted(range(len(rel.columns)), key=lambda i: rel.columns[i])
        assert sorted(rel.columns) == names
        got = sorted(str(tuple(r[n] for n in names)) for r in df.collect())
        assert got == sorted(str(tuple(r[i] for i in order)) for r in rel.fetchall())

    return check
