import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for name in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{SF}/{name}.parquet')")
    return con


@pytest.fixture(scope="session")
def same(spark, duck):
    """Compares a registered query with its SQL on the smallest tables."""

    def fmt(x):
        return f"{x:.9g}" if isinstance(x, float) else repr(x)

    def compare(run, sql):
        df = run(spark, SF)
        columns = sorted(df.columns)
        got = sorted(tuple(fmt(r[c]) for c in columns) for r in df.collect())
        cursor = duck.execute(sql)
        names = [c[0] for c in cursor.description]
        assert sorted(names) == columns
        want = sorted(tuple(fmt(r[names.index(c)]) for c in columns) for r in cursor.fetchall())
        assert got == want

    return compare
