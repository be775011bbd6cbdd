import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")
DATA = "/root/testdata"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def tiny():
    return f"{DATA}/sf0.001"


@pytest.fixture(scope="session")
def duck(tiny):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    return con


def same_rows(df, con, sql):
    """Compare a DataFrame with a DuckDB query, columns by name, rows in any order."""
    got, cols = [tuple(r) for r in df.collect()], df.columns
    res = con.execute(sql)
    names = [x[0] for x in res.description]
    want = res.fetchall()
    assert sorted(cols) == sorted(names)
    flat = lambda rows, c: sorted(repr([r[c.index(x)] for x in sorted(c)]) for r in rows)
    assert flat(got, cols) == flat(want, names)
