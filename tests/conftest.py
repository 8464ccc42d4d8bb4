import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")
DATA = "/root/testdata"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.driver.memory", "3g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.host", "127.0.0.1").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("checkpoints"))).getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for name in sorted(os.listdir(f"{DATA}/sf0.01")):
        con.execute(f"create view {name.removesuffix('.parquet')} as select * from '{DATA}/sf0.01/{name}'")
    return con


@pytest.fixture(scope="session")
def same(spark, duck):
    """Checks a query against its SQL on sf0.01."""

    def plain(value):
        return value.item() if hasattr(value, "item") else value

    def check(query, sql):
        mine = query(spark, f"{DATA}/sf0.01")
        names = sorted(mine.columns)
        theirs = duck.execute(sql)
        order = [[d[0] for d in theirs.description].index(n) for n in names]
        want = sorted(repr(tuple(plain(r[i]) for i in order)) for r in theirs.fetchall())
        got = sorted(repr(tuple(plain(r[n]) for n in names)) for r in mine.collect())
        assert got == want

    return check
