import os
import sys

import pandas
import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, (ROOT, os.environ.get("PYTHONPATH", ""))))

TINY = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    made = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    made.sparkContext.setLogLevel("ERROR")
    yield made
    made.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{TINY}/{t}.parquet'")
    return con


def rows_of(frame):
    """Rows as a sorted list of texts, whole numbers alike whatever their type."""

    def plain(x):
        if x is None or x is pandas.NA or x is pandas.NaT or x != x:
            return "null"
        return str(int(x)) if isinstance(x, float) and x == int(x) else str(x)

    cols = sorted(frame.columns)
    return cols, sorted(tuple(plain(x) for x in r) for r in frame[cols].astype(object).itertuples(index=False))


def same_as_sql(spark, duck, query, sql, at=TINY):
    assert rows_of(query(spark, at).toPandas()) == rows_of(duck.sql(sql).df())
