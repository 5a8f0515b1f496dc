import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH")]))
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def duck():
    import glob

    import duckdb

    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


@pytest.fixture(scope="session")
def same(spark, duck):
    """Compares a query with its SQL on the smallest tables."""

    def check(f, sql):
        df = f(spark, SF)
        names = sorted(df.columns)
        norm = lambda v: round(float(v), 6) if isinstance(v, float) or type(v).__name__ == "Decimal" else v
        got = sorted((tuple(norm(r[c]) for c in names) for r in df.collect()), key=str)
        cur = duck.execute(sql)
        columns = [c[0] for c in cur.description]
        assert sorted(columns) == names
        want = sorted((tuple(norm(dict(zip(columns, r, strict=True))[c]) for c in names) for r in cur.fetchall()), key=str)
        assert got == want

    return check
