import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return s


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return con


def rows(df, digits=6):
    """Rows as sorted tuples of text, columns by name."""
    df = df[sorted(df.columns)]
    clean = lambda x: "" if x is None or x != x else str(round(float(x), digits) + 0.0) if isinstance(x, float) or hasattr(x, "dtype") and x.dtype.kind == "f" else str(x)
    return sorted(tuple(clean(x) for x in r) for r in df.itertuples(index=False, name=None))


@pytest.fixture(scope="session")
def same(spark, duck):
    def check(query, sql, digits=6):
        a, b = query(spark, SF).toPandas(), duck.execute(sql).df()
        assert sorted(a.columns) == sorted(b.columns)
        x, y = rows(a.astype({c: "float64" for c in a.columns if a[c].dtype.kind in "iuf"}), digits), rows(b.astype({c: "float64" for c in b.columns if b[c].dtype.kind in "iuf"}), digits)
        assert x == y

    return check
