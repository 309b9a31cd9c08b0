import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
os.environ["PYTHONPATH"] = os.path.dirname(os.path.dirname(os.path.abspath(__file__))) + os.pathsep + os.environ.get("PYTHONPATH", "")


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[8]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def against_duckdb(spark, query, sql, sf_dir):
    """Rows of both engines as sorted tuples of strings, columns by name."""
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    left, right = query(spark, sf_dir).toPandas(), con.execute(sql).df()

    def rows(df):
        df = df[sorted(df.columns)]
        return sorted(tuple("none" if v is None or v != v else f"{float(v):.6f}" if isinstance(v, float) else str(v) for v in r) for r in df.itertuples(index=False))

    assert sorted(left.columns) == sorted(right.columns)
    assert rows(left) == rows(right)
