import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
SMALL = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    from densecore.session import share_code

    made = (
        SparkSession.builder.master("local[4]").appName("tests").config("spark.sql.shuffle.partitions", "4").config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("shared"))).config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse"))).getOrCreate()
    )
    made.sparkContext.setLogLevel("ERROR")
    return share_code(made)


@pytest.fixture(scope="session")
def sf():
    return SMALL


@pytest.fixture(scope="session")
def duck():
    import glob

    import duckdb

    con = duckdb.connect()
    for path in glob.glob(f"{SMALL}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(path)[:-8]} AS SELECT * FROM '{path}'")
    return con


def rows_of(frame):
    """Order-free rows with columns by name."""
    import pandas as pd

    columns = sorted(frame.columns)

    def plain(x):
        if x is None or x is pd.NA or x is pd.NaT or x != x:
            return "null"
        if hasattr(x, "isoformat"):
            return x.isoformat()
        if isinstance(x, bool):
            return str(x)
        if isinstance(x, (int, float)) and float(x).is_integer():
            return str(int(x))
        return str(x)

    return columns, sorted(tuple(plain(v) for v in row) for row in frame[columns].astype(object).itertuples(index=False, name=None))


@pytest.fixture(scope="session")
def same(spark, sf, duck):
    def check(query, sql):
        import pandas as pd

        got, want = query(spark, sf).toPandas(), duck.sql(sql).df()
        for df in (got, want):
            for c in df.columns:
                if pd.api.types.is_datetime64_any_dtype(df[c]):
                    df[c] = df[c].astype("datetime64[us]").astype(str)
        assert rows_of(got) == rows_of(want)

    return check
