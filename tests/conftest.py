import os
import sys

import duckdb
import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session


@pytest.fixture(scope="session")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    return con


def rows(pandas_frame):
    """Rows in one order, with what engines show differently made alike."""
    import pandas as pd

    frame = pandas_frame[sorted(pandas_frame.columns)]
    plain = lambda x: None if not isinstance(x, list) and pd.isna(x) else round(float(x), 6) if isinstance(x, float) else int(x) if hasattr(x, "dtype") and x.dtype.kind in "iu" else x
    return sorted((tuple(plain(x) for x in r) for r in frame.itertuples(index=False)), key=repr)
