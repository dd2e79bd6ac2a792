import os

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import SparkSession

DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    s = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return s


@pytest.fixture(scope="session")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        path = f"{DATA}/{t}.parquet"
        c.execute(f"create view {t} as select * from '{path}{'/*.parquet' if os.path.isdir(path) else ''}'")
    return c


def same(a, b):
    """Equal rows, whatever their order; doubles to six places, null as one value."""

    def rows(df):
        df = df[sorted(df.columns)]

        def plain(v):
            if pd.isna(v) if not hasattr(v, "__len__") else False:
                return "null"
            if isinstance(v, bool | np.bool_):
                return str(bool(v))
            if isinstance(v, float | np.floating):
                v = round(v, 6)
                return str(int(v)) if v == int(v) else str(v)
            return str(v)

        return sorted(tuple(map(plain, r)) for r in df.itertuples(index=False))

    assert sorted(a.columns) == sorted(b.columns)
    assert rows(a) == rows(b)
