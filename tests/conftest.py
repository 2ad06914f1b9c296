import os
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[1]
sys.path.insert(0, str(ROOT))
os.chdir(ROOT)



@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[8]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def duck():
    """SQL over a folder of tables: duck(folder, sql) gives sorted rows with columns by name."""
    import duckdb

    held = {}

    def ask(folder, sql):
        if folder not in held:
            con = held[folder] = duckdb.connect()
            for f in os.listdir(folder):
                con.sql(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{folder}/{f}'")
        return rows_of(held[folder].sql(sql).df())

    return ask


def rows_of(frame):
    frame = frame[sorted(frame.columns)]
    for c in frame.columns:
        if str(frame[c].dtype).startswith("datetime"):
            frame[c] = frame[c].astype("datetime64[us]").astype(str)
    return sorted(tuple(repr(float(x)) if isinstance(x, float) else str(x) for x in r) for r in frame.itertuples(index=False, name=None))


@pytest.fixture(scope="session")
def rows():
    return lambda df: rows_of(df.toPandas())
