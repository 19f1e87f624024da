import os
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from read_parquet('{SF}/{t}.parquet')")
    return con


def same_rows(found, wanted):
    """Both pandas frames hold the same rows, whatever their order."""
    assert sorted(found.columns) == sorted(wanted.columns)
    columns = sorted(found.columns)
    texts = []
    numbers = [c for c in columns if {found[c].dtype.kind, wanted[c].dtype.kind} & {"f"}]
    found, wanted = (f.astype({c: float for c in numbers}) for f in (found, wanted))
    for frame in (found, wanted):
        frame = frame[columns].copy()
        for c in columns:
            if frame[c].dtype.kind == "f":
                frame[c] = frame[c].round(6)
            if frame[c].dtype.kind == "M":
                frame[c] = frame[c].astype("datetime64[us]")
        texts.append(sorted(frame.astype(str).replace({"None": "nan", "<NA>": "nan"}).itertuples(index=False, name=None)))
    assert texts[0] == texts[1]
