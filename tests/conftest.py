import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

DATA = Path("/root/testdata")


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def compare(spark):
    """Compare a query with its SQL on a size: rows as strings, without order."""
    import duckdb

    connections = {}

    def run(query, oracle, sf):
        folder = DATA / sf
        if sf not in connections:
            connections[sf] = duckdb.connect()
            for f in folder.iterdir():
                connections[sf].sql(f"create view {f.stem} as select * from read_parquet('{f}')")
        df = query(spark, str(folder))
        order = sorted(df.columns)
        got = sorted(str(tuple(r[c] for c in order)) for r in df.collect())
        rel = connections[sf].sql(oracle)
        at = [rel.columns.index(c) for c in order]
        assert sorted(rel.columns) == order
        assert got == sorted(str(tuple(r[k] for k in at)) for r in rel.fetchall())

    return run
