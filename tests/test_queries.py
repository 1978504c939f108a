import pytest

import __spark_entry__ as entry
from siteshard.queries.engine import ORACLE_SQL, QUERIES

STREAMS = [q for q in QUERIES if q.startswith("q_st_")]


@pytest.mark.parametrize("name", [q for q in ORACLE_SQL if q not in STREAMS])
def test_query_equals_its_sql(name, compare):
    compare(QUERIES[name], ORACLE_SQL[name], "sf0.001")


@pytest.mark.parametrize("name", [q for q in STREAMS if q in ORACLE_SQL])
def test_stream_equals_batch(name, compare):
    compare(QUERIES[name], ORACLE_SQL[name], "sf0.001")


def test_entry(spark):
    assert {"site", "tab", "owned", "imported"} == set(entry.entry(spark).columns)
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_asof_takes_the_latest_date_before_the_shift(spark, tmp_path):
    """Two dates that the shift makes one, repeated dates, and missing keys, dates, customers and times, against the SQL."""
    import duckdb

    base = "/root/testdata/sf0.001"
    spark.sql("""select * from values (90L, 1L, timestamp_ntz'2000-02-28'), (20L, 1L, timestamp_ntz'2000-02-29'), (30L, 1L, timestamp_ntz'2000-02-29'), (40L, 1L, null),
        (50L, 2L, timestamp_ntz'1999-05-01'), (null, 2L, timestamp_ntz'1999-06-01'), (60L, 3L, null), (70L, null, timestamp_ntz'1999-05-01'), (80L, 4L, timestamp_ntz'1999-05-01')
        as t(o_orderkey, o_custkey, o_orderdate)""").write.parquet(f"{tmp_path}/orders.parquet")
    spark.sql("""select * from values (1L, 1L, timestamp_ntz'2024-01-01'), (2L, 2L, timestamp_ntz'2024-01-01'), (3L, 3L, timestamp_ntz'2024-01-01'), (4L, null, timestamp_ntz'2024-01-01'),
        (5L, 4L, null), (6L, 4L, timestamp_ntz'2024-01-01'), (7L, 5L, timestamp_ntz'2024-01-01'), (8L, 1L, timestamp_ntz'2023-02-28'), (9L, 1L, timestamp_ntz'2023-02-27')
        as t(event_id, user_id, ts)""").write.parquet(f"{tmp_path}/events.parquet")
    own = duckdb.connect()
    for name in ("customer", "nation", "region"):
        spark.read.parquet(f"{base}/{name}.parquet").write.parquet(f"{tmp_path}/{name}.parquet")
    for name in ("customer", "nation", "region", "orders", "events"):
        own.sql(f"create view {name} as select * from read_parquet('{tmp_path}/{name}.parquet/*.parquet')")
    got = QUERIES["q_join_asof"](spark, str(tmp_path)).select("owner", "matched", "key_sum").collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, own.sql(f"select owner, matched, key_sum from ({ORACLE_SQL['q_join_asof']})").fetchall()))
