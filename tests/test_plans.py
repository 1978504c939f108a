"""The plans are the ones wanted: pruned scans, no nested loops over data, one shuffle where one will do."""

import pytest

from siteshard.plans import extraction
from siteshard.plans.compiler import compile_rules
from siteshard.plans.ownership import owner_of
from siteshard.queries.base import REGIONS
from siteshard.queries.engine import QUERIES
from siteshard.queries.more import slice_log
from siteshard.schemes import Database
from siteshard.sources.store import SiteStore

SF = "/root/testdata/sf0.001"


def plan(df) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


@pytest.fixture
def db(spark):
    return Database(spark, SF)


def test_owner_of_reads_only_keys_of_the_path(spark, db):
    text = plan(owner_of(db, REGIONS, "lineitem").groupBy("owner").count())
    assert "l_extendedprice" not in text and "o_totalprice" not in text and "c_name" not in text
    assert "NestedLoop" not in text and "CartesianProduct" not in text


def test_rewritten_extraction_prunes_early(db):
    for tab in ("customer", "lineitem"):
        log = slice_log(db, tab)
        plain = plan(extraction.plain(db, REGIONS, tab, log, compile_rules(REGIONS).predicates))
        rewritten = plan(extraction.rewritten(db, REGIONS, tab, log))
        assert "ExistenceJoin" in plain or "LeftSemi" in plain
        assert "ExistenceJoin" not in rewritten and "CartesianProduct" not in rewritten and "NestedLoop" not in rewritten


def test_views_of_a_store_read_no_foreign_files(spark, db, tmp_path):
    store = SiteStore(spark, str(tmp_path / "s"))
    owned = owner_of(db, REGIONS, "customer")
    store.decide(store.manifest(), replaced={"customer": store.stage("customer", owned)})
    text = plan(store.mine("customer", "EUROPE").select("c_custkey"))
    assert "PartitionFilters: [isnotnull(owner" in text and "ReadSchema: struct<c_custkey:bigint>" in text


def test_filters_reach_the_scan(spark):
    assert "GreaterThanOrEqual(o_totalprice,490000.0)" in plan(QUERIES["q_ship_sql_orders"](spark, SF))


def test_guard_of_few_rows_cuts_the_parents(db):
    few = db["lineitem"].limit(5)
    assert plan(owner_of(db, REGIONS, "lineitem", few, few=True)).count("LeftSemi") >= 3
