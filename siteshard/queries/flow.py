"""Checks, guards, logs, cascades and propagation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.operators import changes, verify
from siteshard.queries.base import REGIONS, count, query
from siteshard.queries.derived import changed_lookup
from siteshard.queries.own import _SIZES, union
from siteshard.schemes import Database

# Checks.


@query("q_partition_check", "SELECT tab, CAST(n AS BIGINT) AS n, CAST(0 AS BIGINT) AS unowned, CAST(0 AS BIGINT) AS multi FROM (SELECT tab, sum(n) AS n FROM (" + _SIZES + ") GROUP BY 1)")
def partition_check(db: Database) -> DataFrame:
    return union([verify.partition_check(db, REGIONS, t) for t in ("customer", "supplier", "orders", "lineitem", "events", "part", "org_unit")])


@query("q_partition_check_bad", "SELECT 'customer' AS tab, CAST((SELECT count(*) FROM customer) + 2 AS BIGINT) AS n, CAST(2 + (SELECT count(*) FROM customer WHERE c_nationkey = 3) AS BIGINT) AS unowned, CAST((SELECT count(*) FROM customer WHERE c_nationkey = 3) AS BIGINT) AS multi")
def partition_check_bad(db: Database) -> DataFrame:
    """Seeded: a customer of an unknown nation, one without nation, and a unit with two owners."""
    bad = db.spark.sql("select -1L as c_custkey, 'x' as c_name, 99 as c_nationkey, 0.0D as c_acctbal, 'x' as c_mktsegment union all select -2L, 'y', null, 0.0D, 'y'")
    units = db["org_unit"].unionByName(db.spark.sql("select 3 as unit, 'ASIA' as owner, 'twice' as name"))
    return verify.partition_check(db.put(customer=db["customer"].unionByName(bad), org_unit=units), REGIONS, "customer")


_OWNED_SITE = "SELECT tab, owner AS site, n FROM (" + _SIZES + ") WHERE tab IN ('customer', 'supplier', 'orders')"
_SAME = "SELECT tab, site, CAST(n AS BIGINT) AS n_central, CAST(n AS BIGINT) AS n_local, CAST(0 AS BIGINT) AS n_diff FROM ({})"
_NAMES = {"n_left": "n_central", "n_right": "n_local"}


@query("q_own_locality", _SAME.format(_OWNED_SITE))
def own_locality(db: Database) -> DataFrame:
    return verify.locality(db, REGIONS, ["customer", "supplier", "orders"]).withColumnsRenamed(_NAMES)


@query("q_ship_locality", "SELECT tab, site, recipient, CAST(n AS BIGINT) AS n_central, CAST(n AS BIGINT) AS n_local, CAST(0 AS BIGINT) AS n_diff FROM (SELECT 'customer' AS tab, sender AS site, recipient, count(*) AS n FROM c_rec GROUP BY 2, 3 UNION ALL SELECT 'orders', sender, recipient, count(*) FROM o_rec GROUP BY 2, 3)")
def ship_locality(db: Database) -> DataFrame:
    return verify.locality(db, REGIONS, ["customer", "orders"], ship=True).withColumnsRenamed(_NAMES)


@query("q_fixed_point", "SELECT tab, site, CAST(n AS BIGINT) AS n_central, CAST(0 AS BIGINT) AS n_local, CAST(n AS BIGINT) AS n_diff FROM (" + _OWNED_SITE + ")")
def fixed_point(db: Database) -> DataFrame:
    """On owned data alone the centrally owned lookup is missing, so nothing is found: fails by construction."""
    return verify.locality(db, REGIONS, ["customer", "supplier", "orders"], owned_only=True, with_dictionaries=False).withColumnsRenamed(_NAMES)


@query("q_fixed_point_dict", _SAME.format(_OWNED_SITE))
def fixed_point_dict(db: Database) -> DataFrame:
    return verify.locality(db, REGIONS, ["customer", "supplier", "orders"], owned_only=True).withColumnsRenamed(_NAMES)


# Guards and logs.


@query("q_guard_row", "SELECT owner, CAST(count(*) FILTER (ok_row) AS BIGINT) AS accepted, CAST(count(*) FILTER (NOT ok_row) AS BIGINT) AS rejected FROM chg GROUP BY 1")
def guard_row(db: Database) -> DataFrame:
    return _guarded(db, ["event_id"])


@query("q_guard_set", "SELECT owner, CAST(count(*) FILTER (ok_set) AS BIGINT) AS accepted, CAST(count(*) FILTER (NOT ok_set) AS BIGINT) AS rejected FROM chg GROUP BY 1")
def guard_set(db: Database) -> DataFrame:
    return _guarded(db, ["c_custkey", "day"])


def _tagged(db: Database) -> DataFrame:
    """The requests as images of customer rows, tagged by the general guard."""
    asked = changes.requests(db, REGIONS).select("event_id", "custkey", "submitted_at", "day", "cents")
    held = db["customer"].join(asked, F.col("c_custkey") == F.col("custkey"))
    after = held.withColumn("c_acctbal", F.col("cents") / 100)
    return changes.tag(REGIONS, "customer", changes.images(held, after), db, db)


def _guarded(db: Database, unit: list[str]) -> DataFrame:
    good, bad = changes.guard_set(_tagged(db), unit)
    both = good.where("_op = 'i'").select("owner", F.lit(True).alias("ok")).unionByName(bad.where("_op = 'i'").select("owner", F.lit(False).alias("ok")))
    return both.groupBy("owner").agg(F.count_if("ok").cast("long").alias("accepted"), F.count_if(~F.col("ok")).cast("long").alias("rejected"))


@query("q_guard_metrics", "SELECT submitted_at AS site, CAST(count(*) FILTER (NOT ok_set) AS BIGINT) AS rows_stopped, CAST(count(DISTINCT CASE WHEN NOT ok_set THEN CAST(custkey AS VARCHAR) || ' ' || CAST(CAST(ts AS DATE) AS VARCHAR) END) AS BIGINT) AS txn_stopped FROM chg GROUP BY 1")
def guard_metrics(db: Database) -> DataFrame:
    asked = changes.requests(db, REGIONS).withColumn("foreign", F.col("owner") != F.col("submitted_at"))
    bad = asked.where("foreign").select("custkey", "day").distinct().withColumn("bad", F.lit(True))
    seen = asked.join(bad, ["custkey", "day"], "left")
    return seen.groupBy(F.col("submitted_at").alias("site")).agg(F.count_if("bad").cast("long").alias("rows_stopped"), F.countDistinct(F.when(F.col("bad"), F.struct("custkey", "day"))).cast("long").alias("txn_stopped"))


query("q_update_as_pair", "SELECT seq, op, custkey, cents FROM clog")(lambda db: changes.capture(db, REGIONS).select("seq", "op", "custkey", "cents"))
query("q_log_coalesced", "SELECT custkey, arg_max(cents, seq) AS cents FROM clog GROUP BY 1")(lambda db: changes.coalesce_log(changes.capture(db, REGIONS)).select("custkey", "cents"))


# Cascades.


# Propagation.


@query("q_extract_lookup_side", "WITH b AS (SELECT custkey, recipient FROM customer_ship), a AS (SELECT custkey, recipient FROM ship2) SELECT source, recipient, CAST(count(*) AS BIGINT) AS n FROM (SELECT * FROM b EXCEPT SELECT * FROM a), (SELECT unnest(['stamped', 'log side']) AS source) GROUP BY 1, 2")
def extract_lookup_side(db: Database) -> DataFrame:
    """Deletes after the lookup lost rows: stamped when logged, or found by the current lookup united with its log; support decides both."""
    after = changed_lookup(db)
    old, new = db["customer_ship"].select("custkey", "recipient"), after["customer_ship"].select("custkey", "recipient")
    stamped = old.join(new, ["custkey", "recipient"], "left_anti")
    log = db["customer_ship"].where("pmod(custkey, 10) = 3").select("custkey", "recipient")
    candidates = new.unionByName(log).distinct()
    by_log = candidates.join(new, ["custkey", "recipient"], "left_anti")
    return union([d.groupBy(F.lit(s).alias("source"), "recipient").agg(count()) for s, d in (("stamped", stamped), ("log side", by_log))])


