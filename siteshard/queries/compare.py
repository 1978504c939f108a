"""Baselines, cost and accuracy measures, and application workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.operators import baselines, changes, verify
from siteshard.plans.ownership import owned_by, owner_of
from siteshard.plans.shipping import local_rows, recipients_of
from siteshard.queries.base import REGIONS, count, query, rows
from siteshard.queries.own import _SIZED, _SIZES, per_owner, union  # noqa: F401
from siteshard.schemes import Database

# Baselines.


@query("q_base_master_slave", "SELECT site, CAST((SELECT count(*) FROM customer) AS BIGINT) AS local_rows, CAST(CASE WHEN site = 'HUB' THEN (SELECT count(*) FROM customer) ELSE 0 END AS BIGINT) AS writable FROM site_dir")
def base_master_slave(db: Database) -> DataFrame:
    held = local_rows(db, baselines.master_slave(REGIONS, "HUB"), "customer")
    return held.groupBy("site").agg(count("local_rows"), F.count_if(F.col("site") == F.col("owner")).cast("long").alias("writable"))


@query("q_base_subscription", "SELECT owner AS sender, CAST(count(*) AS BIGINT) AS n, CAST((SELECT count(*) FROM o_rec r WHERE r.sender = o.owner AND r.o_orderkey NOT IN (SELECT o_orderkey FROM orders WHERE o_totalprice >= 490000)) AS BIGINT) AS missed FROM o_own o WHERE o_totalprice >= 490000 GROUP BY owner")
def base_subscription(db: Database) -> DataFrame:
    """A filter on the table's own columns; missed: exports that only a foreign key can select."""
    owned = owner_of(db, REGIONS, "orders")
    got = baselines.subscription(owned, ["o_orderkey", "owner"], "o_totalprice >= 490000")
    sent = recipients_of(db, REGIONS, "orders", owned).select("o_orderkey", F.col("owner").alias("sender"))
    missed = sent.join(got, "o_orderkey", "left_anti").groupBy("sender").agg(count("missed"))
    return got.groupBy(F.col("owner").alias("sender")).agg(count()).join(missed, "sender", "left").select("sender", "n", F.coalesce("missed", F.lit(0).cast("long")).alias("missed"))


query("q_base_shadow_archive", "SELECT custkey, CAST(row_number() OVER w AS INTEGER) AS version, seq AS valid_from, lead(seq) OVER w AS valid_to, cents FROM clog WHERE op = 'i' WINDOW w AS (PARTITION BY custkey ORDER BY seq)")(lambda db: baselines.archive(changes.capture(db, REGIONS)))


@query("q_base_table_acl", "SELECT tab, CAST(sum(n) FILTER (owner <> 'EUROPE') AS BIGINT) AS false_accept, CAST(0 AS BIGINT) AS false_reject FROM (" + _SIZES + ") WHERE tab IN ('customer', 'orders', 'supplier') GROUP BY 1 UNION ALL SELECT 'part', CAST(0 AS BIGINT), CAST(0 AS BIGINT)")
def base_table_acl(db: Database) -> DataFrame:
    """Write grants on whole tables for EUROPE, given where it owns some row, against the truth by rows."""
    parts = []
    for tab in ("customer", "orders", "supplier", "part"):
        mine = owner_of(db, REGIONS, tab).agg(F.count_if(F.col("owner") == "EUROPE").alias("mine"), F.count("*").alias("n"))
        granted = F.col("mine") > 0
        parts.append(mine.select(F.lit(tab).alias("tab"), F.when(granted, F.col("n") - F.col("mine")).otherwise(0).cast("long").alias("false_accept"), F.when(granted, 0).otherwise(F.col("mine")).cast("long").alias("false_reject")))
    return union(parts)


@query("q_base_handcoded_agrees", "SELECT tab, CAST(n AS BIGINT) AS n_left, CAST(n AS BIGINT) AS n_right, CAST(0 AS BIGINT) AS n_diff FROM (SELECT 'customer' AS tab, count(*) AS n FROM customer UNION ALL SELECT 'orders', count(*) FROM orders)")
def base_handcoded_agrees(db: Database) -> DataFrame:
    """Joins written by hand, as triggers would be, against the compiler."""
    unit = db["nation"].join(db["region"], F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.col("r_name").alias("owner"))
    customer = db["customer"].join(unit, F.col("c_nationkey") == F.col("n_nationkey"))
    orders = db["orders"].join(customer.select("c_custkey", "owner"), F.col("o_custkey") == F.col("c_custkey"))
    mark = lambda d, t, k: d.select(F.lit(t).alias("tab"), F.col(k).alias("k"), "owner")
    by_hand = mark(customer, "customer", "c_custkey").unionByName(mark(orders, "orders", "o_orderkey"))
    compiled = mark(owner_of(db, REGIONS, "customer"), "customer", "c_custkey").unionByName(mark(owner_of(db, REGIONS, "orders"), "orders", "o_orderkey"))
    return verify.differing(by_hand, compiled, ["tab"], ["k", "owner"])


_WRITES = "SELECT custkey, CAST(ts AS DATE) AS day, CASE WHEN event_id % 2 = 1 THEN next_name ELSE owner END AS site FROM chg JOIN regs ON owner = r_name"


@query("q_base_conflict_lww", f"SELECT CAST(count(DISTINCT custkey) AS BIGINT) AS keys_conflicting, CAST(coalesce(sum(n - 1), 0) AS BIGINT) AS updates_lost FROM (SELECT custkey, day, count(*) AS n, count(DISTINCT site) AS s FROM ({_WRITES}) GROUP BY 1, 2) WHERE s > 1")
def base_conflict_lww(db: Database) -> DataFrame:
    """Every odd event is written at the next region, conflicts are resolved afterwards, by the last writer."""
    asked = changes.requests(db, REGIONS)
    regions = db["region"].select("r_name", "r_regionkey")
    next_ = regions.select(F.col("r_name").alias("owner"), F.pmod(F.col("r_regionkey") + 1, F.lit(5)).alias("k")).join(regions.select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("other")), "k")
    writes = asked.join(next_, "owner").withColumn("site", F.when(F.pmod("event_id", F.lit(2)) == 1, F.col("other")).otherwise(F.col("owner")))
    return baselines.last_writer_wins(writes)


query("q_base_conflict_owned", "SELECT CAST(0 AS BIGINT) AS keys_conflicting, CAST(0 AS BIGINT) AS updates_lost")(lambda db: baselines.last_writer_wins(changes.accepted_requests(db, REGIONS).withColumn("site", F.col("submitted_at"))))


@query("q_base_federated_view", "SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum(o_orderkey) AS BIGINT) AS key_sum, CAST(0 AS BIGINT) AS n_diff FROM orders")
def base_federated_view(db: Database) -> DataFrame:
    """The union of what all sites own is the central table."""
    view = union([owned_by(db, REGIONS, "orders", s) for s in REGIONS.sites])
    both = view.select("o_orderkey", F.lit(1).alias("s")).unionByName(db["orders"].select("o_orderkey", F.lit(-1).alias("s")))
    per_key = both.groupBy("o_orderkey").agg(F.count_if(F.col("s") == 1).alias("n"), F.sum("s").alias("d"))
    return per_key.agg(F.sum("n").cast("long").alias("n"), F.sum(F.col("o_orderkey") * F.col("n")).cast("long").alias("key_sum"), F.sum(F.abs("d")).cast("long").alias("n_diff"))


# Measures.


_HELD = "SELECT owner AS site, 'customer' AS tab, c_custkey AS k FROM c_own UNION ALL SELECT recipient, 'customer', custkey FROM c_rec UNION ALL SELECT owner, 'orders', o_orderkey FROM o_own UNION ALL SELECT recipient, 'orders', o_orderkey FROM o_rec"


def _held(db: Database) -> DataFrame:
    return union([local_rows(db, REGIONS, t).select("site", F.lit(t).alias("tab")) for t in ("customer", "orders")])


@query("q_local_share", f'SELECT site, CAST(count(*) AS BIGINT) AS "rows", CAST(count(*) * 1000 // ((SELECT count(*) FROM customer) + (SELECT count(*) FROM orders)) AS BIGINT) AS share_milli FROM ({_HELD}) GROUP BY 1')
def local_share(db: Database) -> DataFrame:
    total = db["customer"].count() + db["orders"].count()
    return _held(db).groupBy("site").agg(count("rows")).withColumn("share_milli", F.floor(F.col("rows") * 1000 / total).cast("long"))


@query("q_replication_factor", f"SELECT tab, CAST(count(*) * 1000 // CASE tab WHEN 'customer' THEN (SELECT count(*) FROM customer) ELSE (SELECT count(*) FROM orders) END AS BIGINT) AS factor_milli FROM ({_HELD}) GROUP BY tab")
def replication_factor(db: Database) -> DataFrame:
    central = union([db[t].agg(F.count("*").alias("c")).select(F.lit(t).alias("tab"), "c") for t in ("customer", "orders")])
    return _held(db).groupBy("tab").agg(F.count("*").alias("n")).join(central, "tab").select("tab", F.floor(F.col("n") * 1000 / F.col("c")).cast("long").alias("factor_milli"))


@query("q_path_depth", "SELECT 'lineitem' AS tab, 3 AS hops UNION ALL SELECT 'orders', 2 UNION ALL SELECT 'events', 2 UNION ALL SELECT 'customer', 1 UNION ALL SELECT 'supplier', 1")
def path_depth(db: Database) -> DataFrame:
    return rows(db, "tab string, hops int", [(t, len(r.hops)) for t, r in REGIONS.own.items() if hasattr(r, "hops")])


# Applications: the site form takes a site, the central one keeps all owners apart.


