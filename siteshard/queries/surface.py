"""Operators a user needs around the methods: joins, aggregates, windows, sets, functions, sources, sinks and streams."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.functions.udfs import digest, page_owner, recipients_udtf
from siteshard.operators import changes
from siteshard.plans.ownership import owner_of
from siteshard.plans.shipping import local_rows, recipients_of
from siteshard.queries.base import REGIONS, cents, count, query
from siteshard.queries.live import network
from siteshard.queries.own import union
from siteshard.schemes import Database
from siteshard.sources.datasource import SiteTable
from siteshard.sources.store import SiteStore, shared_folder
from siteshard.streaming.flows import events_stream, guarded_totals, on_demand, run


def own(db: Database, tab: str) -> DataFrame:
    return owner_of(db, REGIONS, tab)


# Joins.
query("q_join_broadcast", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM c_own GROUP BY 1")(lambda db: db["customer"].join(F.broadcast(db["org_unit"]), F.col("c_nationkey") == F.col("unit")).groupBy("owner").agg(count()))
_YEARS = "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def _years(db: Database, hint: str) -> DataFrame:
    orders = db["orders"].select("o_orderkey", "o_orderdate").hint(hint)
    return db["lineitem"].select("l_orderkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.year("o_orderdate").alias("y")).agg(count())


query("q_join_merge", _YEARS)(lambda db: _years(db, "merge"))
query("q_join_shuffled_hash", _YEARS)(lambda db: _years(db, "shuffle_hash"))
query("q_join_semi", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM o_own WHERE o_custkey IN (SELECT custkey FROM customer_ship) GROUP BY 1")(lambda db: own(db, "orders").join(db["customer_ship"], F.col("o_custkey") == F.col("custkey"), "left_semi").groupBy("owner").agg(count()))
query("q_join_anti", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM c_own WHERE c_custkey NOT IN (SELECT custkey FROM customer_ship) GROUP BY 1")(lambda db: own(db, "customer").join(db["customer_ship"], F.col("c_custkey") == F.col("custkey"), "left_anti").groupBy("owner").agg(count()))


@query("q_join_full_outer", "SELECT CAST(count(*) FILTER (c_nationkey = 3 AND owner <> 'AMERICA') AS BIGINT) AS moved, CAST(count(*) FILTER (NOT (c_nationkey = 3 AND owner <> 'AMERICA')) AS BIGINT) AS same FROM c_own")
def join_full_outer(db: Database) -> DataFrame:
    after = db.put(org_unit=db["org_unit"].withColumn("owner", F.when(F.col("unit") == 3, "AMERICA").otherwise(F.col("owner"))))
    a, b = (own(d, "customer").select("c_custkey", F.col("owner").alias(n)) for d, n in ((db, "a"), (after, "b")))
    return a.join(b, "c_custkey", "full_outer").agg(F.count_if(F.col("a") != F.col("b")).cast("long").alias("moved"), F.count_if(F.col("a").eqNullSafe(F.col("b"))).cast("long").alias("same"))


query("q_join_cross", "SELECT site, CAST(count(*) AS BIGINT) AS n FROM org_unit, site_dir WHERE site <> 'HUB' GROUP BY 1")(lambda db: db["org_unit"].select("unit").crossJoin(db["site_dir"]).where("site <> 'HUB'").groupBy("site").agg(count()))
query("q_join_theta", "SELECT CAST(count(*) AS BIGINT) AS n FROM (SELECT custkey, recipient, CAST(2000 + custkey % 3 AS BIGINT) AS f, CAST(2002 + custkey % 2 AS BIGINT) AS t FROM customer_ship) a JOIN (SELECT custkey, recipient, CAST(2000 + custkey % 3 AS BIGINT) AS f, CAST(2002 + custkey % 2 AS BIGINT) AS t FROM customer_ship) b ON a.custkey = b.custkey AND a.recipient < b.recipient AND a.f < b.t AND b.f < a.t")(
    lambda db: (
        lambda v: v.alias("a").join(v.alias("b"), F.expr("a.custkey = b.custkey and a.recipient < b.recipient and a.f < b.t and b.f < a.t")).agg(count())
    )(db["customer_ship"].select("custkey", "recipient", F.expr("2000 + pmod(custkey, 3)").alias("f"), F.expr("2002 + pmod(custkey, 2)").alias("t")))
)


@query("q_join_asof", "SELECT e.owner, CAST(count(o.o_orderkey) AS BIGINT) AS matched, CAST(sum(o.o_orderkey) AS BIGINT) AS key_sum FROM (SELECT event_id, owner, ts, (SELECT max(o_orderdate) FROM orders WHERE o_custkey = user_id AND o_orderdate + INTERVAL 23 YEAR <= ts) AS od, user_id FROM e_own) e LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) o ON o.o_custkey = e.user_id AND o.o_orderdate = e.od GROUP BY 1")
def join_asof(db: Database) -> DataFrame:
    """Each event takes the latest earlier order of its customer: one shuffle, a union and the last order seen.

    The latest is that of the latest o_orderdate, as two dates can be one when shifted (29 February), and of those of a date the
    one of largest key. An order without customer or date is nobody's, an event without customer or time has none.
    """
    orders = db["orders"].where("o_custkey is not null and o_orderdate is not null").select(F.col("o_custkey").alias("user_id"), F.expr("o_orderdate + interval 23 years").alias("ts"), F.struct("o_orderdate", "o_orderkey").alias("order"), F.lit(0).alias("side"), F.lit(None).cast("string").alias("owner"))
    events = own(db, "events").select("user_id", "ts", F.lit(None).cast(orders.schema["order"].dataType).alias("order"), F.lit(1).alias("side"), "owner")
    w = Window.partitionBy("user_id").orderBy("ts", "side", "order")
    seen = orders.unionByName(events).withColumn("last", F.last("order", ignorenulls=True).over(w)["o_orderkey"]).where("side = 1")
    return seen.groupBy("owner").agg(F.count("last").cast("long").alias("matched"), F.sum("last").cast("long").alias("key_sum"))


@query("q_join_interval", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM e_own JOIN orders ON o_custkey = user_id AND ts >= o_orderdate + INTERVAL 23 YEAR AND ts < o_orderdate + INTERVAL 23 YEAR + INTERVAL 7 DAY GROUP BY 1")
def join_interval(db: Database) -> DataFrame:
    orders = db["orders"].select("o_custkey", F.expr("o_orderdate + interval 23 years").alias("at"))
    return own(db, "events").join(orders, (F.col("user_id") == F.col("o_custkey")) & F.expr("ts >= at and ts < at + interval 7 days")).groupBy("owner").agg(count())


query("q_join_selfjoin_parent", "SELECT CAST(count(*) AS BIGINT) AS n FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderdate = b.o_orderdate AND a.o_orderkey < b.o_orderkey")(lambda db: db["orders"].alias("a").join(db["orders"].alias("b"), F.expr("a.o_custkey = b.o_custkey and a.o_orderdate = b.o_orderdate and a.o_orderkey < b.o_orderkey")).agg(count()))
query("q_exists_subquery", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM c_own WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P') GROUP BY 1")(lambda db: own(db, "customer").join(db["orders"].where("o_orderstatus = 'P'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").groupBy("owner").agg(count()))


@query("q_filter_nullsafe", "SELECT CAST((SELECT count(*) FROM c_own WHERE owner <> 'EUROPE') + 1 AS BIGINT) AS nullsafe, CAST((SELECT count(*) FROM c_own WHERE owner <> 'EUROPE') AS BIGINT) AS plain")
def filter_nullsafe(db: Database) -> DataFrame:
    """Rows a guard of EUROPE rejects, one of them of an unknown nation: plain negation lets that one through."""
    bad = db.spark.sql("select -1L as c_custkey, 'x' as c_name, 99 as c_nationkey, 0.0D as c_acctbal, 'x' as c_mktsegment")
    seen = owner_of(db, REGIONS, "customer", db["customer"].unionByName(bad))
    return seen.agg(F.count_if(~F.col("owner").eqNullSafe(F.lit("EUROPE"))).cast("long").alias("nullsafe"), F.count_if(~(F.col("owner") == "EUROPE")).cast("long").alias("plain"))


# Aggregates.
query("q_agg_hash", "SELECT owner, o_orderstatus, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM o_own GROUP BY 1, 2")(lambda db: own(db, "orders").groupBy("owner", "o_orderstatus").agg(count(), F.sum(cents("o_totalprice")).alias("cents")))
query("q_agg_sort", "SELECT o_custkey, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY o_orderkey) AS keys FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_nationkey = 3 GROUP BY 1")(
    lambda db: db["orders"].join(db["customer"].where("c_nationkey = 3"), F.col("o_custkey") == F.col("c_custkey")).groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_list("o_orderkey")), ",").alias("keys"))
)
query("q_agg_distinct", "SELECT owner, CAST(count(DISTINCT o_custkey) AS BIGINT) AS customers, CAST(count(DISTINCT l_partkey) AS BIGINT) AS parts, CAST(count(DISTINCT l_suppkey) AS BIGINT) AS suppliers FROM l_own GROUP BY 1")(
    lambda db: own(db, "lineitem").join(db["orders"].select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("owner").agg(*[F.countDistinct(c).cast("long").alias(n) for c, n in (("o_custkey", "customers"), ("l_partkey", "parts"), ("l_suppkey", "suppliers"))])
)
query("q_agg_approx", "SELECT owner, true AS near FROM l_own GROUP BY 1")(lambda db: own(db, "lineitem").groupBy("owner").agg((F.abs(F.approx_count_distinct("l_partkey", 0.01) - F.countDistinct("l_partkey")) <= 0.05 * F.countDistinct("l_partkey")).alias("near")))
query("q_agg_rollup_fragments", "SELECT owner, c_nationkey, CAST(count(*) AS BIGINT) AS n FROM c_own GROUP BY ROLLUP (owner, c_nationkey)")(lambda db: own(db, "customer").rollup("owner", "c_nationkey").agg(count()))
query("q_agg_cube_ship", "SELECT sender, recipient, CAST(count(*) AS BIGINT) AS n FROM customer_ship GROUP BY CUBE (sender, recipient)")(lambda db: db["customer_ship"].cube("sender", "recipient").agg(count()))


@query("q_agg_grouping_sets", "SELECT owner, o_orderstatus, CAST(grouping(owner, o_orderstatus) AS BIGINT) AS gid, CAST(count(*) AS BIGINT) AS n FROM o_own GROUP BY GROUPING SETS ((owner), (o_orderstatus), ())")
def agg_grouping_sets(db: Database) -> DataFrame:
    own(db, "orders").createOrReplaceTempView("x_orders_own")
    return db.spark.sql("select owner, o_orderstatus, grouping_id() as gid, count(*) as n from x_orders_own group by grouping sets ((owner), (o_orderstatus), ())")


query("q_agg_pivot_matrix", "SELECT sender, " + ", ".join(f"CAST(count(*) FILTER (recipient = '{r}') AS BIGINT) AS \"{r}\"" for r in (*REGIONS.sites, "HUB")) + " FROM o_rec GROUP BY 1")(
    lambda db: recipients_of(db, REGIONS, "orders").groupBy(F.col("owner").alias("sender")).pivot("recipient", [*REGIONS.sites, "HUB"]).count().na.fill(0)
)
query("q_agg_filter", "SELECT owner, CAST(count(*) FILTER (o_orderpriority LIKE '1%') AS BIGINT) AS urgent, CAST(count(*) FILTER (o_orderpriority LIKE '5%') AS BIGINT) AS low, CAST(count(*) FILTER (NOT (o_orderpriority LIKE '1%' OR o_orderpriority LIKE '5%')) AS BIGINT) AS rest FROM o_own GROUP BY 1")(
    lambda db: own(db, "orders").groupBy("owner").agg(*[F.count_if(F.expr(e)).cast("long").alias(n) for n, e in (("urgent", "o_orderpriority like '1%'"), ("low", "o_orderpriority like '5%'"), ("rest", "not (o_orderpriority like '1%' or o_orderpriority like '5%')"))])
)

# Windows.


def _order():
    return Window.partitionBy("custkey").orderBy("event_id")


query("q_win_last_op", "SELECT custkey, max(event_id) AS event_id, arg_max(cents, event_id) AS cents FROM acc GROUP BY 1")(lambda db: changes.accepted_requests(db, REGIONS).withColumn("r", F.row_number().over(Window.partitionBy("custkey").orderBy(F.desc("event_id")))).where("r = 1").select("custkey", "event_id", "cents"))
query("q_win_before_image", "SELECT event_id, prev FROM acc")(lambda db: changes.accepted_requests(db, REGIONS).select("event_id", F.lag("cents").over(_order()).alias("prev")))
query("q_win_backlog", "SELECT seq, CAST(count(*) OVER (PARTITION BY owner ORDER BY seq) AS BIGINT) AS backlog FROM clog")(lambda db: changes.capture(db, REGIONS).select("seq", F.count("*").over(Window.partitionBy("owner").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)).cast("long").alias("backlog")))
query("q_win_range", "SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS BIGINT) AS day_events FROM events")(
    lambda db: db["events"].withColumn("t", F.unix_timestamp(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("t").rangeBetween(-86400, 0)).cast("long").alias("day_events"))
)


@query("q_win_rank", "SELECT owner, o_custkey, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(floor(percent_rank() OVER w * 1000000) AS BIGINT) AS pr FROM (SELECT owner, o_custkey, count(*) AS n FROM o_own GROUP BY 1, 2) WINDOW w AS (PARTITION BY owner ORDER BY n DESC)")
def win_rank(db: Database) -> DataFrame:
    w = Window.partitionBy("owner").orderBy(F.desc("n"))
    per = own(db, "orders").groupBy("owner", "o_custkey").agg(count())
    return per.select("owner", "o_custkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.floor(F.percent_rank().over(w) * 1_000_000).cast("long").alias("pr"))


query("q_win_ntile", "SELECT owner, q, CAST(count(*) AS BIGINT) AS n, CAST(max(o_orderkey) AS BIGINT) AS top FROM (SELECT owner, o_orderkey, ntile(4) OVER (PARTITION BY owner ORDER BY CAST(round(o_totalprice * 100) AS BIGINT), o_orderkey) AS q FROM o_own) GROUP BY 1, 2".replace("owner, q, CAST(count", "owner, CAST(q AS INTEGER) AS q, CAST(count"))(
    lambda db: own(db, "orders").select("owner", "o_orderkey", F.ntile(4).over(Window.partitionBy("owner").orderBy(cents("o_totalprice"), "o_orderkey")).alias("q")).groupBy("owner", "q").agg(count(), F.max("o_orderkey").alias("top"))
)
query("q_win_lead_archive", "SELECT custkey, event_id, lead(event_id) OVER (PARTITION BY custkey ORDER BY event_id) AS until FROM acc")(lambda db: changes.accepted_requests(db, REGIONS).select("custkey", "event_id", F.lead("event_id").over(_order()).alias("until")))

# Order and limits.
query("q_topk_customers", "SELECT o_custkey, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY 1 ORDER BY n DESC, o_custkey LIMIT 10")(lambda db: db["orders"].groupBy("o_custkey").agg(count()).orderBy(F.desc("n"), "o_custkey").limit(10))
query("q_topk_per_site", "SELECT owner, o_orderkey FROM (SELECT owner, o_orderkey, row_number() OVER (PARTITION BY owner ORDER BY o_totalprice DESC, o_orderkey) AS r FROM o_own) WHERE r <= 3")(
    lambda db: own(db, "orders").select("owner", "o_orderkey", F.row_number().over(Window.partitionBy("owner").orderBy(F.desc("o_totalprice"), "o_orderkey")).alias("r")).where("r <= 3").select("owner", "o_orderkey")
)
query("q_sort_log", "SELECT seq, op, custkey FROM clog ORDER BY seq LIMIT 100")(lambda db: changes.capture(db, REGIONS).select("seq", "op", "custkey").orderBy("seq").limit(100))

# Sets.


def _rules_of(db: Database, at: int) -> DataFrame:
    return recipients_of(db, REGIONS, "customer", which=[REGIONS.ship["customer"][at]]).select(F.col("c_custkey").alias("custkey"), "recipient")


query("q_set_union", "SELECT recipient, CAST(count(*) AS BIGINT) AS n FROM c_rec GROUP BY 1")(lambda db: _rules_of(db, 0).union(_rules_of(db, 1)).distinct().groupBy("recipient").agg(count()))
query("q_set_intersect", "SELECT custkey FROM customer_ship INTERSECT SELECT c_custkey FROM customer")(lambda db: _rules_of(db, 0).select("custkey").intersect(_rules_of(db, 1).select("custkey")))
query("q_set_except_all", "SELECT CAST(0 AS BIGINT) AS missing, CAST(count(*) AS BIGINT) AS n FROM customer")(
    lambda db: db["customer"].select("c_custkey").exceptAll(own(db, "customer").where("owner is not null").select("c_custkey")).agg(count("missing")).join(db["customer"].agg(count()))
)

# Functions.
query("q_fn_string", "SELECT upper(substring(c_mktsegment, 1, 3)) AS seg, CAST(count(*) AS BIGINT) AS n, CAST(sum(length(c_name)) AS BIGINT) AS chars FROM customer GROUP BY 1")(lambda db: db["customer"].groupBy(F.upper(F.substring("c_mktsegment", 1, 3)).alias("seg")).agg(count(), F.sum(F.length("c_name")).cast("long").alias("chars")))
query("q_fn_url", "SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, CAST(count(*) AS BIGINT) AS n FROM pages GROUP BY 1")(lambda db: db["pages"].groupBy(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host")).agg(count()))
query("q_fn_date", "SELECT CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS m, CAST(count(*) AS BIGINT) AS n, CAST(sum(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS BIGINT) AS days FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")(
    lambda db: db["lineitem"].join(db["orders"], F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.trunc("o_orderdate", "month").cast("string").alias("m")).agg(count(), F.sum(F.datediff("l_shipdate", "o_orderdate")).cast("long").alias("days"))
)
query("q_fn_math", "SELECT CAST(o_orderkey % 7 AS BIGINT) AS m, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents, CAST(max(greatest(o_orderkey, o_custkey)) AS BIGINT) AS top FROM orders GROUP BY 1")(
    lambda db: db["orders"].groupBy(F.pmod("o_orderkey", F.lit(7)).cast("long").alias("m")).agg(F.sum(cents("o_totalprice")).alias("cents"), F.max(F.greatest("o_orderkey", "o_custkey")).alias("top"))
)
query("q_fn_array", "SELECT custkey, string_agg(recipient, '|' ORDER BY recipient) AS who, CAST(count(*) AS INTEGER) AS k FROM customer_ship GROUP BY 1")(
    lambda db: db["customer_ship"].groupBy("custkey").agg(F.sort_array(F.collect_set("recipient")).alias("a")).select("custkey", F.array_join("a", "|").alias("who"), F.size("a").alias("k"))
)
query("q_fn_map", "SELECT owner, CAST(count(*) FILTER (o_orderstatus = 'F') AS BIGINT) AS filled FROM o_own GROUP BY 1")(
    lambda db: own(db, "orders").groupBy("owner", "o_orderstatus").agg(count()).groupBy("owner").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).select("owner", F.element_at("m", F.lit("F")).alias("filled"))
)
query("q_fn_json", "SELECT CAST(CAST(json_extract_string(props, '$.k') AS BIGINT) // 10 AS BIGINT) AS decile, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")(lambda db: db["events"].groupBy(F.floor(F.get_json_object("props", "$.k").cast("long") / 10).alias("decile")).agg(count()))

# Sources and sinks.


@query("q_src_roundtrip", "SELECT unnest(['csv', 'json', 'orc', 'parquet']) AS format, CAST((SELECT count(*) FROM region) AS BIGINT) AS n, CAST((SELECT sum(r_regionkey) FROM region) AS BIGINT) AS key_sum")
def src_roundtrip(db: Database) -> DataFrame:
    """A dictionary written and read in each format. Test-sized: the folder is dropped once the counts are in."""
    root, parts = _folder(db), []
    for f in ("csv", "json", "orc", "parquet"):
        db["region"].write.format(f).mode("overwrite").save(f"{root}/{f}")
        back = db.spark.read.format(f).schema(db["region"].schema).load(f"{root}/{f}")
        parts.append(back.agg(count(), F.sum("r_regionkey").alias("key_sum")).withColumn("format", F.lit(f)))
    return _finish(db, union(parts), root)


def _folder(db: Database) -> str:
    shared = db.spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if shared:
        return f"{shared}/surface-{uuid.uuid4().hex}"
    return tempfile.mkdtemp(prefix="siteshard-surface-")


def _finish(db: Database, result: DataFrame, root: str) -> DataFrame:
    """A handful of rows, fixed before the folder goes."""
    out = db.spark.createDataFrame(result.collect(), result.schema)
    path = db.spark._jvm.org.apache.hadoop.fs.Path(root)
    path.getFileSystem(db.spark._jsc.hadoopConfiguration()).delete(path, True)
    return out


def _stored(db: Database, tab: str) -> tuple[SiteStore, str]:
    root = _folder(db)
    store = SiteStore(db.spark, root)
    local = local_rows(db, REGIONS, tab).where("site = 'EUROPE'").drop("site")
    store.decide(store.manifest(), replaced={tab: store.stage(tab, local)})
    return store, root


@query("q_src_site_view", "SELECT c_nationkey, CAST(count(*) AS BIGINT) AS n FROM c_own WHERE owner = 'EUROPE' GROUP BY 1")
def src_site_view(db: Database) -> DataFrame:
    store, root = _stored(db, "customer")
    db.spark.dataSource.register(SiteTable)
    reader = db.spark.read.format("siteshard").option("manifest", ";".join(store.manifest()["tables"]["customer"])).option("schema", "c_custkey long, c_nationkey int, owner string")
    return _finish(db, reader.option("site", "EUROPE").option("view", "mine").load().groupBy("c_nationkey").agg(count()), root)


@query("q_sink_roundtrip", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM (SELECT owner FROM o_own WHERE owner = 'EUROPE' UNION ALL SELECT sender FROM o_rec WHERE recipient = 'EUROPE') GROUP BY 1")
def sink_roundtrip(db: Database) -> DataFrame:
    store, root = _stored(db, "orders")
    both = store.mine("orders", "EUROPE").unionByName(store.mine("orders", "EUROPE", not_mine=True))
    return _finish(db, both.groupBy("owner").agg(count()), root)


# User-defined functions.
query("q_udf_owner", "SELECT regexp_extract(url, '^[a-z]+://[^/?#]+/([a-z]+)/', 1) AS owner, CAST(count(*) AS BIGINT) AS n FROM pages GROUP BY 1")(lambda db: db["pages"].select(page_owner()("url").alias("owner")).groupBy("owner").agg(count()))
query("q_udaf_digest", "SELECT owner, CAST(sum(o_orderkey) % 2147483647 AS BIGINT) AS digest FROM o_own GROUP BY 1")(lambda db: own(db, "orders").groupBy("owner").agg(digest()("o_orderkey").alias("digest")))


@query("q_udtf_recipients", "SELECT owner, site AS recipient, CAST(count(*) AS BIGINT) AS n FROM org_unit, site_dir WHERE site <> owner GROUP BY 1, 2")
def udtf_recipients(db: Database) -> DataFrame:
    db.spark.udtf.register("site_recipients", recipients_udtf())
    db["org_unit"].createOrReplaceTempView("x_units")
    sites = ", ".join(f"'{s}'" for s in (*REGIONS.sites, "HUB"))
    return db.spark.sql(f"select u.owner, r.recipient, count(*) as n from x_units u, lateral site_recipients(u.owner, array({sites})) r group by u.owner, r.recipient")


# Streams.


def _owners(db: Database) -> DataFrame:
    return own(db, "customer").select(F.col("c_custkey").alias("user_id"), "owner")


query("q_st_tumbling", "SELECT owner, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, CAST(count(*) AS BIGINT) AS n FROM e_own GROUP BY 1, 2")(
    lambda db: run(events_stream(db).withWatermark("ts", "1 day").join(_owners(db), "user_id").groupBy("owner", F.window("ts", "1 day")).agg(count())).select("owner", F.to_date("window.start").cast("string").alias("day"), "n")
)
query("q_st_sliding", "SELECT CAST(CAST(d - k AS DATE) AS VARCHAR) AS day, CAST(count(*) AS BIGINT) AS n FROM (SELECT CAST(ts AS DATE) AS d FROM events), (SELECT unnest([0, 1]) AS k) GROUP BY 1")(
    lambda db: run(events_stream(db).groupBy(F.window("ts", "2 days", "1 day")).agg(count())).select(F.to_date("window.start").cast("string").alias("day"), "n")
)
query("q_st_session", "SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions FROM (SELECT user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events) GROUP BY 1")(
    lambda db: run(events_stream(db).groupBy("user_id", F.session_window("ts", "1 hour")).agg(count())).groupBy("user_id").agg(count("sessions"))
)
query("q_st_dedup", "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")(
    lambda db: run(events_stream(db).withColumn("again", F.explode(F.array(F.lit(0), F.lit(1)))).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]), "append").groupBy("event_type").agg(count())
)
query("q_st_join_static", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM e_own GROUP BY 1")(lambda db: run(events_stream(db).join(_owners(db), "user_id").groupBy("owner").agg(count())))


@query("q_st_join_stream", "SELECT v.user_id, CAST(count(*) AS BIGINT) AS n FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR GROUP BY 1")
def st_join_stream(db: Database) -> DataFrame:
    views = events_stream(db).where("event_type = 'view'").select(F.col("user_id").alias("v_user"), F.col("ts").alias("v_ts")).withWatermark("v_ts", "1 hour")
    buys = events_stream(db).where("event_type = 'purchase'").select("user_id", F.col("ts").alias("p_ts")).withWatermark("p_ts", "1 hour")
    return run(views.join(buys, F.expr("v_user = user_id and p_ts >= v_ts and p_ts <= v_ts + interval 1 hour")), "append").groupBy("user_id").agg(count())


query("q_st_guard", "SELECT owner, CAST(count(*) FILTER (ok_row) AS BIGINT) AS accepted, CAST(count(*) FILTER (NOT ok_row) AS BIGINT) AS rejected FROM chg GROUP BY 1")(lambda db: guarded_totals(db, REGIONS))


@query("q_st_late", "SELECT CAST(count(*) AS BIGINT) AS kept, CAST(count(*) FILTER (event_id % 50 = 0) AS BIGINT) AS late, CAST(count(*) FILTER (event_id % 50 <> 0) AS BIGINT) AS monitored FROM events")
def st_late(db: Database) -> DataFrame:
    """Every fiftieth event arrives when the rest is in, with a time three days earlier: the log keeps it, a monitor by day with a watermark of one
    day leaves it out."""
    folder, root = shared_folder(db.spark, "arrivals"), shared_folder(db.spark, "stream")
    log_root = shared_folder(db.spark, "stream")
    late = F.pmod("event_id", F.lit(50)) == 0
    monitor = lambda: run(events_stream(db, f"{folder}/*").withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(count()), "append", root)
    log = lambda: run(events_stream(db, f"{folder}/*").select("event_id"), "append", log_root)
    parts, kept = [], []
    # The last arrival, a month on, closes all windows.
    end = db["events"].agg(F.max("ts").alias("ts")).select((F.col("ts") + F.expr("interval 40 days")).cast("timestamp_ntz").alias("ts"))
    last = end.select(F.lit(-1).cast("long").alias("event_id"), "ts", *[F.lit(None).cast(db["events"].schema[c].dataType).alias(c) for c in db["events"].columns if c not in ("event_id", "ts")]).select(*db["events"].columns)
    for n, df in enumerate((db["events"].where(~late), db["events"].where(late).withColumn("ts", F.expr("ts - interval 3 days")), last)):
        df.write.parquet(f"{folder}/{n}")
        parts.append(monitor())
        kept.append(log())
    logged = union(kept).where("event_id >= 0").agg(count("kept"), F.count_if(late).alias("late"))
    return logged.join(F.broadcast(union(parts).agg(F.sum("n").alias("monitored"))))


@query("q_st_propagation", "SELECT recipient AS site, CAST(count(*) AS BIGINT) AS n, CAST(0 AS BIGINT) AS n_diff FROM c_rec WHERE sender = 'EUROPE' GROUP BY 1")
def st_propagation(db: Database) -> DataFrame:
    """The log of EUROPE's customers, read as a stream, drives the rounds: copies afterwards, and those that differ from the owner's rows."""
    net = network(db)
    on_demand(net, "EUROPE", "customer")
    held = net.held_all("customer").where("_owner = 'EUROPE'")
    copies = held.where("_site <> _owner").select("c_custkey", F.col("_site").alias("site"), cents("c_acctbal").alias("copy"))
    owned = held.where("_site = _owner").select("c_custkey", cents("c_acctbal").alias("true"))
    return copies.join(owned, "c_custkey").groupBy("site").agg(count(), F.count_if(F.col("copy") != F.col("true")).alias("n_diff"))


@query("q_st_stateful", "SELECT user_id, max(event_id) AS event_id FROM events GROUP BY 1")
def st_stateful(db: Database) -> DataFrame:
    """Last event per customer, kept as state across batches, in a store on disk."""
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor

    class Last(StatefulProcessor):
        def init(self, handle) -> None:
            self.last = handle.getValueState("last", "last long")

        def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
            last = self.last.get()[0] if self.last.exists() else -1
            for frame in rows:
                last = max(last, int(frame["event_id"].max()))
            self.last.update((last,))
            yield pd.DataFrame({"user_id": [key[0]], "event_id": [last]})

        def close(self) -> None:
            pass

    conf, name = db.spark.conf, "spark.sql.streaming.stateStore.providerClass"
    before = conf.get(name)
    conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = events_stream(db).select("user_id", "event_id").groupBy("user_id").transformWithStateInPandas(statefulProcessor=Last(), outputStructType="user_id long, event_id long", outputMode="Update", timeMode="None")
        return run(out, "update").groupBy("user_id").agg(F.max("event_id").alias("event_id"))
    finally:
        conf.set(name, before)
