"""Extraction by its three forms, cascades, guards by operation, baselines and applications on whole tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.operators import baselines, changes, verify
from siteshard.operators.network import reached
from siteshard.plans import extraction
from siteshard.plans.compiler import compile_rules
from siteshard.plans.ownership import owner_of
from siteshard.plans.shipping import local_rows, recipients_of
from siteshard.queries.base import REGIONS, cents, count, query, rows
from siteshard.queries.derived import changed_lookup
from siteshard.queries.live import LATER, network
from siteshard.schemes import Database
from siteshard.sources.store import shared_folder

union = lambda parts: reduce(DataFrame.unionByName, parts)

#: A tenth of each table, updated: its log has both images of each row, deletes stamped.
_SLICE = {"customer": "c_custkey", "supplier": "s_suppkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id"}


def slice_log(db: Database, tab: str) -> DataFrame:
    owned = owner_of(db, REGIONS, tab, db[tab].where(F.pmod(_SLICE[tab], F.lit(10)) == 1)).where("owner is not null")
    key = list(REGIONS.keys[tab])
    to = recipients_of(db, REGIONS, tab, owned).groupBy(*key).agg(F.collect_set("recipient").alias("_recipients"))
    gone = owned.join(to, key, "left").withColumn("_recipients", F.coalesce("_recipients", F.array().cast("array<string>"))).withColumn("_op", F.lit("d"))
    come = owned.withColumn("_recipients", F.lit(None).cast("array<string>")).withColumn("_op", F.lit("i"))
    return gone.unionByName(come).withColumn("_seq", F.col(_SLICE[tab]) * 2 + (F.col("_op") == "i").cast("long"))


_EXTRACT = "SELECT tab, recipient, op, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'customer' AS tab, recipient FROM c_rec WHERE custkey % 10 = 1 UNION ALL SELECT 'supplier', recipient FROM s_rec WHERE suppkey % 10 = 1 UNION ALL SELECT 'orders', recipient FROM o_rec WHERE o_orderkey % 10 = 1 UNION ALL SELECT 'lineitem', recipient FROM l_rec WHERE l_orderkey % 10 = 1 UNION ALL SELECT 'events', recipient FROM e_rec WHERE event_id % 10 = 1), (SELECT unnest(['d', 'i']) AS op) GROUP BY 1, 2, 3"


def _form(db: Database, tab: str, log: DataFrame, form: str) -> DataFrame:
    if form == "union":
        return extraction.rewritten(db, REGIONS, tab, log)
    return extraction.plain(db, REGIONS, tab, log, compile_rules(REGIONS).predicates, elide_owner=form == "elided")


def _extract(form: str) -> None:
    @query(f"q_extract_{form}", _EXTRACT)
    def run(db: Database) -> DataFrame:
        """Every shipped table with rules on other tables, by one form of extraction."""
        return union([_form(db, t, slice_log(db, t), form).groupBy(F.lit(t).alias("tab"), "recipient", F.col("_op").alias("op")).agg(count()) for t in _SLICE])


for _name in ("disjunction", "elided", "union"):
    _extract(_name)


@query("q_extract_forms_agree", f"SELECT tab, CAST(sum(n) AS BIGINT) AS n_left, CAST(sum(n) AS BIGINT) AS n_right, CAST(0 AS BIGINT) AS n_diff FROM ({_EXTRACT}) GROUP BY 1")
def extract_forms_agree(db: Database) -> DataFrame:
    """Rows that the plain and the rewritten form give, and rows that only one of them gives."""
    out = []
    for tab in _SLICE:
        log, key = slice_log(db, tab), [*REGIONS.keys[tab], "_op", "recipient"]
        left, right = (_form(db, tab, log, f).select(F.lit(tab).alias("tab"), *key) for f in ("disjunction", "union"))
        out.append(verify.differing(left, right, ["tab"], key))
    return union(out)


@query("q_w_log1000", "SELECT l.tab, CAST(count(*) AS BIGINT) AS n_log, CAST(sum(r) AS BIGINT) AS n_extracted FROM (SELECT 'customer' AS tab, (SELECT count(*) FROM c_rec x WHERE x.custkey = l.custkey AND x.sender = l.owner) AS r FROM clog l WHERE seq < 2000 UNION ALL SELECT 'orders', (SELECT count(*) FROM o_rec x WHERE x.o_orderkey = l.o_orderkey) FROM olog l WHERE seq < 2000) l GROUP BY 1")
def w_log1000(db: Database) -> DataFrame:
    """The logs of the first thousand requests: customers (one hop) and orders (two)."""
    net, out = network(db), []
    for tab in ("customer", "orders"):
        log = net.log(tab).where("_seq < 2000")
        found = extraction.rewritten(net.owned(), net.rules, tab, log)
        out.append(log.agg(count("n_log")).join(F.broadcast(found.agg(count("n_extracted")))).select(F.lit(tab).alias("tab"), "n_log", "n_extracted"))
    return union(out)


# Cascades and guards.

_PAIRS = "SELECT custkey, recipient FROM customer_ship"
_MOVED = "SELECT 'd' AS op, * FROM (SELECT custkey, recipient FROM customer_ship EXCEPT SELECT custkey, recipient FROM ship2) UNION ALL SELECT 'i', * FROM (SELECT custkey, recipient FROM ship2 EXCEPT SELECT custkey, recipient FROM customer_ship)"


@query("q_cascade_lookup", f"WITH m AS ({_MOVED}) SELECT tab, op, recipient, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'customer' AS tab, op, recipient FROM m UNION ALL SELECT 'orders', op, recipient FROM m JOIN orders ON o_custkey = custkey UNION ALL SELECT 'lineitem', op, recipient FROM m JOIN orders ON o_custkey = custkey JOIN lineitem ON l_orderkey = o_orderkey UNION ALL SELECT 'events', op, recipient FROM m JOIN events ON user_id = custkey) GROUP BY 1, 2, 3")
def cascade_lookup(db: Database) -> DataFrame:
    """A tenth of the lookup of exports changes: what is logged of the four tables that ship by it."""
    old = db.put(customer_ship=db["customer_ship"].select("*"))
    after = changed_lookup(db)
    changed = db["customer_ship"].where("pmod(custkey, 10) = 3")
    out = []
    for tab in ("customer", "orders", "lineitem", "events"):
        touched = reached(old, REGIONS, tab, "customer_ship", changed)
        out.append(changes.cascade(REGIONS, tab, touched, old, after).groupBy(F.lit(tab).alias("tab"), "op", "recipient").agg(count()))
    return union(out)


@query("q_cascade_parent", "SELECT tab, 'd' AS op, recipient, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'orders' AS tab, recipient FROM o_rec JOIN orders USING (o_orderkey) WHERE o_custkey <= 10 UNION ALL SELECT 'lineitem', recipient FROM l_rec WHERE o_custkey <= 10 UNION ALL SELECT 'events', recipient FROM e_rec WHERE user_id <= 10) GROUP BY 1, 3")
def cascade_parent(db: Database) -> DataFrame:
    """The ten customers of least key go: the exports of their orders, line items and events are logged as deletes."""
    gone = db["customer"].where("c_custkey <= 10")
    after = db.put(customer=db["customer"].where("c_custkey > 10"))
    out = []
    for tab in ("orders", "lineitem", "events"):
        touched = reached(db, REGIONS, tab, "customer", gone)
        out.append(changes.cascade(REGIONS, tab, touched, db, after).groupBy(F.lit(tab).alias("tab"), "op", "recipient").agg(count()))
    return union(out)


@query("q_guard_by_op", "SELECT op, CAST(count(*) * CASE op WHEN 'update' THEN 2 ELSE 1 END AS BIGINT) AS n, CAST(count(*) FILTER (NOT ok_row) * CASE op WHEN 'update' THEN 2 ELSE 1 END AS BIGINT) AS violations FROM chg, (SELECT unnest(['delete', 'insert', 'update']) AS op) GROUP BY op")
def guard_by_op(db: Database) -> DataFrame:
    """The requests as deletes, as inserts and as updates: each operation's guard has only the halves that it needs."""
    asked = changes.requests(db, REGIONS).select("event_id", "custkey", "submitted_at")
    held = db["customer"].join(asked, F.col("c_custkey") == F.col("custkey"))
    out = []
    for op, halves in (("delete", "d"), ("insert", "i"), ("update", "di")):
        images = union([held.withColumn("_op", F.lit(h)) for h in halves])
        out.append(changes.tag(REGIONS, "customer", images, db, db, op).agg(count(), F.count_if("foreign").alias("violations")).select(F.lit(op).alias("op"), "n", "violations"))
    return union(out)


@query("q_stale_read_hazard", "WITH foreign_seller AS (SELECT DISTINCT o_custkey AS custkey FROM l_own l JOIN s_rec r ON r.suppkey = l.l_suppkey AND r.recipient = l.owner) SELECT cls, CAST(count(*) AS BIGINT) AS n FROM (SELECT a.custkey, CAST(ts AS DATE) AS day, CASE WHEN bool_and(event_type IN ('view', 'click')) THEN 'read only' WHEN bool_or(f.custkey IS NOT NULL) THEN 'reads imported' ELSE 'local only' END AS cls FROM acc a LEFT JOIN foreign_seller f ON f.custkey = a.custkey GROUP BY 1, 2) GROUP BY 1")
def stale_read_hazard(db: Database) -> DataFrame:
    """Accepted transactions by what they read: a customer and the suppliers of its line items, some of them imported. Views and clicks write nothing."""
    held = local_rows(db, REGIONS, "supplier").where("site <> owner").select(F.col("s_suppkey").alias("l_suppkey"), F.col("site").alias("owner"))
    lines = owner_of(db, REGIONS, "lineitem").join(held, ["l_suppkey", "owner"], "left_semi").select("l_orderkey").distinct()
    imported = db["orders"].join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select(F.col("o_custkey").alias("custkey")).distinct().withColumn("imported", F.lit(True))
    read = changes.accepted_requests(db, REGIONS).join(imported, "custkey", "left")
    cls = F.when(F.bool_and(F.col("event_type").isin("view", "click")), "read only").when(F.bool_or(F.col("imported").isNotNull()), "reads imported").otherwise("local only")
    return read.groupBy("custkey", "day").agg(cls.alias("cls")).groupBy("cls").agg(count())


@query("q_mix_overhead_rows", "SELECT CASE WHEN event_type IN ('view', 'click') THEN 'read' ELSE 'write' END AS kind, CAST(count(*) AS BIGINT) AS n, CAST(count(*) FILTER (event_type NOT IN ('view', 'click')) AS BIGINT) AS judged, CAST(count(*) FILTER (event_type = 'error') AS BIGINT) AS refused FROM events GROUP BY 1")
def mix_overhead_rows(db: Database) -> DataFrame:
    """A mostly-read mix: only what writes meets the guard."""
    asked = changes.requests(db, REGIONS).withColumn("kind", F.when(F.col("event_type").isin("view", "click"), "read").otherwise("write"))
    images = db["customer"].join(asked.where("kind = 'write'").select("custkey", "submitted_at"), F.col("c_custkey") == F.col("custkey")).withColumn("_op", F.lit("i"))
    judged = changes.tag(REGIONS, "customer", images, db, db, "insert").agg(count("judged"), F.count_if("foreign").alias("refused")).withColumn("kind", F.lit("write"))
    none = F.lit(0).cast("long")
    return asked.groupBy("kind").agg(count()).join(F.broadcast(judged), "kind", "left").select("kind", "n", F.coalesce("judged", none).alias("judged"), F.coalesce("refused", none).alias("refused"))


# Baselines.


@query("q_base_central", "SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum(coalesce(last, CAST(round(c_acctbal * 100) AS BIGINT))) AS BIGINT) AS cents FROM customer LEFT JOIN (SELECT custkey, arg_max(cents, event_id) AS last FROM chg GROUP BY 1) ON c_custkey = custkey")
def base_central(db: Database) -> DataFrame:
    """The central database takes every request, wrong site or not."""
    return changes.central_apply(db, REGIONS).agg(count(), F.sum("cents").alias("cents"))


@query("q_base_sync_2pc", "SELECT CAST(participants AS BIGINT) AS participants, CAST(count(*) AS BIGINT) AS n_txn, CAST(count(*) * 4 * participants AS BIGINT) AS messages, CAST(0 AS BIGINT) AS stale FROM (SELECT a.custkey, CAST(ts AS DATE) AS day, max(k.p) AS participants FROM acc a JOIN (SELECT custkey, 1 + count(*) AS p FROM c_rec GROUP BY 1) k ON a.custkey = k.custkey GROUP BY 1, 2) GROUP BY participants")
def base_sync_2pc(db: Database) -> DataFrame:
    """Each transaction writes all copies in one commit: prepare, vote, decide and acknowledge for each site that holds its customer. All
    requests and all replicas are committed together, and nothing is pending afterwards."""
    net = network(db)
    net.propagate(unit="all")
    stale = sum(net.pending().values())
    copies = net.held_all("customer").groupBy("c_custkey").agg(F.countDistinct("_site").alias("participants"))
    txn = net.log("customer").select("c_custkey", "_txn").distinct().join(copies, "c_custkey")
    return txn.groupBy("participants").agg(count("n_txn")).select("participants", "n_txn", (F.col("n_txn") * 4 * F.col("participants")).alias("messages"), F.lit(stale).cast("long").alias("stale"))


_GOSSIP_ROUNDS, _FANOUT = 6, 2


def _gossip_sql() -> str:
    """The same contacts, round by round, each a join and a maximum."""
    parts = ["s AS (SELECT site, row_number() OVER (ORDER BY site) - 1 AS i, count(*) OVER () AS n FROM site_dir)", "v AS (SELECT owner AS sender, max(seq) AS version FROM clog GROUP BY 1)", "k0 AS (SELECT a.site, v.sender, CASE WHEN a.site = v.sender THEN v.version ELSE 0 END AS version FROM s a, v)"]
    for r in range(_GOSSIP_ROUNDS):
        parts.append(f"k{r + 1} AS (SELECT site, sender, max(version) AS version FROM (SELECT * FROM k{r} UNION ALL SELECT b.site, k.sender, k.version FROM k{r} k JOIN s a ON k.site = a.site, (SELECT unnest(range({_FANOUT})) AS j), s b WHERE b.i = (a.i + 1 + (3 * {r} + 2 * j + a.i) % (a.n - 1)) % a.n) GROUP BY 1, 2)")
    counted = " UNION ALL ".join(f"SELECT {r} AS round, CAST(count(DISTINCT k{r}.site) AS BIGINT) AS behind FROM k{r} JOIN v ON k{r}.sender = v.sender WHERE k{r}.version < v.version" for r in range(_GOSSIP_ROUNDS + 1))
    return f"WITH {', '.join(parts)} {counted}"


@query("q_base_gossip_rounds", _gossip_sql())
def base_gossip_rounds(db: Database) -> DataFrame:
    """Newest versions of the owners' logs spread by gossip: sites that still lack one after each round."""
    log = network(db).log("customer").groupBy(F.col("owner").alias("sender")).agg(F.max("_seq").alias("newest"))
    sites = db["site_dir"].select("site")
    versions = sites.join(F.broadcast(log)).select("site", "sender", F.when(F.col("site") == F.col("sender"), F.col("newest")).otherwise(0).cast("long").alias("version"))
    return baselines.gossip(db.spark, versions, _GOSSIP_ROUNDS, _FANOUT).select("round", "behind")


@query("q_base_queue", f"SELECT recipient, CAST(count(*) AS BIGINT) AS queued, CAST(count(*) FILTER (seq < {LATER}) AS BIGINT) AS again, CAST(count(DISTINCT k) AS BIGINT) AS applied, CAST(0 AS BIGINT) AS n_diff FROM sent WHERE tab = 'customer' GROUP BY 1")
def base_queue(db: Database) -> DataFrame:
    """Queues of transactions per recipient: the first days are delivered, the acknowledgement is lost, they are delivered again with the
    rest; the last image of a key stands. Rows queued, delivered twice, keys applied, and keys whose value then is not the owner's."""
    from siteshard.queries.live import middle

    net, cut = network(db), middle(db)
    sent = extraction.rewritten(net.owned(), net.rules, "customer", net.log("customer")).select("recipient", "c_custkey", "_op", "_seq", cents("c_acctbal").alias("cents"))
    queue = baselines.Queue(db.spark, shared_folder(db.spark, "queue"))
    queue.put(sent)
    first = queue.next(cut - 1)
    second = queue.next(2**62)  # nothing was acknowledged
    applied = first.unionByName(second).groupBy("recipient", "c_custkey").agg(F.max_by(F.struct("_op", "cents"), "_seq").alias("x"))
    truth = net.owned()["customer"].select("c_custkey", cents("c_acctbal").alias("true"))
    state = applied.join(truth, "c_custkey").groupBy("recipient").agg(count("applied"), F.count_if((F.col("x._op") != "i") | (F.col("x.cents") != F.col("true"))).alias("n_diff"))
    queue.ack(2**62, net.sites)
    assert queue.next(2**62).isEmpty()
    per = second.groupBy("recipient").agg(count("queued")).join(first.groupBy("recipient").agg(count("again")), "recipient", "left")
    return per.join(state, "recipient").select("recipient", "queued", F.coalesce("again", F.lit(0)).cast("long").alias("again"), "applied", "n_diff")


# Applications on what each site holds.


def _mine(db: Database, tab: str) -> DataFrame:
    """What each site holds of its own in its local database."""
    return local_rows(db, REGIONS, tab).where("site = owner")


@query("q_app_traffic", "SELECT owner, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, CAST(count(*) AS BIGINT) AS n FROM e_own GROUP BY 1, 2")
def app_traffic(db: Database) -> DataFrame:
    return _mine(db, "events").groupBy("owner", F.to_date("ts").cast("string").alias("day")).agg(count())


@query("q_app_routing", "SELECT l.owner AS from_region, s.owner AS to_region, CAST(count(*) AS BIGINT) AS n, CAST(count(*) FILTER (s.owner = l.owner OR EXISTS (SELECT 1 FROM s_rec r WHERE r.suppkey = l.l_suppkey AND r.recipient = l.owner)) AS BIGINT) AS seen_locally FROM l_own l JOIN s_own s ON l.l_suppkey = s.s_suppkey GROUP BY 1, 2")
def app_routing(db: Database) -> DataFrame:
    """Line items from region to region by the central database, and those that the buyer's site can place with the suppliers it holds."""
    sellers = owner_of(db, REGIONS, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("owner").alias("to_region"))
    held = local_rows(db, REGIONS, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("site").alias("from_region"), F.lit(True).alias("here"))
    lines = owner_of(db, REGIONS, "lineitem").select("l_suppkey", F.col("owner").alias("from_region"))
    return lines.join(sellers, "l_suppkey").join(held, ["l_suppkey", "from_region"], "left").groupBy("from_region", "to_region").agg(count(), F.count_if(F.col("here").isNotNull()).alias("seen_locally"))


@query("q_app_executable", "SELECT owner AS site, 'routing' AS app, CAST(count(DISTINCT CASE WHEN far AND NOT held THEN l_suppkey END) AS BIGINT) AS missing, CAST(count(DISTINCT CASE WHEN far THEN l_suppkey END) AS BIGINT) AS \"foreign\", count(DISTINCT CASE WHEN far THEN l_suppkey END) = 0 AS ok FROM (SELECT l.owner, l.l_suppkey, l.owner <> s.owner AS far, EXISTS (SELECT 1 FROM s_rec r WHERE r.suppkey = l.l_suppkey AND r.recipient = l.owner) AS held FROM l_own l JOIN s_own s ON l.l_suppkey = s.s_suppkey) GROUP BY 1 UNION ALL SELECT r_name, 'billing', CAST(0 AS BIGINT), CAST(0 AS BIGINT), true FROM region")
def app_executable(db: Database) -> DataFrame:
    """Two applications at each site. routing reads and updates the suppliers of its customers' line items; billing reads its customers'
    orders and updates the customers. Rows read that the site does not hold, rows written that it does not own."""

    def test(app: str, tab: str, key: str, reads: DataFrame, writes: DataFrame) -> DataFrame:
        held = local_rows(db, REGIONS, tab).select(key, "site")
        missing = reads.join(held, [key, "site"], "left_anti").groupBy("site").agg(count("missing"))
        changed = writes_of[app].join(writes, list(writes.columns[:1])).withColumn("_op", F.lit("i")).withColumnRenamed("site", "submitted_at")
        foreign = changes.tag(REGIONS, wrote[app], changed, db, db, "insert").where("foreign").groupBy(F.col("submitted_at").alias("site")).agg(count("foreign"))
        sites = db["region"].select(F.col("r_name").alias("site"))
        none = F.lit(0).cast("long")
        out = sites.join(missing, "site", "left").join(foreign, "site", "left").select("site", F.lit(app).alias("app"), F.coalesce("missing", none).alias("missing"), F.coalesce("foreign", none).alias("foreign"))
        return out.withColumn("ok", (F.col("missing") == 0) & (F.col("foreign") == 0))

    wrote, writes_of = {"routing": "supplier", "billing": "customer"}, {"routing": db["supplier"], "billing": db["customer"]}
    lines = owner_of(db, REGIONS, "lineitem").select(F.col("l_suppkey").alias("s_suppkey"), F.col("owner").alias("site")).distinct()
    bills = owner_of(db, REGIONS, "orders").select("o_orderkey", F.col("owner").alias("site"))
    buyers = owner_of(db, REGIONS, "orders").select(F.col("o_custkey").alias("c_custkey"), F.col("owner").alias("site")).distinct()
    return test("routing", "supplier", "s_suppkey", lines, lines).unionByName(test("billing", "orders", "o_orderkey", bills, buyers))
