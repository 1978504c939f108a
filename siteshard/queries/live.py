"""Queries that run the propagation application on site stores.

One network of the customers and orders of a data folder is made when first asked for, in the shared checkpoint folder: the
requests of the first days are committed and propagated, those of the later days are committed only. Each query starts from a
fork of it, which shares the files.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.operators import changes, verify
from siteshard.operators.network import Network
from siteshard.plans.ownership import owner_of
from siteshard.plans.shipping import local_rows, recipients_of
from siteshard.queries.base import REGIONS, cents, count, query, rows
from siteshard.schemes import Database
from siteshard.sources.store import shared_folder

RULES = REGIONS.only(["customer", "orders"])
LATER = "(SELECT mark FROM cut)"
_MADE: dict[tuple[str, str, str], Network] = {}


def _images(db: Database, net: Network) -> dict[str, DataFrame]:
    return {t: net._fixed(df) for t, df in changes.request_images(db, REGIONS).items()}


def middle(db: Database) -> int:
    """The log number of the first request of the day in the middle: no transaction is open then."""
    day = db["events"].where(F.col("event_id") == F.floor(F.lit(db["events"].count()) / 2)).select(F.to_date("ts").alias("day"))
    return 2 * db["events"].join(F.broadcast(day), F.to_date("ts") == F.col("day")).agg(F.min("event_id")).collect()[0][0]


def network(db: Database, what: str = "later") -> Network:
    """A fork of the network. what: booted (initial distribution only), later (requests committed, the first days' propagated) or done (all
    propagated, table by table; the round is in last)."""
    at = (db.spark.sparkContext.applicationId, db.sf_dir, what)
    if at not in _MADE or not next(iter(_MADE[at].stores.values())).exists(_MADE[at].root):
        if what == "booted":
            net = Network(db.spark, shared_folder(db.spark, "network"), RULES)
            net.bootstrap(db.put(customer_ship=net._fixed(db["customer_ship"])))
        elif what == "done":
            net = network(db, "later")
            net.last = net.propagate()
        else:
            net = network(db, "booted")
            asked, cut = _images(db, net), middle(db)
            net.commit({t: df.where(F.col("_seq") < cut) for t, df in asked.items()})
            net.propagate()
            net.commit({t: df.where(F.col("_seq") >= cut) for t, df in asked.items()})
        _MADE[at] = net
    made = _MADE[at]
    out = made.fork(f"{made.root}/forks/{uuid.uuid4().hex}")
    out.last = made.last
    return out


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


_KEY = {"customer": "c_custkey", "orders": "o_orderkey"}

# The log.


@query("q_log_capture", "SELECT 'customer' AS tab, op, CAST(count(*) AS BIGINT) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM clog GROUP BY 2 UNION ALL SELECT 'orders', op, CAST(count(*) AS BIGINT), CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) FROM olog JOIN orders USING (o_orderkey) GROUP BY 2")
def log_capture(db: Database) -> DataFrame:
    """What the stores' logs hold after all requests: both images of each accepted change."""
    net = network(db)
    money = {"customer": "c_acctbal", "orders": "o_totalprice"}
    return union([net.log(t).groupBy(F.lit(t).alias("tab"), F.col("_op").alias("op")).agg(count(), F.sum(cents(c)).alias("cents")) for t, c in money.items()])


@query("q_log_monitor", f"SELECT tab, sender, recipient, CAST(count(*) AS BIGINT) AS pending, CAST(min(seq) AS BIGINT) AS oldest FROM sent WHERE seq >= {LATER} GROUP BY 1, 2, 3")
def log_monitor(db: Database) -> DataFrame:
    return network(db).monitor().drop("since")


@query("q_staleness", f"SELECT tab, sender, recipient, CAST(count(*) AS BIGINT) AS pending, CAST(floor(epoch((SELECT max(ts) FROM events))) - floor(epoch(min(ts))) AS BIGINT) AS age_seconds FROM sent WHERE seq >= {LATER} GROUP BY 1, 2, 3")
def staleness(db: Database) -> DataFrame:
    """Age of the oldest change that a recipient has not had, at the time of the last event."""
    now = db["events"].agg(F.unix_timestamp(F.max("ts").cast("timestamp")).alias("now"))
    return network(db).monitor().join(F.broadcast(now)).select("tab", "sender", "recipient", "pending", (F.col("now") - F.unix_timestamp("since")).alias("age_seconds"))


@query("q_log_trim", f"SELECT tab, CAST(count(*) FILTER (seq >= {LATER}) AS BIGINT) AS kept, CAST(count(*) FILTER (seq < {LATER}) AS BIGINT) AS dropped FROM (SELECT 'customer' AS tab, seq FROM clog UNION ALL SELECT 'orders', seq FROM olog) GROUP BY 1")
def log_trim(db: Database) -> DataFrame:
    """Rows that the logs hold after trimming below what every recipient has had, and rows that went."""
    net = network(db)
    before = {t: net.log(t).count() for t in _KEY}
    net.trim()
    return rows(db, "tab string, kept long, dropped long", [(t, k := net.log(t).count(), before[t] - k) for t in _KEY])


# Rounds.

_LATER = f"SELECT * FROM sent WHERE seq >= {LATER}"


@query("q_apply_incremental", "SELECT recipient AS site, CAST(count(*) AS BIGINT) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM c_rec JOIN fstate USING (custkey) GROUP BY 1")
def apply_incremental(db: Database) -> DataFrame:
    """Imported customers at each site after the round."""
    net = network(db, "done")
    return _imported(net)


def _imported(net: Network) -> DataFrame:
    return net.held_all("customer").where("_site <> _owner").groupBy(F.col("_site").alias("site")).agg(count(), F.sum(cents("c_acctbal")).alias("cents"))


@query("q_apply_twice", "SELECT recipient AS site, CAST(count(*) AS BIGINT) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM c_rec JOIN fstate USING (custkey) GROUP BY 1")
def apply_twice(db: Database) -> DataFrame:
    """The offsets are lost and everything is delivered again: nothing changes."""
    net = network(db, "done")
    for store in net.stores.values():
        now = store.manifest()
        store.decide(now, offsets={k: 0 for k in now["offsets"] if " " in k})
    net.propagate()
    return _imported(net)


def _fresh(db: Database, net: Network, tab: str) -> DataFrame:
    """What the sites should hold of a table, from the owners' rows alone."""
    return local_rows(net.owned(), RULES, tab).withColumnsRenamed({"owner": "_owner", "site": "_site"})


@query("q_replica_exact", "SELECT tab, site, CAST(count(*) AS BIGINT) AS n, CAST(0 AS BIGINT) AS n_diff FROM (SELECT 'customer' AS tab, recipient AS site FROM c_rec UNION ALL SELECT 'orders', recipient FROM o_rec) GROUP BY 1, 2")
def replica_exact(db: Database) -> DataFrame:
    """Rows, with all their columns, that differ between the replicas kept up by increments and those computed afresh."""
    net = network(db, "done")
    out = []
    for tab in _KEY:
        names = net.schemas[tab].names
        mark = lambda df, t=tab, n=names: df.where("_site <> _owner").select(F.lit(t).alias("tab"), F.col("_site").alias("site"), F.xxhash64(*n).alias("h"), *[F.col(k) for k in RULES.keys[t]])
        out.append(verify.differing(mark(net.held_all(tab)), mark(_fresh(db, net, tab)), ["tab", "site"], ["h", *RULES.keys[tab]]).select("tab", "site", F.col("n_left").alias("n"), "n_diff"))
    return union(out)


@query("q_digest_audit", "SELECT tab, site, true AS same FROM (SELECT 'customer' AS tab, recipient AS site FROM c_rec UNION SELECT 'orders', recipient FROM o_rec)")
def digest_audit(db: Database) -> DataFrame:
    """Digests of fragments at the senders against those of the copies: no rows are exchanged."""
    net = network(db, "done")
    out = []
    for tab in _KEY:
        mark = lambda df, n, t=tab: df.where("_site <> _owner").groupBy(F.lit(t).alias("tab"), F.col("_site").alias("site")).agg(F.bit_xor(F.xxhash64(*net.schemas[t].names)).alias(n))
        out.append(mark(net.held_all(tab), "a").join(mark(_fresh(db, net, tab), "b"), ["tab", "site"], "full_outer").select("tab", "site", F.col("a").eqNullSafe(F.col("b")).alias("same")))
    return union(out)


@query("q_offsets", "SELECT tab, r_name AS sender, site AS recipient, CAST((SELECT max(seq) FROM (SELECT seq FROM clog UNION ALL SELECT seq FROM olog)) AS BIGINT) AS last_seq FROM region, site_dir, (SELECT unnest(['customer', 'orders']) AS tab) WHERE site <> r_name")
def offsets(db: Database) -> DataFrame:
    """The offsets that the recipients' manifests hold after the round."""
    net = network(db, "done")
    return net.offsets().where("last_seq > 0 and tab in ('customer', 'orders')")


_PAIRS = {"table": "tab || sender || recipient", "txn": "sender || recipient", "all": "1"}


def _commit_unit(unit: str) -> None:
    @query(f"q_commit_unit_{unit}", f"SELECT '{unit}' AS unit, CAST(count(DISTINCT {_PAIRS[unit]}) AS BIGINT) AS commits, CAST(count(DISTINCT tab || ' ' || k || sender || recipient) AS BIGINT) AS n FROM ({_LATER})")
    def run(db: Database) -> DataFrame:
        """Commits that a round makes with this unit, and rows they replace or delete."""
        done = network(db, "done").last if unit == "table" else network(db).propagate(unit=unit)
        return rows(db, "unit string, commits long, n long", [(unit, len(done.commits), done.rows)])


for _unit in _PAIRS:
    _commit_unit(_unit)


@query("q_partial_transactions", f"SELECT unit, CAST(count(*) AS BIGINT) AS n_txn, CAST(count(*) FILTER (unit = 'table' AND tabs = 2) AS BIGINT) AS n_partial FROM (SELECT recipient, txn, count(DISTINCT tab) AS tabs FROM ({_LATER}) GROUP BY 1, 2), (SELECT unnest(['all', 'table', 'txn']) AS unit) GROUP BY 1")
def partial_transactions(db: Database) -> DataFrame:
    """Transactions of which a recipient shows only a part, when propagation dies after the commits of the first table, before its one
    commit, or is cut in the middle of the log."""
    out = []
    for unit in _PAIRS:
        net = network(db)
        expected = net._fixed(union([net.extracted(t).select(F.lit(t).alias("tab"), "_seq", "_txn", F.col("owner").alias("sender"), "recipient") for t in _KEY]))
        had = net.offsets()
        if unit == "table":
            net.propagate(tabs=["customer"])
        elif unit == "txn":
            net.propagate(unit="txn", upto=expected.agg(F.percentile_approx("_seq", 0.5)).collect()[0][0])
        else:
            try:
                net.propagate(unit="all", between=_die)
            except InterruptedError:
                pass
        now = net.offsets()
        at = now.join(had.withColumnRenamed("last_seq", "before"), ["tab", "sender", "recipient"], "left")
        shown = expected.join(F.broadcast(at), ["tab", "sender", "recipient"], "left").withColumn("shown", F.coalesce(F.col("_seq") <= F.col("last_seq"), F.lit(False)))
        txn = shown.groupBy("recipient", "_txn").agg(F.count("*").alias("n"), F.count_if("shown").alias("seen"))
        out.append(txn.agg(count("n_txn"), F.count_if((F.col("seen") > 0) & (F.col("seen") < F.col("n"))).alias("n_partial")).select(F.lit(unit).alias("unit"), "n_txn", "n_partial"))
    return union(out)


def _die(step: str) -> None:
    raise InterruptedError(step)


@query("q_commit_conflicts", f"WITH w AS (SELECT tab, sender, recipient, count(DISTINCT k) AS n FROM ({_LATER}) GROUP BY 1, 2, 3) SELECT 'table' AS unit, CAST(count(*) FILTER (NOT hit) AS BIGINT) AS commits, CAST(count(*) FILTER (hit) AS BIGINT) AS conflicts, CAST(coalesce(sum(n) FILTER (hit), 0) AS BIGINT) AS redone FROM (SELECT *, tab = 'customer' AND recipient <> 'HUB' AS hit FROM w) UNION ALL SELECT 'all', 0, 1, CAST(sum(n) AS BIGINT) FROM w")
def commit_conflicts(db: Database) -> DataFrame:
    """A local transaction on customer at every region comes between staging and committing: what is lost to it, and must be done again."""
    out = []
    for unit in ("table", "all"):
        net = network(db)
        done = net.propagate(unit=unit, between=lambda step, n=net: _touch(db, n))
        out.append((unit, len(done.commits), done.conflicts, done.redone))
    return rows(db, "unit string, commits long, conflicts long, redone long", out)


def _touch(db: Database, net: Network) -> None:
    """One customer of each region is updated there: one local transaction at each."""
    state = net.owned()
    first = owner_of(state, RULES, "customer").groupBy("owner").agg(F.min("c_custkey").alias("c_custkey"))
    held = state["customer"].join(first, "c_custkey").select(*net.schemas["customer"].names, F.col("owner").alias("submitted_at"))
    top = max(st.manifest()["offsets"].get("seq", 0) for st in net.stores.values())
    pair = F.explode(F.array(F.struct(F.lit("d").alias("_op"), F.lit(top + 1).alias("_seq")), F.struct(F.lit("i").alias("_op"), F.lit(top + 2).alias("_seq"))))
    net.commit({"customer": held.select("*", pair.alias("x")).select(*net.schemas["customer"].names, "x._op", F.col("x._seq").cast("long").alias("_seq"), F.col("submitted_at").alias("_txn"), F.current_timestamp().alias("_ts"), "submitted_at")})


def _refresh(name: str, who: str) -> None:
    @query(name, f"SELECT {who} AS site, tab, CAST(count(*) AS BIGINT) AS before, CAST(CASE WHEN {who} = 'EUROPE' THEN 0 ELSE count(*) END AS BIGINT) AS after FROM ({_LATER}) GROUP BY 1, 2")
    def run(db: Database) -> DataFrame:
        """Pending log rows of each site before and after EUROPE asks for a refresh."""
        net = network(db)
        per = lambda n: net.monitor().groupBy(F.col(who).alias("site"), "tab").agg(F.sum("pending").alias(n))
        before = net._fixed(per("before"))
        net.propagate(**{f"{who}s": ["EUROPE"]})
        return before.join(per("after"), ["site", "tab"], "left").select("site", "tab", "before", F.coalesce("after", F.lit(0)).cast("long").alias("after"))


_refresh("q_import_refresh", "recipient")
_refresh("q_export_refresh", "sender")


@query("q_import_channel", f"SELECT 'import' AS origin, CAST(count(*) AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS \"foreign\", CAST(0 AS BIGINT) AS logged FROM (SELECT DISTINCT tab, k, sender, recipient FROM ({_LATER})) UNION ALL SELECT 'local', CAST(count(*) AS BIGINT), CAST(0 AS BIGINT), CAST(count(*) AS BIGINT) FROM (SELECT seq FROM clog WHERE seq >= {LATER} UNION ALL SELECT seq FROM olog WHERE seq >= {LATER})")
def import_channel(db: Database) -> DataFrame:
    """Rows written by propagation and by local transactions, those among them that the guard of the site would refuse, rows logged."""
    net, cut = network(db), middle(db)
    logged = lambda: sum(net.log(t).count() for t in _KEY)
    local, before, old = union([net.log(t).where(F.col("_seq") >= cut).select(F.lit(t).alias("tab"), F.col("owner").alias("site"), "_op", "_seq", *[F.col(k).alias("k") for k in RULES.keys[t]]) for t in _KEY]), logged(), net._now()
    n_local = local.count()
    done = net.propagate()
    state, foreign = net.owned(), {"import": 0, "local": 0}
    for tab in _KEY:
        new = {s: {"tables": {tab: [v for v in m["tables"].get(tab, []) if v not in old[s]["tables"].get(tab, [])]}} for s, m in net._now().items()}
        written = net._versions(tab, new).where("_op = 'i'").select(*net.schemas[tab].names, F.col("_site").alias("submitted_at"), "_op")
        own = net.log(tab).where((F.col("_seq") >= cut) & (F.col("_op") == "i")).select(*net.schemas[tab].names, F.col("owner").alias("submitted_at"), "_op")
        for origin, df in (("import", written), ("local", own)):
            foreign[origin] += changes.tag(RULES, tab, df, state, state, "insert").where("foreign").count()
    return rows(db, "origin string, n long, foreign long, logged long", [("import", done.rows, foreign["import"], logged() - before), ("local", n_local, foreign["local"], n_local)])


@query("q_extract_log_vs_base", "SELECT source, recipient, CAST(count(*) AS BIGINT) AS n FROM o_rec, (SELECT unnest(['base', 'log']) AS source) GROUP BY 1, 2")
def extract_log_vs_base(db: Database) -> DataFrame:
    """Orders, all of which came as inserts by local transactions of their owners: the log since the start gives what the base gives."""
    net = Network(db.spark, shared_folder(db.spark, "network"), RULES)
    net.bootstrap(db.put(orders=db["orders"].where("false"), customer_ship=db["customer_ship"]))
    new = owner_of(db, RULES, "orders").where("owner is not null")
    net.commit({"orders": new.select(*db["orders"].columns, F.lit("i").alias("_op"), F.lit(1).cast("long").alias("_seq"), F.col("owner").alias("_txn"), F.lit(None).cast("timestamp").alias("_ts"), F.col("owner").alias("submitted_at"))})
    base = recipients_of(db, RULES, "orders").groupBy(F.lit("base").alias("source"), "recipient").agg(count())
    return base.unionByName(net.extracted("orders").groupBy(F.lit("log").alias("source"), "recipient").agg(count()))


# Remote updates and reconfiguration.


def _wrong(db: Database, net: Network, by_day: bool) -> DataFrame:
    """Images of customer rows that the wrong site asks for. by_day: all of a site and day are one transaction, else each request is."""
    asked = _images(db, net)["customer"].withColumn("event_id", F.floor(F.col("_seq") / 2))
    wrong = asked.join(changes.requests(db, REGIONS).where("owner <> submitted_at").select("event_id"), "event_id", "left_semi")
    txn = F.concat_ws(" ", "submitted_at", F.to_date("_ts")) if by_day else F.col("event_id").cast("string")
    return wrong.withColumn("_txn", txn).drop("event_id")


@query("q_remote_update_owner", "SELECT owner, CAST(count(*) AS BIGINT) AS n, CAST(0 AS BIGINT) AS direct, CAST(count(*) AS BIGINT) AS committed FROM chg WHERE NOT ok_row GROUP BY 1")
def remote_update_owner(db: Database) -> DataFrame:
    """Requests of the wrong site: committed directly (the guard turns all back), and by asking the owner, each in a transaction of its own."""
    net = network(db, "booted")
    wrong = net._fixed(_wrong(db, net, False))
    asked = owner_of(net.owned(), RULES, "customer", wrong, few=True).where("_op = 'i'").groupBy("owner").agg(count())
    asked = net._fixed(asked)
    net.commit({"customer": wrong})
    direct = net._fixed(net.log("customer").where("_op = 'i'").groupBy("owner").agg(count("direct")))
    net.remote_update({"customer": wrong}, "owner")
    done = net.log("customer").where("_op = 'i'").groupBy("owner").agg(count("committed"))
    return asked.join(direct, "owner", "left").join(done, "owner", "left").select("owner", "n", F.coalesce("direct", F.lit(0)).cast("long").alias("direct"), F.coalesce("committed", F.lit(0)).cast("long").alias("committed"))


@query("q_remote_update_2pc", "SELECT owner, CAST(count(*) AS BIGINT) AS n, CAST(sum(CASE WHEN veto THEN 0 ELSE 1 END) AS BIGINT) AS committed FROM (SELECT owner, bool_or(custkey % 100 = 7) OVER (PARTITION BY CAST(ts AS DATE), submitted_at) AS veto FROM chg WHERE NOT ok_row) GROUP BY 1")
def remote_update_2pc(db: Database) -> DataFrame:
    """All wrong-site requests of a site and day as one transaction over their owners; an owner votes against changes of customers of key
    7 modulo 100, and the whole transaction is off."""
    net = network(db, "booted")
    wrong = net._fixed(_wrong(db, net, True))
    asked = owner_of(net.owned(), RULES, "customer", wrong, few=True).where("_op = 'i'").groupBy("owner").agg(count())
    net.remote_update({"customer": wrong}, "two_phase", vote=lambda tab, df: df.where("pmod(c_custkey, 100) = 7"))
    done = net.log("customer").where("_op = 'i'").groupBy("owner").agg(count("committed"))
    return asked.join(done, "owner", "left").select("owner", "n", F.coalesce("committed", F.lit(0)).cast("long").alias("committed"))


@query("q_reconfigure_moves", "SELECT tab, owner AS from_owner, 'AMERICA' AS to_owner, CAST(count(*) AS BIGINT) AS n, CAST(0 AS BIGINT) AS misplaced FROM (SELECT 'customer' AS tab, owner FROM c_own WHERE c_nationkey = 3 UNION ALL SELECT 'orders', o.owner FROM o_own o JOIN customer ON o_custkey = c_custkey WHERE c_nationkey = 3) WHERE owner <> 'AMERICA' GROUP BY 1, 2")
def reconfigure_moves(db: Database) -> DataFrame:
    """Nation 3 goes to another region, with changes pending: drained, swapped and moved; rows moved, and rows that a store afterwards
    holds under an owner other than the new rules give."""
    net = network(db)
    moves = net.reconfigure(lambda central: central.put(**{**central.tables, "org_unit": central["org_unit"].withColumn("owner", F.when(F.col("unit") == 3, "AMERICA").otherwise(F.col("owner")))}))
    state, out = net.owned(), []
    for tab in _KEY:
        held = net.held_all(tab).where("_site = _owner")
        wrong = owner_of(state, RULES, tab, held).where(~F.col("owner").eqNullSafe(F.col("_owner")))
        out.append(wrong.agg(count("misplaced")).select(F.lit(tab).alias("tab"), "misplaced"))
    return moves.where("from_owner is not null and to_owner is not null").join(F.broadcast(union(out)), "tab")


# Read control, applications.


@query("q_read_control", "SELECT site, tab, CAST(count(*) AS BIGINT) AS readable, CAST(0 AS BIGINT) AS leaked FROM (SELECT owner AS site, 'customer' AS tab FROM c_own UNION ALL SELECT recipient, 'customer' FROM c_rec UNION ALL SELECT owner, 'orders' FROM o_own UNION ALL SELECT recipient, 'orders' FROM o_rec) GROUP BY 1, 2")
def read_control(db: Database) -> DataFrame:
    """Rows that each site's store lets it read after the round, and those among them that the owners' rules grant it not."""
    net = network(db, "done")
    state, out = net.owned(), []
    for tab in _KEY:
        key = RULES.keys[tab]
        granted = recipients_of(state, RULES, tab).select(*key, F.col("recipient").alias("_site"), F.lit(True).alias("granted"))
        seen = net.held_all(tab).join(granted, [*key, "_site"], "left")
        out.append(seen.groupBy(F.col("_site").alias("site"), F.lit(tab).alias("tab")).agg(count("readable"), F.count_if((F.col("_site") != F.col("_owner")) & F.col("granted").isNull()).alias("leaked")))
    return union(out)


def _local(net: Network, tab: str) -> DataFrame:
    """What each site owns of a table, read from its own store: an application at a site reads its local database."""
    return net.held_all(tab).where("_site = _owner").withColumn("owner", F.col("_site"))


@query("q_app_status", "SELECT owner, o_orderstatus, CAST(count(*) AS BIGINT) AS n FROM o_own GROUP BY 1, 2")
def app_status(db: Database) -> DataFrame:
    return _local(network(db, "booted"), "orders").groupBy("owner", "o_orderstatus").agg(count())


@query("q_app_usage", "SELECT o_custkey AS c_custkey, CAST(count(*) AS BIGINT) AS orders, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM o_own WHERE owner = 'EUROPE' GROUP BY 1")
def app_usage(db: Database) -> DataFrame:
    """At EUROPE, on what its store holds: joined with its own customers, as it also holds orders of others."""
    local = network(db, "booted").local("EUROPE")
    mine = owner_of(local, RULES, "orders", local["orders"]).where("owner = 'EUROPE'")
    return mine.groupBy(F.col("o_custkey").alias("c_custkey")).agg(count("orders"), F.sum(cents("o_totalprice")).alias("cents"))


@query("q_app_prognosis", "SELECT owner, month, CAST(n AS BIGINT) AS n, CAST(sum(n) OVER w * 1000 // count(*) OVER w AS BIGINT) AS avg3_milli FROM (SELECT owner, strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n FROM o_own GROUP BY 1, 2) WINDOW w AS (PARTITION BY owner ORDER BY month ROWS 2 PRECEDING)")
def app_prognosis(db: Database) -> DataFrame:
    months = _local(network(db, "booted"), "orders").groupBy("owner", F.date_format(F.col("o_orderdate").cast("timestamp"), "yyyy-MM").alias("month")).agg(count())
    w = Window.partitionBy("owner").orderBy("month").rowsBetween(-2, 0)
    return months.withColumn("avg3_milli", F.floor(F.sum("n").over(w) * 1000 / F.count("*").over(w)).cast("long"))


@query("q_app_planning", "SELECT owner, c_custkey, CAST(n AS BIGINT) AS n, CAST(rk AS INTEGER) AS rk FROM (SELECT owner, o_custkey AS c_custkey, count(*) AS n, row_number() OVER (PARTITION BY owner ORDER BY count(*) DESC, o_custkey) AS rk FROM o_own GROUP BY 1, 2) WHERE rk <= 5")
def app_planning(db: Database) -> DataFrame:
    per = _local(network(db, "booted"), "orders").groupBy("owner", F.col("o_custkey").alias("c_custkey")).agg(count())
    return per.withColumn("rk", F.row_number().over(Window.partitionBy("owner").orderBy(F.desc("n"), "c_custkey"))).where("rk <= 5")


# Baselines and measures.


@query("q_base_full_refresh", "SELECT 'customer' AS tab, CAST(count(*) AS BIGINT) AS sent, CAST(0 AS BIGINT) AS n_diff FROM c_rec UNION ALL SELECT 'orders', CAST(count(*) AS BIGINT), CAST(0 AS BIGINT) FROM o_rec")
def base_full_refresh(db: Database) -> DataFrame:
    """Whole fragments are sent again, which brings the replicas up to date as well: rows sent, rows that differ afterwards."""
    net, out = network(db), []
    sent = {t: net.full_refresh(t) for t in _KEY}
    for tab in _KEY:
        mark = lambda df, t=tab: df.select(F.lit(t).alias("tab"), "_site", F.xxhash64(*net.schemas[t].names).alias("h"))
        out.append(verify.differing(mark(net.held_all(tab)), mark(_fresh(db, net, tab)), ["tab"], ["_site", "h"]).select("tab", F.lit(sent[tab]).cast("long").alias("sent"), "n_diff"))
    return union(out)


@query("q_rows_incremental_vs_full", f'SELECT tab, recipient, CAST(sum(i) AS BIGINT) AS incremental, CAST(sum(f) AS BIGINT) AS "full" FROM (SELECT DISTINCT tab, recipient, k, 1 AS i, 0 AS f FROM ({_LATER}) UNION ALL SELECT \'customer\', recipient, CAST(custkey AS VARCHAR), 0, 1 FROM c_rec UNION ALL SELECT \'orders\', recipient, CAST(o_orderkey AS VARCHAR), 0, 1 FROM o_rec) GROUP BY 1, 2')
def rows_incremental_vs_full(db: Database) -> DataFrame:
    """Rows that the round sends to each recipient against the rows of the whole fragments."""
    net = network(db, "done")
    done = net.last
    sent = rows(db, "tab string, recipient string, n long", [(c[1], c[3], c[4]) for c in done.commits]).groupBy("tab", "recipient").agg(F.sum("n").alias("incremental"))
    full = union([net.held_all(t).where("_site <> _owner").groupBy(F.lit(t).alias("tab"), F.col("_site").alias("recipient")).agg(count("full")) for t in _KEY])
    return full.join(sent, ["tab", "recipient"], "left").select("tab", "recipient", F.coalesce("incremental", F.lit(0)).cast("long").alias("incremental"), "full")


@query("q_cost_breakdown_rows", f"SELECT tab, CAST(sum(log) AS BIGINT) AS evaluated, CAST(sum(moved) AS BIGINT) AS extracted, CAST(sum(applied) AS BIGINT) AS applied FROM (SELECT 'customer' AS tab, 1 AS log, 0 AS moved, 0 AS applied FROM clog WHERE seq >= {LATER} UNION ALL SELECT 'orders', 1, 0, 0 FROM olog WHERE seq >= {LATER} UNION ALL SELECT tab, 0, 1, 0 FROM ({_LATER}) UNION ALL SELECT tab, 0, 0, 1 FROM (SELECT DISTINCT tab, k, sender, recipient FROM ({_LATER}))) GROUP BY 1")
def cost_breakdown_rows(db: Database) -> DataFrame:
    """Rows in the three parts of a round: evaluated at the senders, extracted for recipients, applied there after net effect."""
    net, cut = network(db), middle(db)
    before = {t: (net.log(t).where(F.col("_seq") >= cut).count(), net.extracted(t).count()) for t in _KEY}
    done = net.propagate()
    return rows(db, "tab string, evaluated long, extracted long, applied long", [(t, *before[t], sum(c[4] for c in done.commits if c[1] == t)) for t in _KEY])


@query("q_convergence_rounds", f"SELECT 0 AS round, CAST(count(DISTINCT tab || sender || recipient) AS BIGINT) AS pending FROM ({_LATER}) UNION ALL SELECT 1, CAST(0 AS BIGINT)")
def convergence_rounds(db: Database) -> DataFrame:
    """Tables and pairs of sites with something pending before each round, until nothing is: what is decided on owned data takes one round."""
    return rows(db, "round int, pending long", list(enumerate(settle(network(db)))))


def settle(net: Network) -> list[int]:
    """Rounds until nothing is pending; the number of pending (table, sender, recipient) before each, the last 0."""
    out = [len(net.pending())]
    while out[-1] and len(out) <= len(net.rules.own) + 1:
        net.propagate()
        out.append(len(net.pending()))
    return out
