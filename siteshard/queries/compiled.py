"""Rules, what the compiler makes of them, and what they depend on. Expectations are written out from the rule text."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.dsl import parse
from siteshard.operators import changes, verify
from siteshard.plans.compiler import columns_of, compile_rules, fold
from siteshard.plans.extraction import evaluated
from siteshard.plans.ownership import owner_of, probe_index, stored_index
from siteshard.queries.base import REGIONS, count, query, rows
from siteshard.queries.own import _SIZED, _SIZES
from siteshard.rules import OwnDirect, OwnEntire, OwnPath, ShipAll, ShipListed, ShipLookup
from siteshard.schemes import REGIONS_TEXT, Database, with_sites
from siteshard.sources.store import shared_folder

union = lambda parts: reduce(DataFrame.unionByName, parts)


def described(rule) -> str:
    """A rule in the words of the rule language, without its pairs of columns."""
    path = lambda hops: "via " + " then ".join(h.table for h in hops)
    if isinstance(rule, OwnEntire):
        return f"site {rule.site}" if rule.site else "dictionary"
    if isinstance(rule, OwnDirect):
        return f"column {rule.column}"
    if isinstance(rule, OwnPath):
        return f"{path(rule.hops)} yielding {rule.column}"
    if isinstance(rule, ShipAll):
        return "all"
    if isinstance(rule, ShipListed):
        return "listed"
    if isinstance(rule, ShipLookup):
        return f"{path(rule.hops)} lookup {rule.lookup}" if rule.hops else f"lookup {rule.lookup}"
    return f"sql at {rule.recipient}" if hasattr(rule, "recipient") else "sql"


_WRITTEN = """SELECT * FROM (VALUES
('owner_of_table', 'own', 'site HUB'), ('site_dir', 'own', 'site HUB'), ('org_unit', 'own', 'dictionary'), ('region', 'own', 'dictionary'), ('nation', 'own', 'dictionary'),
('part', 'own', 'dictionary'), ('benchmark', 'own', 'dictionary'), ('table_ship', 'own', 'column sender'), ('customer_ship', 'own', 'column sender'), ('supplier_ship', 'own', 'column sender'),
('customer', 'own', 'via org_unit yielding owner'), ('supplier', 'own', 'via org_unit yielding owner'), ('orders', 'own', 'via customer then org_unit yielding owner'),
('lineitem', 'own', 'via orders then customer then org_unit yielding owner'), ('events', 'own', 'via customer then org_unit yielding owner'), ('conversations', 'own', 'sql'), ('embeddings', 'own', 'sql'),
('owner_of_table', 'ship', 'all'), ('site_dir', 'ship', 'all'), ('org_unit', 'ship', 'all'), ('region', 'ship', 'all'), ('nation', 'ship', 'all'), ('part', 'ship', 'all'), ('benchmark', 'ship', 'all'),
('customer', 'ship', 'listed'), ('customer', 'ship', 'lookup customer_ship'), ('supplier', 'ship', 'listed'), ('supplier', 'ship', 'lookup supplier_ship'),
('orders', 'ship', 'via customer lookup customer_ship'), ('orders', 'ship', 'sql at HUB'), ('lineitem', 'ship', 'via orders then customer lookup customer_ship'), ('events', 'ship', 'via customer lookup customer_ship')
) AS t(tab, kind, detail)"""


@query("q_rules_parsed", _WRITTEN)
def rules_parsed(db: Database) -> DataFrame:
    """The regions scheme read from its text, its sites from a table, checked against the tables' columns and types."""
    text = REGIONS_TEXT.replace("sites 'AFRICA', 'AMERICA', 'ASIA', 'EUROPE', 'MIDDLE EAST'", "sites from region(r_name)")
    got = with_sites(parse(text), db)
    assert got.sites == REGIONS.sites
    got.check(columns_of(db, got))
    return rows(db, "tab string, kind string, detail string", [(t, "own", described(r)) for t, r in got.own.items()] + [(t, "ship", described(r)) for t, rs in got.ship.items() for r in rs])


#: (table, guard, rules of shipping, tables shipped through it), from the rule text.
_TABLES = """(VALUES ('benchmark', 'constant', 1, ''), ('conversations', 'expression', 0, ''), ('customer', 'path 1', 2, 'events,lineitem,orders'), ('customer_ship', 'column', 0, 'customer,events,lineitem,orders'),
('embeddings', 'expression', 0, ''), ('events', 'path 2', 1, ''), ('lineitem', 'path 3', 1, ''), ('nation', 'constant', 1, ''), ('orders', 'path 2', 2, 'lineitem'), ('org_unit', 'frozen', 1, ''),
('owner_of_table', 'frozen', 1, ''), ('part', 'constant', 1, ''), ('region', 'constant', 1, ''), ('site_dir', 'constant', 1, ''), ('supplier', 'path 1', 2, ''), ('supplier_ship', 'column', 0, 'supplier'),
('table_ship', 'column', 0, 'customer,supplier')) AS t(tab, guard_kind, ships, cascades_to)"""


@query("q_program_manifest", f"SELECT tab, artifact, CAST(n AS BIGINT) AS n FROM (SELECT tab, unnest(['guard', 'view', 'log', 'extraction branch', 'cascade']) AS artifact, unnest([3, 2, least(ships, 1), ships, CASE WHEN cascades_to = '' THEN 0 ELSE len(string_split(cascades_to, ',')) END]) AS n FROM {_TABLES}) WHERE n > 0")
def program_manifest(db: Database) -> DataFrame:
    """Numbers of the bodies that the compiler generates."""
    return rows(db, "tab string, artifact string, n long", compile_rules(REGIONS, columns_of(db, REGIONS)).manifest())


@query("q_routine_manifest", f"SELECT tab, op, guard_kind, ships > 0 AS logs, cascades_to FROM {_TABLES}, (SELECT unnest(['delete', 'insert', 'update']) AS op)")
def routine_manifest(db: Database) -> DataFrame:
    return rows(db, "tab string, op string, guard_kind string, logs boolean, cascades_to string", [(r.tab, r.op, r.guard, r.logs, ",".join(r.cascades)) for r in compile_rules(REGIONS).routines])


@query("q_guard_kinds", f"SELECT tab, CASE WHEN guard_kind = 'frozen' THEN 'reject' WHEN guard_kind = 'column' THEN 'compare' WHEN guard_kind LIKE 'path%' THEN 'join' ELSE guard_kind END AS guard FROM {_TABLES}")
def guard_kinds(db: Database) -> DataFrame:
    return rows(db, "tab string, guard string", [(t, changes.optimised_guard(REGIONS, t)) for t in REGIONS.own])


@query("q_guard_generated", "SELECT tab, op, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'customer' AS tab FROM c_own WHERE owner <> 'EUROPE' UNION ALL SELECT 'orders' FROM o_own WHERE owner <> 'EUROPE' UNION ALL SELECT 'org_unit' FROM org_unit), (SELECT unnest(['delete', 'insert', 'update', 'update']) AS op) GROUP BY 1, 2")
def guard_generated(db: Database) -> DataFrame:
    """The generated guards, run as SQL for EUROPE on whole tables as statements: images that they refuse."""
    out = []
    for tab, artifact, body in compile_rules(REGIONS).bodies():
        if artifact == "guard" and tab in ("customer", "orders", "org_unit"):
            op = {(True, False): "delete", (False, True): "insert", (True, True): "update"}["from deleted" in body, "from inserted" in body]
            out.append(evaluated(db, body, {"deleted": db[tab], "inserted": db[tab]}, {"site": "EUROPE"}).select(F.lit(tab).alias("tab"), F.lit(op).alias("op")).groupBy("tab", "op").agg(count()))
    return union(out)


_PREDICATES = """SELECT * FROM (VALUES
('table_ship', 'own', 0, 'table_ship.sender <=> :site'),
('org_unit', 'own', 0, 'exists (select 1 from owner_of_table d where d.tab = ''org_unit'' and d.owner = :site) and not exists (select 1 from owner_of_table d where d.tab = ''org_unit'' and d.owner <> :site)'),
('org_unit', 'ship', 1, 'true'),
('customer', 'own', 0, 'exists (select 1 from org_unit h0 where customer.c_nationkey = h0.unit and h0.owner = :site) and not exists (select 1 from org_unit h0 where customer.c_nationkey = h0.unit and h0.owner <> :site)'),
('customer', 'ship', 1, 'exists (select 1 from table_ship d where d.tab = ''customer'' and d.sender = :site and d.recipient = :recipient)'),
('customer', 'ship', 2, 'exists (select 1 from customer_ship x where customer.c_custkey = x.custkey and x.sender = :site and x.recipient = :recipient)'),
('orders', 'ship', 1, 'exists (select 1 from customer h0, customer_ship x where orders.o_custkey = h0.c_custkey and h0.c_custkey = x.custkey and x.sender = :site and x.recipient = :recipient)'),
('orders', 'ship', 2, '(o_totalprice >= 490000) and :recipient = ''HUB''')
) AS t(tab, kind, ordinal, sql)"""


@query("q_predicate_dictionary", _PREDICATES)
def predicate_dictionary(db: Database) -> DataFrame:
    """The stored predicates, text and all, of five rules of shipping and three of ownership."""
    return compile_rules(REGIONS).dictionary(db.spark).where("tab in ('table_ship', 'org_unit', 'customer') or (tab = 'orders' and kind = 'ship')")


@query("q_predicate_text_agrees", f"SELECT tab, owner AS site, CAST(n AS BIGINT) AS n FROM ({_SIZES})")
def predicate_text_agrees(db: Database) -> DataFrame:
    """The stored text of every rule of ownership, run as SQL for all sites."""
    out = []
    sites = db.spark.createDataFrame([(s,) for s in REGIONS.everyone()], "_site string")
    stored = {r["tab"]: r["sql"] for r in compile_rules(REGIONS).dictionary(db.spark).where("kind = 'own'").collect()}  # a row per rule
    for tab in _SIZED:
        body = f"select s._site as site from {tab} {tab} cross join _sites s where {stored[tab].replace(':site', 's._site')}"
        out.append(evaluated(db, body, {tab: db[tab], "_sites": sites}).groupBy(F.lit(tab).alias("tab"), "site").agg(count()))
    return union(out)


@query("q_own_entire_resolve", "SELECT unnest(['region', 'part']) AS tab, 'HUB' AS owner_compile, 'HUB' AS owner_install")
def own_entire_resolve(db: Database) -> DataFrame:
    """Owner of a table written into the rules when they are compiled, and looked up in the dictionary where the plan runs."""
    folded, out = fold(REGIONS, db), []
    for tab in ("region", "part"):
        installed = owner_of(db, REGIONS, tab).select("owner").distinct()
        out.append(installed.select(F.lit(tab).alias("tab"), F.lit(folded.own[tab].site).alias("owner_compile"), F.col("owner").alias("owner_install")))
    return union(out)


@query("q_owner_index_orders", "SELECT o_orderkey, owner FROM o_own")
def owner_index_orders(db: Database) -> DataFrame:
    """The owners of orders by a probe of the stored join index, in place of two joins."""
    index = stored_index(db, REGIONS, "orders", shared_folder(db.spark, "index"), 16)
    return probe_index(index, REGIONS, "orders", db["orders"], 16).select("o_orderkey", "owner")


_TRACE = """SELECT scheme, tab, depends_on, kind, hops, scheme = 'unit not shipped' AND depends_on = 'org_unit' AS crosses FROM (VALUES
('benchmark', 'owner_of_table', 'own', 1), ('nation', 'owner_of_table', 'own', 1), ('org_unit', 'owner_of_table', 'own', 1), ('part', 'owner_of_table', 'own', 1), ('region', 'owner_of_table', 'own', 1),
('customer', 'org_unit', 'own', 1), ('customer', 'table_ship', 'ship', 1), ('customer', 'customer_ship', 'ship', 1), ('supplier', 'org_unit', 'own', 1), ('supplier', 'table_ship', 'ship', 1), ('supplier', 'supplier_ship', 'ship', 1),
('orders', 'customer', 'own', 1), ('orders', 'org_unit', 'own', 2), ('orders', 'customer', 'ship', 1), ('orders', 'customer_ship', 'ship', 2),
('events', 'customer', 'own', 1), ('events', 'org_unit', 'own', 2), ('events', 'customer', 'ship', 1), ('events', 'customer_ship', 'ship', 2),
('lineitem', 'orders', 'own', 1), ('lineitem', 'customer', 'own', 2), ('lineitem', 'org_unit', 'own', 3), ('lineitem', 'orders', 'ship', 1), ('lineitem', 'customer', 'ship', 2), ('lineitem', 'customer_ship', 'ship', 3)
) AS t(tab, depends_on, kind, hops), (SELECT unnest(['regions', 'unit not shipped']) AS scheme)"""


@query("q_dependency_trace", _TRACE)
def dependency_trace(db: Database) -> DataFrame:
    """What decides each table, and whether a site would read another's rows for it: not in the regions scheme, but without copies of the units."""
    bare = replace(REGIONS, ship={t: r for t, r in REGIONS.ship.items() if t != "org_unit"})
    assert verify.settles(REGIONS) and not verify.settles(bare)
    return rows(db, "scheme string, tab string, depends_on string, kind string, hops int, crosses boolean", [(n, *e) for n, r in (("regions", REGIONS), ("unit not shipped", bare)) for e in verify.trace(r)])


@query("q_dictionary_frozen", "SELECT tab, op, CAST(n AS BIGINT) AS asked, CAST(CASE WHEN tab IN ('org_unit', 'owner_of_table') THEN 0 ELSE n END AS BIGINT) AS accepted FROM (SELECT 'org_unit' AS tab, count(*) AS n FROM org_unit UNION ALL SELECT 'owner_of_table', count(*) FROM owner_of_table UNION ALL SELECT 'customer_ship', count(*) FROM customer_ship UNION ALL SELECT 'part', count(*) FROM part), (SELECT unnest(['d', 'i']) AS op)")
def dictionary_frozen(db: Database) -> DataFrame:
    """Changes of whole tables, submitted by their owners: dictionaries of ownership take none, lookups of exports and other tables all."""
    out = []
    for tab in (*REGIONS.dictionaries(), "customer_ship", "part"):
        asked = changes.images(db[tab], db[tab]).withColumn("submitted_at", F.col("sender") if tab == "customer_ship" else F.lit("HUB"))
        out.append(changes.tag(REGIONS, tab, asked, db, db).groupBy(F.lit(tab).alias("tab"), F.col("_op").alias("op")).agg(count("asked"), F.count_if(~F.col("foreign")).alias("accepted")))
    return union(out)
