"""Rules, ownership, distribution and composition."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.dsl import parse
from siteshard.operators import verify
from siteshard.plans.compiler import compile_rules
from siteshard.plans.ownership import owned_by, owned_through_parent, owner_index, owner_of, table_owner
from siteshard.plans.shipping import local_rows, recipients_of
from siteshard.queries.base import LANGUAGE, REGIONS, SUPPLY, count, query, rows, values
from siteshard.rules import Hop, OwnEntire, OwnPath, ShipAll, ShipListed, ShipLookup, ShipSql
from siteshard.schemes import LINE_KEY, REGIONS_TEXT, Database


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


# Rules and compiler.

_PROGRAM = compile_rules(REGIONS)


# Ownership.


def per_owner(df: DataFrame, key: str) -> DataFrame:
    return df.groupBy("owner").agg(count(), F.sum(key).cast("long").alias("key_sum"))


def _own(name: str, rules, tab: str, key: str, oracle: str) -> None:
    query(name, f"SELECT owner, CAST(count(*) AS BIGINT) AS n, CAST(sum({key}) AS BIGINT) AS key_sum FROM ({oracle}) GROUP BY 1")(lambda db: per_owner(owner_of(db, rules, tab), key))


_SITE_OF = "['AFRICA', 'AMERICA', 'ASIA', 'EUROPE', 'MIDDLE EAST'][CAST({} % 5 AS INT) + 1]"
query("q_own_entire_literal", "SELECT owner, CAST(count(*) AS BIGINT) AS n FROM owner_of_table GROUP BY 1")(lambda db: owner_of(db, REGIONS, "owner_of_table").groupBy("owner").agg(count()))
_own("q_own_entire_dict", REGIONS, "part", "p_partkey", "SELECT 'HUB' AS owner, p_partkey FROM part")
_own("q_own_direct", LANGUAGE, "documents", "doc_id", "SELECT lang AS owner, doc_id FROM documents")
query("q_own_direct_ship", "SELECT sender AS owner, CAST(count(*) AS BIGINT) AS n FROM table_ship GROUP BY 1")(lambda db: owner_of(db, REGIONS, "table_ship").groupBy("owner").agg(count()))
_own("q_own_lookup_customer", REGIONS, "customer", "c_custkey", "SELECT * FROM c_own")
_own("q_own_lookup_supplier", REGIONS, "supplier", "s_suppkey", "SELECT * FROM s_own")
_own("q_own_transitive_orders", REGIONS, "orders", "o_orderkey", "SELECT * FROM o_own")
_own("q_own_transitive_events", REGIONS, "events", "event_id", "SELECT * FROM e_own")
_own("q_own_transitive_lineitem", REGIONS, "lineitem", "l_orderkey", "SELECT * FROM l_own")
_own("q_own_lookup_labels", LANGUAGE, "labels", "doc_id", "SELECT lang AS owner, labels.doc_id FROM labels LEFT JOIN documents USING (doc_id)")
_own("q_own_supply_lineitem", SUPPLY, "lineitem", "l_orderkey", "SELECT owner, l_orderkey FROM lineitem LEFT JOIN s_own ON l_suppkey = s_suppkey")
_own("q_own_sql_pages", LANGUAGE, "pages", "page_id", "SELECT regexp_extract(url, '^[a-z]+://[^/?#]+/([a-z]+)/', 1) AS owner, page_id FROM pages")
_own("q_own_sql_conversations", REGIONS, "conversations", "conv_id", f"SELECT {_SITE_OF.format('conv_id')} AS owner, conv_id FROM conversations")
_own("q_own_sql_embeddings", REGIONS, "embeddings", "vec_id", f"SELECT {_SITE_OF.format('label')} AS owner, vec_id FROM embeddings")


@query("q_own_composite_key", "SELECT owner, CAST(count(*) AS BIGINT) AS n, CAST(sum(l_orderkey) AS BIGINT) AS key_sum FROM (SELECT DISTINCT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_shipdate, owner FROM l_own) GROUP BY 1")
def own_composite_key(db: Database) -> DataFrame:
    """Notes on line items, owned through their six-column reference and then the line item's own path."""
    notes = db["lineitem"].select(*LINE_KEY).distinct().withColumnsRenamed({c: f"note_{c}" for c in LINE_KEY})
    rest = REGIONS.own["lineitem"]
    own = {**REGIONS.own, "notes": OwnPath((Hop("lineitem", tuple((f"note_{c}", c) for c in LINE_KEY)), *rest.hops), "owner")}
    own_rules = type(REGIONS)("notes", REGIONS.sites, "HUB", REGIONS.keys, own)
    keyed = db.put(notes=notes, lineitem=db["lineitem"].dropDuplicates(list(LINE_KEY)))
    return per_owner(owner_of(keyed, own_rules, "notes"), "note_l_orderkey")


def agree(tab: str, left: DataFrame, right: DataFrame, key: list[str]) -> DataFrame:
    return verify.differing(left.withColumn("tab", F.lit(tab)), right.withColumn("tab", F.lit(tab)), ["tab"], [*key, "owner"])


_AGREE = "SELECT tab, CAST(n AS BIGINT) AS n_left, CAST(n AS BIGINT) AS n_right, CAST(0 AS BIGINT) AS n_diff FROM ({})"
_COUNTS = "SELECT 'customer' AS tab, count(*) AS n FROM customer UNION ALL SELECT 'orders', count(*) FROM orders UNION ALL SELECT 'events', count(*) FROM events UNION ALL SELECT 'supplier', count(*) FROM supplier"


@query("q_own_forms_agree", _AGREE.format(_COUNTS))
def own_forms_agree(db: Database) -> DataFrame:
    """Set form against the union of the site forms."""
    parts = []
    for tab in ("customer", "orders", "events", "supplier"):
        sites = union([owned_by(db, REGIONS, tab, s).withColumn("owner", F.lit(s)) for s in REGIONS.sites])
        parts.append(agree(tab, owner_of(db, REGIONS, tab), sites, list(REGIONS.keys[tab])))
    return union(parts)


@query("q_own_inductive_agrees", _AGREE.format("SELECT 'orders' AS tab, count(*) AS n FROM orders UNION ALL SELECT 'lineitem', count(*) FROM lineitem"))
def own_inductive_agrees(db: Database) -> DataFrame:
    return union([agree(t, owner_of(db, REGIONS, t), owned_through_parent(db, REGIONS, t), list(REGIONS.keys[t])) for t in ("orders", "lineitem")])


_SIZES = """SELECT 'customer' AS tab, owner, count(*) AS n FROM c_own GROUP BY 2 UNION ALL SELECT 'supplier', owner, count(*) FROM s_own GROUP BY 2
UNION ALL SELECT 'orders', owner, count(*) FROM o_own GROUP BY 2 UNION ALL SELECT 'lineitem', owner, count(*) FROM l_own GROUP BY 2
UNION ALL SELECT 'events', owner, count(*) FROM e_own GROUP BY 2 UNION ALL SELECT 'part', 'HUB', count(*) FROM part UNION ALL SELECT 'org_unit', 'HUB', count(*) FROM org_unit"""
_SIZED = ["customer", "supplier", "orders", "lineitem", "events", "part", "org_unit"]


@query("q_fragment_sizes", f"SELECT tab, owner, CAST(n AS BIGINT) AS n FROM ({_SIZES})")
def fragment_sizes(db: Database) -> DataFrame:
    return union([owner_of(db, REGIONS, t).select("owner").groupBy(F.lit(t).alias("tab"), "owner").agg(count()) for t in _SIZED])


@query("q_db_fragment_sizes", f"SELECT owner AS site, CAST(sum(n) AS BIGINT) AS n FROM ({_SIZES}) GROUP BY 1")
def db_fragment_sizes(db: Database) -> DataFrame:
    return fragment_sizes(db).groupBy(F.col("owner").alias("site")).agg(F.sum("n").cast("long").alias("n"))


def _views(db: Database) -> None:
    local = local_rows(db, REGIONS, "customer").where("site = 'EUROPE'").drop("site")
    _PROGRAM.install_views(db.spark, {"customer": local}, "EUROPE")


@query("q_view_mine", "SELECT c_custkey, c_nationkey FROM c_own WHERE owner = 'EUROPE'")
def view_mine(db: Database) -> DataFrame:
    _views(db)
    return db.spark.table("customer_mine").select("c_custkey", "c_nationkey")


@query("q_view_not_mine", "SELECT c_custkey, c_nationkey FROM customer JOIN customer_ship ON c_custkey = custkey WHERE recipient = 'EUROPE'")
def view_not_mine(db: Database) -> DataFrame:
    _views(db)
    return db.spark.table("customer_not_mine").select("c_custkey", "c_nationkey")


# Distribution.


def per_pair(df: DataFrame, key: str) -> DataFrame:
    return df.groupBy(F.col("owner").alias("sender"), "recipient").agg(count(), F.sum(key).cast("long").alias("key_sum"))


def _ship(name: str, rules, tab: str, key: str, kinds: tuple, oracle: str) -> None:
    text = f"SELECT sender, recipient, CAST(count(*) AS BIGINT) AS n, CAST(sum({key}) AS BIGINT) AS key_sum FROM ({oracle}) GROUP BY 1, 2"
    query(name, text)(lambda db: per_pair(recipients_of(db, rules, tab, which=[r for r in rules.ship[tab] if isinstance(r, kinds)]), key))


_ship("q_ship_all_nation", REGIONS, "nation", "n_nationkey", (ShipAll,), "SELECT 'HUB' AS sender, site AS recipient, n_nationkey FROM nation, site_dir WHERE site <> 'HUB'")
_ship("q_ship_all_part", REGIONS, "part", "p_partkey", (ShipAll,), "SELECT 'HUB' AS sender, site AS recipient, p_partkey FROM part, site_dir WHERE site <> 'HUB'")
_ship("q_ship_listed_customer", REGIONS, "customer", "c_custkey", (ShipListed,), "SELECT owner AS sender, 'HUB' AS recipient, c_custkey FROM c_own")
_ship("q_ship_listed_supplier", REGIONS, "supplier", "s_suppkey", (ShipListed,), "SELECT owner AS sender, 'HUB' AS recipient, s_suppkey FROM s_own")
query("q_ship_lookup_customer", "SELECT sender, recipient, CAST(count(*) AS BIGINT) AS n, CAST(sum(custkey) AS BIGINT) AS key_sum FROM customer_ship GROUP BY 1, 2")(lambda db: per_pair(recipients_of(db, REGIONS, "customer", which=REGIONS.ship["customer"][1:]), "c_custkey"))
query("q_ship_lookup_supplier", "SELECT sender, recipient, CAST(count(*) AS BIGINT) AS n, CAST(sum(suppkey) AS BIGINT) AS key_sum FROM supplier_ship GROUP BY 1, 2")(lambda db: per_pair(recipients_of(db, REGIONS, "supplier", which=REGIONS.ship["supplier"][1:]), "s_suppkey"))
_ship("q_ship_path_orders", REGIONS, "orders", "o_orderkey", (ShipLookup,), "SELECT o_orderkey, sender, recipient FROM o_own JOIN customer_ship ON o_custkey = custkey AND owner = sender")
_ship("q_ship_path_lineitem", REGIONS, "lineitem", "l_orderkey", (ShipLookup,), "SELECT owner AS sender, recipient, l_orderkey FROM l_rec")
_ship("q_ship_path_events", REGIONS, "events", "event_id", (ShipLookup,), "SELECT owner AS sender, recipient, event_id FROM e_rec")
_ship("q_ship_sql_orders", REGIONS, "orders", "o_orderkey", (ShipSql,), "SELECT owner AS sender, 'HUB' AS recipient, o_orderkey FROM o_own WHERE o_totalprice >= 490000")
_ship("q_ship_sql_documents", LANGUAGE, "documents", "doc_id", (ShipSql,), "SELECT lang AS sender, 'en' AS recipient, doc_id FROM documents WHERE n_chars >= 5000 AND lang <> 'en'")
query("q_ship_union_customer", "SELECT sender, recipient, CAST(count(*) AS BIGINT) AS n, CAST(sum(custkey) AS BIGINT) AS key_sum FROM c_rec GROUP BY 1, 2")(lambda db: per_pair(recipients_of(db, REGIONS, "customer"), "c_custkey"))


@query("q_ship_sql_is_safe", "SELECT CAST(0 AS BIGINT) AS n_foreign")
def ship_sql_is_safe(db: Database) -> DataFrame:
    sent = recipients_of(db, REGIONS, "orders", which=[ShipSql("true", "HUB")]).select("o_orderkey", F.col("owner").alias("sender"))
    truth = owner_of(db, REGIONS, "orders").select("o_orderkey", "owner")
    return sent.join(truth, "o_orderkey").where("not (sender <=> owner)").agg(count("n_foreign"))


@query("q_ship_sql_supply", "SELECT owner AS sender, recipient, CAST(count(*) AS BIGINT) AS n FROM (SELECT owner, l_suppkey FROM lineitem JOIN s_own ON l_suppkey = s_suppkey) JOIN supplier_ship ON l_suppkey = suppkey AND owner = sender GROUP BY 1, 2")
def ship_supply(db: Database) -> DataFrame:
    return recipients_of(db, SUPPLY, "lineitem").groupBy(F.col("owner").alias("sender"), "recipient").agg(count())


_MATRIX = """SELECT 'customer' AS tab, sender, recipient, count(*) AS n FROM c_rec GROUP BY 2, 3 UNION ALL SELECT 'supplier', sender, recipient, count(*) FROM s_rec GROUP BY 2, 3
UNION ALL SELECT 'orders', sender, recipient, count(*) FROM o_rec GROUP BY 2, 3 UNION ALL SELECT 'lineitem', owner, recipient, count(*) FROM l_rec GROUP BY 2, 3
UNION ALL SELECT 'events', owner, recipient, count(*) FROM e_rec GROUP BY 2, 3
UNION ALL SELECT 'part', 'HUB', site, count(*) FROM part, site_dir WHERE site <> 'HUB' GROUP BY 3 UNION ALL SELECT 'org_unit', 'HUB', site, count(*) FROM org_unit, site_dir WHERE site <> 'HUB' GROUP BY 3"""


@query("q_ship_matrix", f"SELECT tab, sender, recipient, CAST(n AS BIGINT) AS n FROM ({_MATRIX})")
def ship_matrix(db: Database) -> DataFrame:
    return union([recipients_of(db, REGIONS, t).groupBy(F.lit(t).alias("tab"), F.col("owner").alias("sender"), "recipient").agg(count()) for t in _SIZED])


# Composition.

_LOCAL = f"""SELECT site, tab, CAST(sum(o) AS BIGINT) AS owned, CAST(sum(i) AS BIGINT) AS imported FROM (
SELECT owner AS site, tab, n AS o, 0 AS i FROM ({_SIZES}) UNION ALL SELECT recipient, tab, 0, n FROM ({_MATRIX})) GROUP BY 1, 2"""


@query("q_local_db_sizes", _LOCAL)
def local_db_sizes(db: Database) -> DataFrame:
    """Boot-strap: rows that each site owns and imports, per table. The flagship query."""
    mine = lambda c: F.count_if(c).cast("long")
    return union([local_rows(db, REGIONS, t).select("site", "owner").groupBy("site", F.lit(t).alias("tab")).agg(mine(F.col("site") == F.col("owner")).alias("owned"), mine(F.col("site") != F.col("owner")).alias("imported")) for t in _SIZED])


@query("q_local_db_site", "SELECT o_orderkey, owner FROM o_own WHERE owner = 'EUROPE' UNION ALL SELECT o_orderkey, sender FROM o_rec WHERE recipient = 'EUROPE'")
def local_db_site(db: Database) -> DataFrame:
    return local_rows(db, REGIONS, "orders").where("site = 'EUROPE'").select("o_orderkey", "owner")


@query("q_local_db_language", "SELECT site, tab, CAST(count(*) AS BIGINT) AS n FROM (SELECT lang AS site, 'documents' AS tab FROM documents UNION ALL SELECT 'en', 'documents' FROM documents WHERE n_chars >= 5000 AND lang <> 'en' UNION ALL SELECT lang, 'labels' FROM labels JOIN documents USING (doc_id) UNION ALL SELECT x, 'benchmark' FROM benchmark, (SELECT unnest(['en', 'de', 'fr', 'es']) AS x)) GROUP BY 1, 2")
def local_db_language(db: Database) -> DataFrame:
    return union([local_rows(db, LANGUAGE, t).groupBy("site", F.lit(t).alias("tab")).agg(count()) for t in ("documents", "labels", "benchmark")])


@query("q_lookup_policy_compare", "SELECT policy, sender, recipient, CAST(count(*) AS BIGINT) AS n, CASE policy WHEN 'entire' THEN 'HUB' ELSE sender END AS decided_by FROM customer_ship, (SELECT unnest(['entire', 'direct']) AS policy) GROUP BY 1, 2, 3, 5")
def lookup_policy_compare(db: Database) -> DataFrame:
    """The lookup of exports owned by the centre or by each sender: the same exports, other owners of the decision."""
    parts = []
    for policy, own in (("entire", OwnEntire("HUB")), ("direct", REGIONS.own["customer_ship"])):
        rules = type(REGIONS)(policy, REGIONS.sites, "HUB", REGIONS.keys, {**REGIONS.own, "customer_ship": own}, REGIONS.ship)
        lookup = owner_of(db, rules, "customer_ship").select("custkey", "sender", "recipient", F.col("owner").alias("decided_by"))
        sent = recipients_of(db, rules, "customer", which=rules.ship["customer"][1:]).select("c_custkey", F.col("owner").alias("s"), F.col("recipient").alias("r"))
        both = sent.join(lookup, (F.col("c_custkey") == F.col("custkey")) & (F.col("s") == F.col("sender")) & (F.col("r") == F.col("recipient")))
        parts.append(both.groupBy(F.lit(policy).alias("policy"), "sender", "recipient", "decided_by").agg(count()))
    return union(parts)
