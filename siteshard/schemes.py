"""The three rule sets on the given tables, and the dictionaries they derive."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from siteshard.dsl import parse
from siteshard.rules import RuleSet

REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
HUB = "HUB"
MOST_SITES = 10_000
LINE_KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_shipdate")
KEYS = {
    "region": ("r_regionkey",), "nation": ("n_nationkey",), "customer": ("c_custkey",), "supplier": ("s_suppkey",), "part": ("p_partkey",),
    "orders": ("o_orderkey",), "lineitem": LINE_KEY, "events": ("event_id",), "documents": ("doc_id",), "labels": ("doc_id",),
    "pages": ("page_id",), "conversations": ("conv_id", "turn"), "embeddings": ("vec_id",), "benchmark": ("item_id",),
    "site_dir": ("site",), "owner_of_table": ("tab",), "org_unit": ("unit",), "table_ship": ("tab", "sender", "recipient"),
    "customer_ship": ("custkey", "sender", "recipient"), "supplier_ship": ("suppkey", "sender", "recipient"),
}

_SITES = "sites " + ", ".join(f"'{r}'" for r in REGIONS) + " hub 'HUB';"
_UNIT = "then org_unit on (c_nationkey = unit) yielding owner"
_REGION_OF = "element_at(array('AFRICA', 'AMERICA', 'ASIA', 'EUROPE', 'MIDDLE EAST'), cast(pmod({}, 5) as int) + 1)"
REGIONS_TEXT = f"""
scheme regions; {_SITES}
own owner_of_table by site 'HUB';  ship owner_of_table to all;
own site_dir by site 'HUB';        ship site_dir to all;
own org_unit by dictionary;        ship org_unit to all;
own region by dictionary;          ship region to all;
own nation by dictionary;          ship nation to all;
own part by dictionary;            ship part to all;
own benchmark by dictionary;       ship benchmark to all;
own table_ship by column sender;
own customer_ship by column sender;
own supplier_ship by column sender;
own customer by via org_unit on (c_nationkey = unit) yielding owner;
ship customer to listed;
ship customer to lookup customer_ship on (c_custkey = custkey);
own supplier by via org_unit on (s_nationkey = unit) yielding owner;
ship supplier to listed;
ship supplier to lookup supplier_ship on (s_suppkey = suppkey);
own orders by via customer on (o_custkey = c_custkey) {_UNIT};
ship orders to via customer on (o_custkey = c_custkey) lookup customer_ship on (c_custkey = custkey);
ship orders to sql 'o_totalprice >= 490000' at 'HUB';
own lineitem by via orders on (l_orderkey = o_orderkey) then customer on (o_custkey = c_custkey) {_UNIT};
ship lineitem to via orders on (l_orderkey = o_orderkey) then customer on (o_custkey = c_custkey) lookup customer_ship on (c_custkey = custkey);
own events by via customer on (user_id = c_custkey) {_UNIT};
ship events to via customer on (user_id = c_custkey) lookup customer_ship on (c_custkey = custkey);
own conversations by sql '{_REGION_OF.format("conv_id").replace("'", "''")}';
own embeddings by sql '{_REGION_OF.format("label").replace("'", "''")}';
"""
LANGUAGE_TEXT = """
scheme language; sites 'en', 'de', 'fr', 'es';
own documents by column lang;
ship documents to sql 'n_chars >= 5000' at 'en';
own labels by via documents on (doc_id = doc_id) yielding lang;
own pages by sql 'regexp_extract(url, ''^[a-z]+://[^/?#]+/([a-z]+)/'', 1)';
own benchmark by site 'en';
ship benchmark to all;
"""
SUPPLY_TEXT = f"""
scheme supply; {_SITES}
own owner_of_table by site 'HUB';
own org_unit by dictionary;        ship org_unit to all;
own table_ship by column sender;
own supplier_ship by column sender;
own supplier by via org_unit on (s_nationkey = unit) yielding owner;
ship supplier to listed;
own lineitem by via supplier on (l_suppkey = s_suppkey) then org_unit on (s_nationkey = unit) yielding owner;
ship lineitem to via supplier on (l_suppkey = s_suppkey) lookup supplier_ship on (s_suppkey = suppkey);
"""


def scheme(name: str) -> RuleSet:
    rules = parse({"regions": REGIONS_TEXT, "language": LANGUAGE_TEXT, "supply": SUPPLY_TEXT}[name])
    rules.keys = {t: KEYS[t] for t in rules.own}
    return rules


def with_sites(rules: RuleSet, db: Database) -> RuleSet:
    """The rules with the sites that their table lists, read once when a plan is made; a few names by their nature."""
    if rules.sites_from is None:
        return rules
    table, column = rules.sites_from
    rows = db[table].select(F.col(column).alias("site")).where("site is not null").distinct().limit(MOST_SITES + 1).collect()
    if len(rows) > MOST_SITES:
        raise ValueError(f"{table}.{column} lists more than {MOST_SITES} sites")
    return replace(rules, sites=tuple(sorted(r["site"] for r in rows if r["site"] != rules.hub)))


class Database:
    """Tables by name, read or derived when first asked for. put() gives a copy with one table replaced."""

    def __init__(self, spark: SparkSession, sf_dir: str, own: dict[str, DataFrame] | None = None) -> None:
        self.spark, self.sf_dir, self.tables = spark, sf_dir, dict(own or {})

    def __getitem__(self, name: str) -> DataFrame:
        if name not in self.tables:
            self.tables[name] = _DERIVED[name](self) if name in _DERIVED else self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")
        return self.tables[name]

    def known(self) -> set[str]:
        """Names that can be asked for, as far as they are known beforehand."""
        return {*self.tables, *_DERIVED, *KEYS}

    def put(self, **tables: DataFrame) -> Database:
        return Database(self.spark, self.sf_dir, {**{k: v for k, v in self.tables.items() if k not in _DERIVED or k in tables}, **tables})


def _listed(db: Database) -> DataFrame:
    tabs = F.explode(F.array(F.lit("customer"), F.lit("supplier")))
    return db["region"].select(tabs.alias("tab"), F.col("r_name").alias("sender"), F.lit(HUB).alias("recipient"))


def _crossing(db: Database) -> DataFrame:
    """Customer and supplier of returned line items of full quantity that cross a border: custkey, c_owner, suppkey, s_owner."""
    unit = db["org_unit"]
    lines = db["lineitem"].where("l_quantity >= 50 and l_returnflag = 'R'").select("l_orderkey", "l_suppkey")
    buyer = db["customer"].join(unit.select("unit", F.col("owner").alias("c_owner")), F.col("c_nationkey") == F.col("unit")).select("c_custkey", "c_owner")
    seller = db["supplier"].join(unit.select("unit", F.col("owner").alias("s_owner")), F.col("s_nationkey") == F.col("unit")).select("s_suppkey", "s_owner")
    orders = db["orders"].select("o_orderkey", "o_custkey")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(buyer, F.col("o_custkey") == F.col("c_custkey")).join(seller, F.col("l_suppkey") == F.col("s_suppkey")).where("c_owner <> s_owner")


_DERIVED: dict[str, Callable[[Database], DataFrame]] = {
    "site_dir": lambda db: db["region"].select(F.col("r_name").alias("site"), F.lit("region").alias("kind")).unionByName(db.spark.sql("select 'HUB' as site, 'hub' as kind")),
    "owner_of_table": lambda db: db.spark.sql("select explode(array('org_unit', 'region', 'nation', 'part', 'benchmark', 'site_dir')) as tab, 'HUB' as owner"),
    "org_unit": lambda db: db["nation"].join(db["region"], F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias("unit"), F.col("r_name").alias("owner"), F.col("n_name").alias("name")),
    "table_ship": _listed,
    "customer_ship": lambda db: _crossing(db).select(F.col("c_custkey").alias("custkey"), F.col("c_owner").alias("sender"), F.col("s_owner").alias("recipient")).distinct(),
    "supplier_ship": lambda db: _crossing(db).select(F.col("s_suppkey").alias("suppkey"), F.col("s_owner").alias("sender"), F.col("c_owner").alias("recipient")).distinct(),
}
