"""Checks of a rule set: unique owner, locality, fixed point, dependencies, convergence."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.plans.ownership import claims_of, owner_of
from siteshard.plans.shipping import local_rows, own_columns, recipients_of
from siteshard.rules import OwnDirect, OwnPath, RuleSet, ShipAll, order
from siteshard.schemes import Database


def partition_check(db: Database, rules: RuleSet, tab: str) -> DataFrame:
    """(tab, n, unowned, multi) of a table: rows, rows that not exactly one site owns, rows that several sites claim along the whole path."""
    own = rules.own[tab]
    found = owner_of(db, rules, tab)
    marked = found.withColumn("several", F.lit(False))
    if isinstance(own, OwnPath):
        claims = claims_of(db, own.hops, own.column).withColumn("several", F.col("a") != F.col("b"))
        marked = found.join(claims, [F.col(a) == F.col(f"_k{i}") for i, (a, _) in enumerate(own.hops[0].pairs)], "left")
    return marked.agg(F.count("*").alias("n"), F.count_if(F.col("owner").isNull()).alias("unowned"), F.count_if("several").alias("multi")).select(F.lit(tab).alias("tab"), "n", "unowned", "multi")


def differing(left: DataFrame, right: DataFrame, by: list[str], key: list[str]) -> DataFrame:
    """Rows of left and right per group, and keys that are on one side only: (by.., n_left, n_right, n_diff). One shuffle."""
    marked = left.select(*by, *key).withColumn("_s", F.lit(1)).unionByName(right.select(*by, *key).withColumn("_s", F.lit(2)))
    sides = marked.groupBy(*by, *key).agg(F.count_if(F.col("_s") == 1).alias("l"), F.count_if(F.col("_s") == 2).alias("r"))
    return sides.groupBy(*by).agg(F.sum("l").alias("n_left"), F.sum("r").alias("n_right"), F.sum(F.abs(F.col("l") - F.col("r"))).alias("n_diff"))


def _needed(rules: RuleSet, tabs: list[str]) -> list[str]:
    """tabs and all that decides them."""
    out, open_ = [], list(tabs)
    while open_:
        tab = open_.pop()
        if tab not in out:
            out.append(tab)
            open_ += [o for o, _, _ in rules.reads(tab) if o in rules.own]
    return out


def _at_sites(db: Database, rules: RuleSet, tabs: list[str], owned_only: bool, with_dictionaries: bool) -> dict[str, Database]:
    """The database of each site: what it owns, and what it imports or only the dictionaries."""
    out = {}
    places = {t: local_rows(db, rules, t) for t in _needed(rules, tabs)}
    read = set(rules.dictionaries())
    for site in [*rules.sites, *([rules.hub] if rules.hub else [])]:
        tables = {}
        for tab, df in places.items():
            here = df.where(F.col("site") == site)
            if owned_only and not (with_dictionaries and tab in read):
                here = here.where(F.col("owner") == site)
            tables[tab] = here.select(*own_columns(db[tab]))
        out[site] = Database(db.spark, db.sf_dir, tables)
    return out


def locality(db: Database, rules: RuleSet, tabs: list[str], owned_only: bool = False, with_dictionaries: bool = True, ship: bool = False) -> DataFrame:
    """Fragments by the central database against those each site finds in its own: (tab, site[, recipient], n_left, n_right, n_diff)."""
    out = None
    sites = _at_sites(db, rules, tabs, owned_only, with_dictionaries)
    by = ["site", "recipient"] if ship else ["site"]
    for tab in tabs:
        key = list(rules.keys[tab])
        fragment = (lambda d, t=tab: recipients_of(d, rules, t)) if ship else (lambda d, t=tab: owner_of(d, rules, t))
        left = fragment(db).where("owner is not null").withColumn("site", F.col("owner"))
        right = None
        for site, local in sites.items():
            own = fragment(local).where(F.col("owner") == site).withColumn("site", F.lit(site))
            right = own if right is None else right.unionByName(own)
        one = differing(left, right, by, key).withColumn("tab", F.lit(tab))
        out = one if out is None else out.unionByName(one)
    return out


def trace(rules: RuleSet) -> list[tuple[str, str, str, int, bool]]:
    """(table, table it depends on, kind, hops, crosses): crosses if the decision at the owner of a row may read rows of another site.

    It may, unless the table read is shipped whole to all, or its rows have the owner of the row that reads them: the table read
    is the next on the path of ownership, or holds the sender that is compared.
    """
    out = []
    whole = {t for t in rules.own if any(isinstance(r, ShipAll) for r in rules.ship.get(t, []))}
    for tab in sorted(rules.own):
        seen: dict[tuple[str, str], int] = {}
        for other, kind, hops in rules.reads(tab):
            seen.setdefault((other, kind), hops)
        alike = _alike(rules, tab)
        for (other, kind), hops in sorted(seen.items()):
            sender = isinstance(rules.own[other], OwnDirect) and rules.own[other].column == "sender"
            out.append((tab, other, kind, hops, not (other in whole or other in alike or sender)))
    return out


def _alike(rules: RuleSet, tab: str) -> set[str]:
    """Tables on the path of a table whose rows have the owner of the rows that lead to them: their own rule is the rest of the path."""
    own = rules.own[tab]
    out = set()
    for n, hop in enumerate(own.hops if isinstance(own, OwnPath) else (), 1):
        rule, rest = rules.own[hop.table], own.hops[n:]
        if rest and isinstance(rule, OwnPath) and rule.hops == rest and rule.column == own.column or not rest and isinstance(rule, OwnDirect) and rule.column == own.column:
            out.add(hop.table)
    return out


def reads_imports(rules: RuleSet, tab: str, other: str) -> bool:
    """Whether a site decides about its rows of tab by rows of other that it may have imported: those are of other owners than the row."""
    own = rules.own[other]
    return other not in _alike(rules, tab) and not (isinstance(own, OwnDirect) and own.column == "sender")


def settles(rules: RuleSet) -> bool:
    """Static convergence: no table that a site imports decides, at that site, what it owns or exports, but tables shipped whole by a site that
    nothing of others decides; then an import starts no further export, or, for such tables, one more round for each."""
    order(rules)
    return not any(crosses for _, _, _, _, crosses in trace(rules))
