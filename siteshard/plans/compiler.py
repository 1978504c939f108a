"""Rules compiled to a program: guards, log capture, extraction branches, views, cascades and stored predicates."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from siteshard.plans import ownership, shipping
from siteshard.rules import OwnDirect, OwnEntire, OwnPath, RuleSet, ShipListed, ShipLookup
from siteshard.schemes import Database

OPS = ("delete", "insert", "update")


@dataclass(frozen=True)
class Routine:
    """One body per table and operation: guard, log and cascades of all rules that touch the table."""

    tab: str
    op: str
    guard: str
    logs: bool
    cascades: tuple[str, ...]


@dataclass
class Program:
    rules: RuleSet
    routines: list[Routine]
    predicates: list[tuple[str, str, int, str]]

    def manifest(self) -> list[tuple[str, str, int]]:
        """(table, artifact, number) of what was generated."""
        return sorted((t, a, n) for (t, a), n in Counter((t, a) for t, a, _ in self.bodies()).items())

    def bodies(self) -> list[tuple[str, str, str]]:
        """(table, artifact, SQL) of everything generated: a guard for each operation, two views, a capture of the log, an extraction branch for
        each rule, and a cascade for each table that is shipped through this one. deleted and inserted are a statement's images."""
        out = []
        text = {(t, kind, n): sql for t, kind, n, sql in self.predicates}
        for tab in sorted(self.rules.own):
            own = text[tab, "own", 0]
            out += [(tab, "guard", guard_sql(self.rules, tab, op, own)) for op in OPS]
            out += [(tab, "view", f"select * from {tab} where {'' if mine else 'not '}coalesce({own}, false)") for mine in (True, False)]
            shipped = self.rules.ship.get(tab, [])
            if shipped:
                out.append((tab, "log", "select *, 'd' as _op from deleted union all select *, 'i' as _op from inserted"))
            out += [(tab, "extraction branch", f"select * from log_{tab} {tab} where ({text[tab, 'ship', n]})") for n in range(1, len(shipped) + 1)]
            out += [(tab, "cascade", cascade_sql(self.rules, tab, child)) for child in dependants(self.rules, tab)]
        return out

    def dictionary(self, spark: SparkSession) -> DataFrame:
        """The stored predicates: (tab, kind, ordinal, sql); a row per rule, read by the propagation application."""
        return spark.createDataFrame(self.predicates, "tab string, kind string, ordinal int, sql string")

    def install_views(self, spark: SparkSession, tables: dict[str, DataFrame], site: str) -> None:
        """Temporary views <table>_mine and <table>_not_mine over tables with an owner column; the column is not shown."""
        for tab, df in tables.items():
            columns = [c for c in df.columns if c != "owner"]
            mine = df["owner"].eqNullSafe(site)
            df.where(mine).select(*columns).createOrReplaceTempView(f"{tab}_mine")
            df.where(~mine).select(*columns).createOrReplaceTempView(f"{tab}_not_mine")


def columns_of(db: Database, rules: RuleSet) -> dict[str, dict[str, str]]:
    """{table: {column: type}} of the tables that rules own; schemas only, no rows are read."""
    return {t: dict(db[t].dtypes) for t in rules.own}


def fold(rules: RuleSet, db: Database) -> RuleSet:
    """The rules with owners that the dictionary names written into them: resolution when rules are compiled, not where plans run.

    One read of a table of a row per table. Rules whose table the dictionary lists not exactly once stay as they are.
    """
    named: dict[str, set[str]] = {}
    for row in db["owner_of_table"].where(F.col("tab").isin([t for t, r in rules.own.items() if isinstance(r, OwnEntire)])).select("tab", "owner").distinct().limit(2 * len(rules.own) + 1).collect():
        named.setdefault(row["tab"], set()).add(row["owner"])
    own = {t: OwnEntire(next(iter(named[t]))) if isinstance(r, OwnEntire) and r.site is None and len(named.get(t, ())) == 1 else r for t, r in rules.own.items()}
    return replace(rules, own=own)


def dependants(rules: RuleSet, tab: str) -> list[str]:
    """Shipped tables whose rows must be logged when a row of tab changes: they ship through it."""
    return sorted({t for t in rules.ship for other, kind, _ in rules.reads(t) if other == tab and kind == "ship"})


def guard_kind(rules: RuleSet, tab: str) -> str:
    own = rules.own[tab]
    if tab in rules.dictionaries():
        return "frozen"
    if isinstance(own, OwnEntire):
        return "constant"
    if isinstance(own, OwnDirect):
        return "column"
    return f"path {len(own.hops)}" if isinstance(own, OwnPath) else "expression"


def guard_sql(rules: RuleSet, tab: str, op: str, own: str) -> str:
    """The foreign images of a statement, as SQL over deleted and inserted with :site; nothing is read where the rule says no or yes at once."""
    sides = {"delete": ["deleted"], "insert": ["inserted"], "update": ["deleted", "inserted"]}[op]
    if tab in rules.dictionaries():
        return " union all ".join(f"select * from {side}" for side in sides)
    return " union all ".join(f"select * from {side} {tab} where not coalesce({own}, false)" for side in sides)


def cascade_sql(rules: RuleSet, tab: str, child: str) -> str:
    """The rows of child that rows of deleted or inserted of tab reach back to, by any rule of child that reads tab."""
    parts = []
    for rule in rules.ship.get(child, []):
        if isinstance(rule, ShipListed) and tab == "table_ship":
            parts.append(f"select {child}.* from {child} where exists (select 1 from changed d where d.tab = '{rule.tab}')")
        if not isinstance(rule, ShipLookup):
            continue
        steps = [*[(h.table, h.pairs) for h in rule.hops], (rule.lookup, rule.pairs)]
        if tab not in [t for t, _ in steps]:
            continue
        at = [t for t, _ in steps].index(tab)
        names = [child, *[f"h{n}" for n in range(at)], "x"]
        tables = [*[f"{t} h{n}" for n, (t, _) in enumerate(steps[:at])], "changed x"]
        where = " and ".join(f"{names[n]}.{a} = {names[n + 1]}.{b}" for n in range(at + 1) for a, b in steps[n][1])
        parts.append(f"select {child}.* from {child} where exists (select 1 from {', '.join(tables)} where {where})")
    return " union ".join(parts)


def compile_rules(rules: RuleSet, columns: dict[str, dict[str, str]] | None = None) -> Program:
    """columns: {table: {column: type}} to check names and types against; see columns_of."""
    rules.check(columns)
    routines = [Routine(t, op, guard_kind(rules, t), bool(rules.ship.get(t)), tuple(dependants(rules, t))) for t in sorted(rules.own) for op in OPS]
    predicates = []
    for tab in sorted(rules.own):
        predicates.append((tab, "own", 0, ownership.predicate_sql(rules, tab)))
        predicates += [(tab, "ship", n, shipping.predicate_sql(rules, tab, rule)) for n, rule in enumerate(rules.ship.get(tab, []), 1)]
    return Program(rules, routines, predicates)
