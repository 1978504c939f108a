"""Distribution plans: which owned rows go to whom. Every rule is restricted to owned rows; rules of a table are united."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from siteshard.plans.ownership import owner_of
from siteshard.rules import RuleSet, Ship, ShipAll, ShipListed, ShipLookup
from siteshard.schemes import Database


def lookup_keys(db: Database, rule: ShipLookup, wanted: DataFrame | None = None) -> DataFrame:
    """(_k0.., sender, recipient) for the row's own column of the first pair: the lookup, brought along the hops.

    wanted (_w0..): the keys of few rows. They are then followed forward, and no table of the path is read for other keys' sake.
    """
    if wanted is not None:
        steps = [*[(h.table, h.pairs) for h in rule.hops], (rule.lookup, rule.pairs)]
        first = len(steps[0][1])
        out = wanted.select(*[F.col(f"_w{i}").alias(f"_k{i}") for i in range(first)], *[F.col(f"_w{i}").alias(f"_f{i}") for i in range(first)]).distinct()
        for n, (name, pairs) in enumerate(steps):
            after = [F.col(a).alias(f"_g{i}") for i, (a, _) in enumerate(steps[n + 1][1])] if n + 1 < len(steps) else [F.col(rule.sender).alias("sender"), F.col(rule.recipient).alias("recipient")]
            table = db[name].select(*[F.col(b).alias(f"_n{i}") for i, (_, b) in enumerate(pairs)], *after)
            out = out.join(table, [F.col(f"_f{i}") == F.col(f"_n{i}") for i in range(len(pairs))]).drop(*[c for i in range(len(pairs)) for c in (f"_f{i}", f"_n{i}")])
            out = out.withColumnsRenamed({f"_g{i}": f"_f{i}" for i in range(len(after))}) if n + 1 < len(steps) else out
        return out.distinct()
    pairs = rule.pairs
    out = db[rule.lookup].select(*[F.col(b).alias(f"_k{i}") for i, (_, b) in enumerate(pairs)], F.col(rule.sender).alias("sender"), F.col(rule.recipient).alias("recipient"))
    for hop in reversed(rule.hops):
        table = db[hop.table].select(*[F.col(b).alias(f"_n{i}") for i, (_, b) in enumerate(hop.pairs)], *[F.col(a).alias(f"_f{i}") for i, (a, _) in enumerate(pairs)])
        out = table.join(out, [F.col(f"_f{i}") == F.col(f"_k{i}") for i in range(len(pairs))]).select(*[F.col(f"_n{i}").alias(f"_k{i}") for i in range(len(hop.pairs))], "sender", "recipient")
        pairs = hop.pairs
    return out.distinct()


def by_rule(db: Database, rules: RuleSet, tab: str, rule: Ship, owned: DataFrame, few: bool = False) -> DataFrame:
    """owned (with owner) and recipient, for one rule; the owner is never a recipient. few: owned are few rows."""
    if isinstance(rule, ShipAll):
        sites = db.spark.createDataFrame([(s,) for s in rules.everyone()], "recipient string")
        out = owned.join(sites, F.col("owner") != F.col("recipient"))
    elif isinstance(rule, ShipListed):
        listed = db["table_ship"].where(F.col("tab") == rule.tab).select("sender", "recipient").distinct()
        out = owned.join(listed, F.col("owner") == F.col("sender")).drop("sender")
    elif isinstance(rule, ShipLookup):
        first = rule.hops[0].pairs if rule.hops else rule.pairs
        keys = lookup_keys(db, rule, owned.select(*[F.col(a).alias(f"_w{i}") for i, (a, _) in enumerate(first)]) if few else None)
        out = owned.join(keys, [*[F.col(a) == F.col(f"_k{i}") for i, (a, _) in enumerate(first)], F.col("owner") == F.col("sender")]).drop("sender", *[f"_k{i}" for i in range(len(first))])
    else:
        out = owned.where(F.expr(rule.text) & F.col("owner").isNotNull()).withColumn("recipient", F.lit(rule.recipient))
    return out.where(F.col("owner") != F.col("recipient"))


def recipients_of(db: Database, rules: RuleSet, tab: str, owned: DataFrame | None = None, which: list[Ship] | None = None, few: bool = False, key: list[str] | None = None) -> DataFrame:
    """Each owned row once per recipient that any rule gives it.

    Where several rules apply, the pairs (key, recipient) are made distinct before rows are joined with them. key: what tells
    the rows of owned apart (default: the key of the table). few: owned are few rows against the tables the rules read.
    """
    owned = owner_of(db, rules, tab) if owned is None else owned
    chosen = rules.ship.get(tab, []) if which is None else which
    if not chosen:
        return owned.withColumn("recipient", F.lit(None).cast("string")).where("false")
    if len(chosen) == 1:
        return by_rule(db, rules, tab, chosen[0], owned, few)
    key = list(rules.keys[tab]) if key is None else key
    read = list(dict.fromkeys([*key, *_read_columns(rules, tab, chosen, owned)]))
    narrow = owned.select(*read, "owner")
    pairs = reduce(DataFrame.unionByName, [by_rule(db, rules, tab, rule, narrow, few).select(*key, "recipient") for rule in chosen]).distinct()
    if set(owned.columns) == {*key, "owner"}:
        return owned.join(pairs, key)
    return owned.join(pairs.select(*[F.col(k).alias(f"_p{i}") for i, k in enumerate(key)], "recipient"), [F.col(k).eqNullSafe(F.col(f"_p{i}")) for i, k in enumerate(key)]).select(*owned.columns, "recipient")


def referenced(rules: RuleSet, tab: str, chosen: list[Ship]) -> list[str]:
    """The columns of a table that rules other than SQL read."""
    out: list[str] = []
    for rule in chosen:
        if isinstance(rule, ShipLookup):
            out += [a for a, _ in (rule.hops[0].pairs if rule.hops else rule.pairs)]
    return list(dict.fromkeys(out))


def _read_columns(rules: RuleSet, tab: str, chosen: list[Ship], owned: DataFrame) -> list[str]:
    """Of owned, what the rules read; all of it if a rule is SQL."""
    if any(not isinstance(r, (ShipAll, ShipListed, ShipLookup)) for r in chosen):
        return [c for c in owned.columns if c not in ("owner", "recipient")]
    return referenced(rules, tab, chosen)


def ship_fragment(db: Database, rules: RuleSet, tab: str, sender: str, recipient: str) -> DataFrame:
    return recipients_of(db, rules, tab).where((F.col("owner") == sender) & (F.col("recipient") == recipient)).select(*db[tab].columns)


def _clash(df: DataFrame) -> dict[str, str]:
    """Columns of a table that are named like those the plans add."""
    return {c: f"_own_{c}" for c in ("owner", "recipient", "site") if c in df.columns}


def own_columns(df: DataFrame) -> list[Column]:
    """The columns of a table as local_rows(df) has them, under their own names."""
    clash = _clash(df)
    return [F.col(clash.get(c, c)).alias(c) for c in df.columns]


def local_rows(db: Database, rules: RuleSet, tab: str) -> DataFrame:
    """Composition of all local databases: the rows of each site, its own and its imports: columns, owner, site."""
    owned = owner_of(db, rules, tab, db[tab].withColumnsRenamed(_clash(db[tab])))
    mine = owned.where(F.col("owner").isNotNull()).withColumn("site", F.col("owner"))
    return mine.unionByName(recipients_of(db, rules, tab, owned).withColumnRenamed("recipient", "site")) if rules.ship.get(tab) else mine


def local_database(db: Database, rules: RuleSet, site: str) -> Database:
    """What one site holds; its tables have the columns of the central ones."""
    return Database(db.spark, db.sf_dir, {t: local_rows(db, rules, t).where(F.col("site") == site).select(*own_columns(db[t])) for t in rules.own})


def predicate_sql(rules: RuleSet, tab: str, rule: Ship) -> str:
    """Recipient form as SQL over a row and :site, :recipient."""
    if isinstance(rule, ShipAll):
        return "true"
    if isinstance(rule, ShipListed):
        return f"exists (select 1 from table_ship d where d.tab = '{rule.tab}' and d.sender = :site and d.recipient = :recipient)"
    if isinstance(rule, ShipLookup):
        tables, conditions, here = [], [], tab
        for n, hop in enumerate(rule.hops):
            tables.append(f"{hop.table} h{n}")
            conditions += [f"{here}.{a} = h{n}.{b}" for a, b in hop.pairs]
            here = f"h{n}"
        conditions += [f"{here}.{a} = x.{b}" for a, b in rule.pairs]
        return f"exists (select 1 from {', '.join([*tables, rule.lookup + ' x'])} where {' and '.join(conditions)} and x.{rule.sender} = :site and x.{rule.recipient} = :recipient)"
    return f"({rule.text}) and :recipient = '{rule.recipient}'"
