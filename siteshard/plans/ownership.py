"""Ownership plans.

Set form: one pass gives each row its owner, for all sites. Site form: the predicate of one site, as the compiler stores it.
A row without owner, or whose path gives two, is owned by nobody: the verdict is null-safe.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.rules import Hop, OwnDirect, OwnEntire, OwnPath, OwnSql, RuleSet
from siteshard.schemes import Database


def table_owner(db: Database, tab: str) -> str | None:
    """Owner of a table by the dictionary, read once when a plan is made (a handful of rows); None if unlisted or listed twice."""
    rows = db["owner_of_table"].where(F.col("tab") == tab).select("owner").distinct().limit(2).collect()
    return rows[0]["owner"] if len(rows) == 1 else None


def key_owner(db: Database, hops: tuple[Hop, ...], column: str, wanted: DataFrame | None = None) -> DataFrame:
    """(_k0.., owner) for the table of the first hop. One row per key; two different owners of a key give null.

    The end of the path is joined first, so that each join has a side of one row per key and no join order can multiply rows.
    wanted (_w0..): the keys of few rows; each table of the path is then cut to what they reach before anything is joined.
    """
    hop, rest = hops[0], hops[1:]
    table = db[hop.table]
    if wanted is not None:
        table = table.join(wanted, [F.col(b) == F.col(f"_w{i}") for i, (_, b) in enumerate(hop.pairs)], "left_semi")
    keys = [F.col(b).alias(f"_k{i}") for i, (_, b) in enumerate(hop.pairs)]
    names = [f"_k{i}" for i in range(len(hop.pairs))]
    if not rest:
        ends = table.select(*keys, F.col(column).alias("owner"))
        return ends.groupBy(*names).agg(F.when(F.min("owner") == F.max("owner"), F.min("owner")).alias("owner"))
    further = key_owner(db, rest, column, None if wanted is None else _wanted(table, rest[0]))
    left = [F.col(a).alias(f"_f{i}") for i, (a, _) in enumerate(rest[0].pairs)]
    joined = table.select(*keys, *left).join(further.select(*[F.col(f"_k{i}").alias(f"_n{i}") for i in range(len(rest[0].pairs))], "owner"), [F.col(f"_f{i}") == F.col(f"_n{i}") for i in range(len(rest[0].pairs))], "left")
    return joined.select(*names, "owner")


def _wanted(rows: DataFrame, hop: Hop) -> DataFrame:
    return rows.select(*[F.col(a).alias(f"_w{i}") for i, (a, _) in enumerate(hop.pairs)]).distinct()


def owner_of(db: Database, rules: RuleSet, tab: str, rows: DataFrame | None = None, few: bool = False) -> DataFrame:
    """rows (default: the table) with a column owner, null for nobody. few: rows are few against the tables of the path."""
    rows = db[tab] if rows is None else rows
    own = rules.own[tab]
    if isinstance(own, OwnEntire):
        return rows.withColumn("owner", F.lit(own.site if own.site is not None else table_owner(db, tab)).cast("string"))
    if isinstance(own, OwnDirect):
        return rows if own.column == "owner" else rows.withColumn("owner", F.col(own.column))
    if isinstance(own, OwnSql):
        return rows.withColumn("owner", F.expr(own.text))
    found = key_owner(db, own.hops, own.column, _wanted(rows, own.hops[0]) if few else None)
    if "owner" in rows.columns:
        rows = rows.drop("owner")
    return rows.join(found, [F.col(a) == F.col(f"_k{i}") for i, (a, _) in enumerate(own.hops[0].pairs)], "left").select(*rows.columns, "owner")


def owned_by(db: Database, rules: RuleSet, tab: str, site: str, rows: DataFrame | None = None) -> DataFrame:
    """The rows that one site owns, by semi-joins along the path: what a site runs on its own data."""
    rows = db[tab] if rows is None else rows
    own = rules.own[tab]
    if isinstance(own, OwnPath):
        mine = key_owner(db, own.hops, own.column).where(F.col("owner") == site)
        return rows.join(mine, [F.col(a) == F.col(f"_k{i}") for i, (a, _) in enumerate(own.hops[0].pairs)], "left_semi")
    return owner_of(db, rules, tab, rows).where(F.col("owner").eqNullSafe(F.lit(site))).select(*rows.columns)


def owned_through_parent(db: Database, rules: RuleSet, tab: str, rows: DataFrame | None = None) -> DataFrame:
    """Owner by one join with the owned partition of the parent, instead of the whole path: right wherever the parent's own
    rule is the rest of the path."""
    rows = db[tab] if rows is None else rows
    own = rules.own[tab]
    assert isinstance(own, OwnPath) and len(own.hops) > 1
    hop = own.hops[0]
    parent = owner_of(db, rules, hop.table).select(*[F.col(b).alias(f"_k{i}") for i, (_, b) in enumerate(hop.pairs)], "owner")
    return rows.join(parent, [F.col(a) == F.col(f"_k{i}") for i, (a, _) in enumerate(hop.pairs)], "left").select(*rows.columns, "owner")


def owner_index(db: Database, rules: RuleSet, tab: str) -> DataFrame:
    """Join index (key columns, owner): stored bucketed by the key, a probe replaces the joins of the path."""
    return owner_of(db, rules, tab).select(*rules.keys[tab], "owner")


def stored_index(db: Database, rules: RuleSet, tab: str, path: str, buckets: int) -> DataFrame:
    """The join index written in files by bucket of the key, and read back. See probe_index."""
    key = list(rules.keys[tab])
    bucket = F.pmod(F.xxhash64(*key), F.lit(buckets)).cast("int").alias("kb")
    owner_index(db, rules, tab).select("*", bucket).repartition(buckets, "kb").sortWithinPartitions(*key).write.partitionBy("kb").parquet(path)
    return db.spark.read.parquet(path)


def probe_index(index: DataFrame, rules: RuleSet, tab: str, rows: DataFrame, buckets: int, few: bool = False) -> DataFrame:
    """rows with owner by one join with a stored index, whatever the length of the path. few: only the buckets of the rows are read."""
    key = list(rules.keys[tab])
    bucket = F.pmod(F.xxhash64(*key), F.lit(buckets)).cast("int")
    if few:
        wanted = [r["kb"] for r in rows.select(bucket.alias("kb")).distinct().collect()]  # at most buckets numbers
        index = index.where(F.col("kb").isin(wanted))
    return rows.drop("owner").join(index.drop("kb"), key, "left").select(*[c for c in rows.columns if c != "owner"], "owner")


def claims_of(db: Database, hops: tuple[Hop, ...], column: str) -> DataFrame:
    """(_k0.., claims) for the table of the first hop: how many owners its rows of a key reach along the whole path, two standing for more."""
    hop, rest = hops[0], hops[1:]
    keys = [F.col(b).alias(f"_k{i}") for i, (_, b) in enumerate(hop.pairs)]
    names = [f"_k{i}" for i in range(len(hop.pairs))]
    if not rest:
        ends = db[hop.table].select(*keys, F.col(column).alias("a"), F.col(column).alias("b"))
    else:
        further = claims_of(db, rest, column).withColumnsRenamed({f"_k{i}": f"_n{i}" for i in range(len(rest[0].pairs))})
        left = [F.col(a).alias(f"_f{i}") for i, (a, _) in enumerate(rest[0].pairs)]
        ends = db[hop.table].select(*keys, *left).join(further, [F.col(f"_f{i}") == F.col(f"_n{i}") for i in range(len(rest[0].pairs))], "left").select(*names, "a", "b")
    return ends.groupBy(*names).agg(F.min("a").alias("a"), F.max("b").alias("b"))


def predicate_sql(rules: RuleSet, tab: str) -> str:
    """Site form as SQL over the row and the named argument :site, as stored in the predicate dictionary: the owners that the row
    reaches are this site and no other."""
    own = rules.own[tab]
    if isinstance(own, OwnEntire):
        if own.site is not None:
            return f"'{own.site}' = :site"
        return _sole(f"from owner_of_table d where d.tab = '{tab}'", "d.owner")
    if isinstance(own, OwnDirect):
        return f"{tab}.{own.column} <=> :site"
    if isinstance(own, OwnSql):
        return f"({own.text}) <=> :site"
    tables, conditions, here = [], [], tab
    for n, hop in enumerate(own.hops):
        tables.append(f"{hop.table} h{n}")
        conditions += [f"{here}.{a} = h{n}.{b}" for a, b in hop.pairs]
        here = f"h{n}"
    return _sole(f"from {', '.join(tables)} where {' and '.join(conditions)}", f"{here}.{own.column}")


def _sole(source: str, owner: str) -> str:
    return f"exists (select 1 {source} and {owner} = :site) and not exists (select 1 {source} and {owner} <> :site)"
