"""Extraction from change logs, planned from the rules of any shipped table.

A log has the columns of its table, owner, _seq, _op ('d' or 'i') and _recipients: whom a deleted row had gone to, stamped when
it was logged. Inserted rows are judged when they are extracted. Three forms give the same rows: plain (every row passes the
ownership predicate and an OR of subqueries, for each site), elided (without the ownership predicate: logs hold owned rows only)
and rewritten (below).
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.plans.shipping import recipients_of, referenced
from siteshard.rules import RuleSet, ShipAll, ShipListed, ShipLookup
from siteshard.schemes import Database

#: (table, kind, ordinal, SQL): what the compiler stores, see Program.dictionary.
Predicates = Iterable[tuple[str, str, int, str]]


def plain(db: Database, rules: RuleSet, tab: str, log: DataFrame, predicates: Predicates, elide_owner: bool = False) -> DataFrame:
    """log rows and recipient, by the stored predicates as they stand: :site is the row's owner, :recipient each other site in turn."""
    own = next(text for t, kind, _, text in predicates if (t, kind) == (tab, "own"))
    ships = [text for t, kind, _, text in predicates if (t, kind) == (tab, "ship")]
    parts = [] if elide_owner else [own]
    parts.append("(" + " or ".join(f"({text})" for text in ships) + ")")
    named = " and ".join(f"({p})" for p in parts).replace(":site", f"{tab}.owner").replace(":recipient", "s._site")
    sites = db.spark.createDataFrame([(s,) for s in rules.everyone()], "_site string")
    body = f"select {tab}.*, s._site as recipient from _log {tab} cross join _sites s where s._site <> {tab}.owner and {named}"
    return evaluated(db, body, {"_log": log.where("_op = 'i'"), "_sites": sites}).unionByName(stamped(log))


def stamped(log: DataFrame) -> DataFrame:
    """Deleted rows once per recipient that they were stamped with."""
    gone = log.where("_op = 'd'")
    return gone.select(*gone.columns, F.explode("_recipients").alias("recipient"))


def rewritten(db: Database, rules: RuleSet, tab: str, log: DataFrame) -> DataFrame:
    """log rows and recipient: the OR of the rules becomes a union, and what the rules ask of other tables is computed beforehand.

    Rules read few columns of a row (keys) and its owner, so the recipients of each distinct combination in the log are found
    first, rule by rule, and united there; the log is then joined once. Rules in SQL read the row itself. No log row is sorted or
    made distinct.
    """
    log_i = log.where("_op = 'i'")
    rules_of = rules.ship.get(tab, [])
    by_key = [r for r in rules_of if isinstance(r, (ShipAll, ShipListed, ShipLookup))]
    none = F.array().cast("array<string>")
    found, to = log_i, none
    if by_key:
        read = [*referenced(rules, tab, by_key), "owner"]
        keys = log_i.select(*read).distinct()
        sent = recipients_of(db, rules, tab, keys, which=by_key, few=True, key=read)
        sets = sent.groupBy(*[F.col(c).alias(f"_q{i}") for i, c in enumerate(read)]).agg(F.collect_set("recipient").alias("_to"))
        found, to = log_i.join(sets, [F.col(c) == F.col(f"_q{i}") for i, c in enumerate(read)], "left"), F.coalesce("_to", none)
    for rule in rules_of:
        if rule not in by_key:
            to = F.array_union(to, F.when(F.expr(rule.text), F.array(F.lit(rule.recipient))).otherwise(none))
    each = found.where(F.col("owner").isNotNull()).withColumn("recipient", F.explode(to)).where("recipient <> owner")
    return each.select(*log.columns, "recipient").unionByName(stamped(log))


_KEYWORDS = r"(?:where|cross|join|union|on|group|order)\b"


def evaluated(db: Database, body: str, named: dict[str, DataFrame], site: dict[str, str] | None = None) -> DataFrame:
    """Generated SQL, its tables those named or else of db; site: values of :site and :recipient. Its views last only until the plan is made."""
    found = [n for n in dict.fromkeys(re.findall(r"(?:\bfrom |\bjoin |, )(\w+)\b", body)) if n in named or n in db.known()]
    mark = uuid.uuid4().hex
    views = {name: f"x_{mark}_{name}" for name in found}

    def renamed(m: re.Match) -> str:
        if m[2] not in views:
            return m[0]
        alias = re.match(rf" (?!{_KEYWORDS})\w+", body[m.end() :])
        return f"{m[1]}{views[m[2]]}{'' if alias else ' ' + m[2]}"

    try:
        for name, view in views.items():
            (named[name] if name in named else db[name]).createOrReplaceTempView(view)
        return db.spark.sql(re.sub(r"(\bfrom |\bjoin |, )(\w+)\b", renamed, body), args=site or {})
    finally:
        for view in views.values():
            db.spark.catalog.dropTempView(view)
