"""Change requests, guards, logs and cascades.

A change request is one event: set a customer's balance. It is a delete and an insert image of the row (an update as a pair),
belongs to the transaction of its customer and day, and is submitted at some site.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.plans.ownership import owner_of
from siteshard.plans.shipping import recipients_of
from siteshard.rules import OwnDirect, OwnEntire, OwnPath, RuleSet
from siteshard.schemes import Database


def requests(db: Database, rules: RuleSet, events: DataFrame | None = None) -> DataFrame:
    """Requests of events (default: all): (event_id, custkey, owner, submitted_at, ts, day, event_type, cents): errors are submitted by the region after the owner's."""
    regions = db["region"].select("r_regionkey", "r_name")
    after = regions.select((F.pmod(F.col("r_regionkey") + 4, F.lit(5))).alias("_k"), F.col("r_name").alias("next_name"))
    following = regions.join(after, F.col("r_regionkey") == F.col("_k")).select(F.col("r_name").alias("owner"), "next_name")
    owned = owner_of(db, rules, "events", events).select("event_id", F.col("user_id").alias("custkey"), "owner", "ts", "event_type", F.round(F.col("value") * 100).cast("long").alias("cents"))
    return owned.join(following, "owner", "left").select("event_id", "custkey", "owner", F.when(F.col("event_type") == "error", F.col("next_name")).otherwise(F.col("owner")).alias("submitted_at"), "ts", F.to_date("ts").alias("day"), "event_type", "cents")


def images(before: DataFrame, after: DataFrame) -> DataFrame:
    """An update as a pair: delete images of before, insert images of after."""
    return before.withColumn("_op", F.lit("d")).unionByName(after.withColumn("_op", F.lit("i")))


def optimised_guard(rules: RuleSet, tab: str) -> str:
    """What the guard of a table costs: nothing, a comparison, or joins."""
    if tab in rules.dictionaries():
        return "reject"
    own = rules.own[tab]
    return "constant" if isinstance(own, OwnEntire) else "compare" if isinstance(own, OwnDirect) else "join" if isinstance(own, OwnPath) else "expression"


def tag(rules: RuleSet, tab: str, changes: DataFrame, before: Database, after: Database, operation: str = "update") -> DataFrame:
    """changes (with _op, submitted_at) and foreign: delete images are judged by the state before, insert images by that after.

    Only change rows are joined; frozen dictionaries reject all. Null-safe: what nobody owns is foreign. operation: the guard of a
    delete or an insert has the one half that such statements have images for.
    """
    if optimised_guard(rules, tab) == "reject":
        return changes.withColumn("foreign", F.lit(True))
    halves = {"delete": "d", "insert": "i"}.get(operation, "di")
    parts = [owner_of(db, rules, tab, changes.where(F.col("_op") == op), few=True) for op, db in (("d", before), ("i", after)) if op in halves]
    return reduce(DataFrame.unionByName, parts).withColumn("foreign", F.col("owner").isNull() | ~F.col("owner").eqNullSafe(F.col("submitted_at")))


def guard_row(tagged: DataFrame, statement: list[str]) -> tuple[DataFrame, DataFrame]:
    """(accepted, rejected) by statement: row triggers."""
    bad = tagged.where("foreign").select(*statement).distinct()
    return tagged.join(bad, statement, "left_anti"), tagged.join(bad, statement, "left_semi")


def guard_set(tagged: DataFrame, transaction: list[str]) -> tuple[DataFrame, DataFrame]:
    """(accepted, rejected) by whole transactions: one foreign image aborts all."""
    return guard_row(tagged, transaction)


def accepted_requests(db: Database, rules: RuleSet) -> DataFrame:
    """The requests whose whole transaction the guard lets through; what nobody owns is foreign wherever it is submitted."""
    asked = requests(db, rules).withColumn("foreign", F.col("owner").isNull() | ~F.col("owner").eqNullSafe(F.col("submitted_at")))
    return guard_set(asked, ["custkey", "day"])[0]


def capture(db: Database, rules: RuleSet) -> DataFrame:
    """Log of the accepted requests: (seq, op, custkey, owner, ts, cents). The before-image is the last accepted value, else the base row."""
    got = accepted_requests(db, rules)
    previous = F.lag("cents").over(Window.partitionBy("custkey").orderBy("event_id"))
    base = db["customer"].select(F.col("c_custkey").alias("custkey"), F.round(F.col("c_acctbal") * 100).cast("long").alias("base"))
    paired = got.withColumn("previous", previous).join(base, "custkey")
    both = F.explode(F.array(F.struct((F.col("event_id") * 2).alias("seq"), F.lit("d").alias("op"), F.coalesce("previous", "base").alias("cents")), F.struct((F.col("event_id") * 2 + 1).alias("seq"), F.lit("i").alias("op"), F.col("cents").alias("cents"))))
    return paired.select("custkey", "owner", "ts", both.alias("x")).select("x.seq", "x.op", "custkey", "owner", "ts", "x.cents")


def coalesce_log(log: DataFrame) -> DataFrame:
    """Net effect: the last image of each key (custkey, op, cents, seq)."""
    return log.groupBy("custkey").agg(F.max_by(F.struct("op", "cents", "seq"), "seq").alias("x")).select("custkey", "x.*")


def central_apply(db: Database, rules: RuleSet) -> DataFrame:
    """(custkey, cents) after all requests in a central database, which guards and logs nothing: the last request of a customer stands."""
    asked = requests(db, rules).groupBy("custkey").agg(F.max_by("cents", "event_id").alias("new"))
    base = db["customer"].select(F.col("c_custkey").alias("custkey"), F.round(F.col("c_acctbal") * 100).cast("long").alias("base"))
    return base.join(asked, "custkey", "left").select("custkey", F.coalesce("new", "base").alias("cents"))


def final_state(db: Database, rules: RuleSet) -> DataFrame:
    """(custkey, owner, cents) after all accepted requests."""
    base = owner_of(db, rules, "customer").select(F.col("c_custkey").alias("custkey"), "owner", F.round(F.col("c_acctbal") * 100).cast("long").alias("base"))
    net = coalesce_log(capture(db, rules)).select("custkey", F.col("cents").alias("new"))
    return base.join(net, "custkey", "left").select("custkey", "owner", F.coalesce("new", "base").alias("cents"))


def cascade(rules: RuleSet, tab: str, touched: DataFrame, before: Database, after: Database) -> DataFrame:
    """Log rows of tab that a change of a lookup or parent causes: (key.., op, recipient).

    touched: the rows of tab that depend on changed rows, in the state before or after. Recipients by the rules before that no
    rule gives after are deletes, stamped; the reverse are inserts. A recipient kept by another rule gets nothing.
    """
    key = list(rules.keys[tab])
    sides = [recipients_of(db, rules, tab, owner_of(db, rules, tab, touched, few=True), few=True).select(*key, "recipient") for db in (before, after)]
    both = sides[0].withColumn("_was", F.lit(True)).withColumn("_is", F.lit(False)).unionByName(sides[1].withColumn("_was", F.lit(False)).withColumn("_is", F.lit(True)))
    each = both.groupBy(*key, "recipient").agg(F.max("_was").alias("_was"), F.max("_is").alias("_is")).where("_was <> _is")
    return each.select(*key, "recipient", F.when(F.col("_was"), "d").otherwise("i").alias("op"))


def request_images(db: Database, rules: RuleSet) -> dict[str, DataFrame]:
    """All requests, the wrong site's too, as images of whole rows for Network.commit: {customer, orders}.

    Of customer a pair for each request, the before-image being the last value accepted. A transaction, a customer's requests of
    a day, also marks the customer's orders of January with status T, at the owner.
    """
    asked = requests(db, rules).withColumn("foreign", F.col("owner").isNull() | ~F.col("owner").eqNullSafe(F.col("submitted_at")))
    txn = Window.partitionBy("custkey", "day")
    asked = asked.withColumn("passes", ~F.bool_or("foreign").over(txn))
    before = F.last(F.when(F.col("passes"), F.col("cents")), ignorenulls=True).over(Window.partitionBy("custkey").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    name = F.concat_ws(" ", "custkey", "day")
    held = asked.withColumn("previous", before).join(db["customer"], F.col("custkey") == F.col("c_custkey"))
    pair = F.explode(F.array(F.struct(F.lit("d").alias("_op"), (F.col("event_id") * 2).alias("_seq"), F.coalesce(F.col("previous") / 100, "c_acctbal").alias("balance")), F.struct(F.lit("i").alias("_op"), (F.col("event_id") * 2 + 1).alias("_seq"), (F.col("cents") / 100).alias("balance"))))
    columns = db["customer"].columns
    customer = held.select(*columns, name.alias("_txn"), F.col("ts").cast("timestamp").alias("_ts"), "submitted_at", pair.alias("x")).select(*[F.col("x.balance").alias(c) if c == "c_acctbal" else F.col(c) for c in columns], "x._op", "x._seq", "_txn", "_ts", "submitted_at")
    ends = asked.groupBy("custkey", "day", "owner", "passes").agg(F.max("event_id").alias("last"), F.max("ts").alias("ts"))
    again = F.coalesce(F.max(F.col("passes").cast("int")).over(Window.partitionBy("custkey").orderBy("last").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) == 1
    touched = ends.withColumn("again", again).join(db["orders"].where("month(o_orderdate) = 1"), F.col("custkey") == F.col("o_custkey"))
    pair = F.explode(F.array(F.struct(F.lit("d").alias("_op"), (F.col("last") * 2).alias("_seq"), F.when(F.col("again"), "T").otherwise(F.col("o_orderstatus")).alias("status")), F.struct(F.lit("i").alias("_op"), (F.col("last") * 2 + 1).alias("_seq"), F.lit("T").alias("status"))))
    columns = db["orders"].columns
    orders = touched.select(*columns, name.alias("_txn"), F.col("ts").cast("timestamp").alias("_ts"), F.col("owner").alias("submitted_at"), pair.alias("x")).select(*[F.col("x.status").alias(c) if c == "o_orderstatus" else F.col(c) for c in columns], "x._op", "x._seq", "_txn", "_ts", "submitted_at")
    return {"customer": customer, "orders": orders}
