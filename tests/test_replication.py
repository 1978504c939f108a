"""Incremental replicas equal recomputed ones under random changes of the table and of the lookup that decides its export."""

import random

from siteshard.operators.changes import cascade, guard_row, guard_set, images, tag
from siteshard.plans.shipping import recipients_of
from siteshard.rules import OwnDirect, RuleSet, ShipListed, ShipLookup
from siteshard.schemes import Database

RULES = RuleSet("t", ("A", "B", "C"), None, {"item": ("k",)}, {"item": OwnDirect("home"), "item_ship": OwnDirect("sender"), "table_ship": OwnDirect("sender")}, {"item": [ShipListed("item"), ShipLookup("item_ship", (("k", "k"),))]})


def database(spark, items, ship, listed):
    return Database(spark, "/none", {
        "item": spark.createDataFrame([(k, h, v) for k, (h, v) in items.items()], "k long, home string, v long"),
        "item_ship": spark.createDataFrame(sorted(ship), "k long, sender string, recipient string"),
        "table_ship": spark.createDataFrame(listed, "tab string, sender string, recipient string"),
    })


def test_cascades_and_support_keep_replicas_exact(spark):
    draw = random.Random(3)
    listed = [("item", "A", "C")]
    items = {k: (draw.choice("AB"), k) for k in range(12)}
    ship = {(k, items[k][0], r) for k in items for r in "ABC" if r != items[k][0] and draw.random() < 0.4}
    db = database(spark, items, ship, listed)
    replica = {(r["recipient"], r["k"]): r["v"] for r in recipients_of(db, RULES, "item").collect()}
    for _ in range(6):
        new_items = {k: (h, draw.randint(0, 99) if draw.random() < 0.3 else v) for k, (h, v) in items.items() if draw.random() > 0.1}
        new_items |= {max(new_items, default=0) + 1 + n: (draw.choice("AB"), n) for n in range(draw.randint(0, 2))}
        new_ship = {x for x in ship if draw.random() > 0.2} | {(k, h, r) for k, (h, _) in new_items.items() for r in "ABC" if r != h and draw.random() < 0.1}
        after = database(spark, new_items, new_ship, listed)
        touched_keys = {k for k in set(items) | set(new_items) if items.get(k) != new_items.get(k)} | {x[0] for x in ship ^ new_ship}
        before_sent = {(r["recipient"], r["k"]) for r in recipients_of(db, RULES, "item").collect() if r["k"] in touched_keys}
        after_rows = {(r["recipient"], r["k"]): r["v"] for r in recipients_of(after, RULES, "item").collect()}
        for pair in before_sent | {p for p in after_rows if p[1] in touched_keys}:  # support decides the operation
            if pair in after_rows:
                replica[pair] = after_rows[pair]
            else:
                replica.pop(pair, None)
        assert replica == after_rows
        kept = db["item"].join(after["item"].select("k"), "k", "left_semi")
        logged = {(r["op"], r["recipient"], r["k"]) for r in cascade(RULES, "item", kept, Database(spark, "/none", {**db.tables}), Database(spark, "/none", {**after.tables, "item": db["item"]})).collect()}
        for op, recipient, k in logged:
            assert ((recipient, k) in before_sent) == (op == "d")
        items, ship, db = new_items, new_ship, after


def test_guards(spark):
    db = database(spark, {1: ("A", 0), 2: ("B", 0), 3: (None, 0)}, {(1, "A", "B")}, [("item", "A", "C")])
    asked = db["item"].withColumnRenamed("home", "h").selectExpr("k", "h as home", "v", "'A' as submitted_at", "1 as txn")
    tagged = tag(RULES, "item", images(asked, asked), db, db)
    good, bad = guard_row(tagged, ["k"])
    assert {r["k"] for r in good.collect()} == {1} and {r["k"] for r in bad.collect()} == {2, 3}
    assert guard_set(tagged, ["txn"])[0].count() == 0
    assert tag(RULES, "item", images(asked, asked).where("false"), db, db).count() == 0
