"""Changes that several queries make to the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from siteshard.schemes import Database


def changed_lookup(db: Database) -> Database:
    """A tenth of the lookup of exports goes, and comes back for the next region but the sender."""
    ship = db["customer_ship"]
    number = db["region"].select("r_name", F.col("r_regionkey").alias("k"))
    slice_ = ship.where("pmod(custkey, 10) = 3").join(number.select(F.col("r_name").alias("sender"), F.col("k").alias("s")), "sender").join(number.select(F.col("r_name").alias("recipient"), F.col("k").alias("r")), "recipient")
    moved = slice_.select("custkey", "sender", F.when(F.pmod(F.col("r") + 1, F.lit(5)) == F.col("s"), F.pmod(F.col("r") + 2, F.lit(5))).otherwise(F.pmod(F.col("r") + 1, F.lit(5))).alias("k"))
    come = moved.join(number.select("k", F.col("r_name").alias("recipient")), "k").select("custkey", "sender", "recipient")
    return db.put(customer_ship=ship.where("pmod(custkey, 10) <> 3").unionByName(come).distinct())
