"""Alternatives that the methods are compared with."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.rules import OwnEntire, RuleSet, ShipAll


def master_slave(rules: RuleSet, hub: str) -> RuleSet:
    """Everything is written at the centre and copied whole to all."""
    return RuleSet("central", rules.sites, hub, rules.keys, {t: OwnEntire(hub) for t in rules.own}, {t: [ShipAll()] for t in rules.own})


def subscription(log: DataFrame, columns: list[str], where: str) -> DataFrame:
    """What a reader of a transaction log can select: columns and rows of one table, by its own columns."""
    return log.where(where).select(*columns)


def archive(log: DataFrame) -> DataFrame:
    """Versions of each key by their validity: (custkey, version, valid_from, valid_to, cents); the open one is the shadow copy."""
    order = Window.partitionBy("custkey").orderBy("seq")
    return log.where("op = 'i'").select("custkey", F.row_number().over(order).alias("version"), F.col("seq").alias("valid_from"), F.lead("seq").over(order).alias("valid_to"), "cents")


def last_writer_wins(writes: DataFrame) -> DataFrame:
    """(keys_conflicting, updates_lost): writes (custkey, day, site, event_id) of one key and window at two sites or more; all but the last are lost."""
    groups = writes.groupBy("custkey", "day").agg(F.countDistinct("site").alias("sites"), F.count("*").alias("n")).where("sites > 1")
    return groups.agg(F.countDistinct("custkey").cast("long").alias("keys_conflicting"), F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).cast("long").alias("updates_lost"))


def gossip(spark, versions: DataFrame, rounds: int, fanout: int) -> DataFrame:
    """(round, behind): sites that lack some sender's newest version after each round, from versions (site, sender, version).

    In round r site i sends all it knows to sites i + 1 + (3 r + 2 j + i) mod (n - 1), j under fanout, modulo n: no site to itself. A round is one
    join with the contacts and one maximum.
    """
    sites = [r["site"] for r in versions.select("site").distinct().orderBy("site").collect()]  # the sites
    n, known, out = len(sites), versions, []
    newest = versions.groupBy("sender").agg(F.max("version").alias("newest"))
    for r in range(rounds + 1):
        behind = known.join(F.broadcast(newest), "sender").where("version < newest").select("site").distinct()
        out.append(behind.agg(F.count("*").alias("behind")).select(F.lit(r).alias("round"), "behind"))
        contacts = [(sites[i], sites[(i + 1 + (3 * r + 2 * j + i) % (n - 1)) % n]) for i in range(n) for j in range(fanout)]
        to = F.broadcast(spark.createDataFrame(contacts, "site string, heard string"))
        told = known.join(to, "site").select(F.col("heard").alias("site"), "sender", "version")
        known = known.unionByName(told).groupBy("site", "sender").agg(F.max("version").alias("version"))
    return reduce(DataFrame.unionByName, out)


class Queue:
    """Persistent queues of transactions, one for each recipient, in files: rows are delivered in order and again until acknowledged."""

    def __init__(self, spark, root: str) -> None:
        self.spark, self.root = spark, root
        self.acked: dict[str, int] = {}

    def put(self, rows: DataFrame) -> None:
        """rows with recipient and _seq, the order of delivery."""
        self.schema = rows.schema
        rows.hint("rebalance", F.col("recipient")).sortWithinPartitions("_seq").write.mode("append").partitionBy("recipient").parquet(f"{self.root}/queue")

    def next(self, upto: int) -> DataFrame:
        """What recipients have not acknowledged, up to a number."""
        done = self.spark.createDataFrame(list(self.acked.items()) or [("", 0)], "_r string, _done long")
        rows = self.spark.read.schema(self.schema).parquet(f"{self.root}/queue").where(F.col("_seq") <= upto)
        return rows.join(F.broadcast(done), F.col("recipient") == F.col("_r"), "left").where(F.col("_seq") > F.coalesce("_done", F.lit(-1))).drop("_r", "_done")

    def ack(self, upto: int, recipients: list[str]) -> None:
        for r in recipients:
            self.acked[r] = upto
