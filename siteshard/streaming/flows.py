"""Structured Streaming forms. Each runs to the end of its input on demand and gives a table; results and checkpoints lie in the shared folder."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.operators.changes import requests, tag
from siteshard.operators.network import Network
from siteshard.rules import RuleSet
from siteshard.schemes import Database
from siteshard.sources.datasource import SiteLog
from siteshard.sources.store import shared_folder


def events_stream(db: Database, folder: str | None = None) -> DataFrame:
    """events.parquet, or all Parquet files of a folder, as a stream, with ts as a timestamp that watermarks accept."""
    reader = db.spark.readStream.schema(db["events"].schema)
    reader = reader.option("pathGlobFilter", "events.parquet") if folder is None else reader
    return reader.parquet(folder or db.sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def run(stream: DataFrame, mode: str = "complete", at: str | None = None) -> DataFrame:
    """Run a stream over what there is. Each batch is a table of its own, written again if the batch is repeated; the result is the last
    batch's (complete) or all batches'. at: a folder from an earlier run, to go on from there."""
    spark = stream.sparkSession
    root = at or shared_folder(spark, "stream")
    seen: list[int] = []

    def put(df: DataFrame, batch_id: int) -> None:
        df.write.mode("overwrite").parquet(f"{root}/out/{batch_id}")
        seen.append(batch_id)

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    parts = [spark.read.schema(stream.schema).parquet(f"{root}/out/{b}") for b in (seen[-1:] if mode == "complete" else seen)]
    return reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], stream.schema)


def each_batch(stream: DataFrame, what: Callable[[DataFrame, int], None]) -> None:
    """foreachBatch over what there is; what must do nothing for a batch id that it has seen."""
    root = shared_folder(stream.sparkSession, "stream")
    stream.writeStream.foreachBatch(what).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start().awaitTermination()


def log_stream(net: Network, site: str, tab: str) -> DataFrame:
    """The log of a table at a site as a stream: a batch has what commits since the last one logged."""
    net.spark.dataSource.register(SiteLog)
    return net.spark.readStream.format("siteshard_log").option("root", net.stores[site].root).option("table", tab).option("schema", net.log_schema(tab).json()).load()


def on_demand(net: Network, site: str, tab: str) -> None:
    """Propagate what the log of a table at a site has, and stop."""
    each_batch(log_stream(net, site, tab), lambda df, batch_id: _round(net, site, tab))


def periodic(net: Network, site: str, tab: str, checkpoint: str, interval: str):
    """The long-running form: whenever the interval is over and the log has grown, a round. Rounds are harmless to repeat, so a batch that is run
    again after a failure needs no memory."""
    stream = log_stream(net, site, tab).writeStream.foreachBatch(lambda df, batch_id: _round(net, site, tab))
    return stream.option("checkpointLocation", checkpoint).trigger(processingTime=interval).start()


def _round(net: Network, site: str, tab: str) -> None:
    net.propagate(senders=[site], tabs=[tab])


def guarded_totals(db: Database, rules: RuleSet) -> DataFrame:
    """Row guard over the stream of requests: accepted and rejected per owner."""

    def judged(df: DataFrame, batch_id: int) -> None:
        asked = requests(db, rules, df).select("event_id", "custkey", "submitted_at")
        images = db["customer"].join(asked, F.col("c_custkey") == F.col("custkey")).withColumn("_op", F.lit("i"))
        tagged = tag(rules, "customer", images, db, db, "insert")
        tagged.groupBy("owner").agg(F.count_if(~F.col("foreign")).alias("accepted"), F.count_if("foreign").alias("rejected")).write.mode("overwrite").parquet(f"{root}/out/{batch_id}")

    spark, root = db.spark, shared_folder(db.spark, "stream")
    events_stream(db).writeStream.foreachBatch(judged).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("owner string, accepted long, rejected long").parquet(f"{root}/out/*").groupBy("owner").agg(F.sum("accepted").alias("accepted"), F.sum("rejected").alias("rejected"))
