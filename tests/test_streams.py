"""Periodic rounds, and batches delivered twice."""

import time

from siteshard.operators.network import Network
from siteshard.schemes import Database
from siteshard.sources.store import SiteStore
from siteshard.streaming.flows import each_batch, events_stream, periodic
from test_network import RULES, Central, submit

SF = "/root/testdata/sf0.001"


def test_a_batch_delivered_twice_is_stored_once(spark, tmp_path):
    store = SiteStore(spark, str(tmp_path / "log"))

    def keep(df, batch_id):
        base = store.manifest()
        if str(batch_id) in base["batches"]:
            return
        store.decide(base, appended={"log": store.stage("log", df.select("event_id", "user_id"))}, batch=str(batch_id))

    stream = events_stream(Database(spark, SF))
    each_batch(stream, keep)
    each_batch(stream, keep)  # a new checkpoint starts again at batch 0
    assert store.read("log").count() == Database(spark, SF)["events"].count()


def test_periodic_rounds(spark, tmp_path):
    """A stream of a site's log sets off rounds by itself: what is committed arrives at the recipients."""
    central, network = Central(spark), Network(spark, str(tmp_path / "sites"), RULES)
    network.bootstrap(central.database())
    held = lambda: {r["v"] for r in network.held("C", "item").where("k = 0").collect()}
    assert submit(network, central, "A", "item", {(0, "A", 0)}, {(0, "A", 1)}) is None
    query = periodic(network, "A", "item", str(tmp_path / "at"), "1 second")
    try:
        until = time.time() + 90
        while held() != {1} and time.time() < until:
            time.sleep(0.5)
        assert held() == {1}
        assert submit(network, central, "A", "item", {(0, "A", 1)}, {(0, "A", 2)}) is None
        while held() != {2} and time.time() < until + 60:
            time.sleep(0.5)
    finally:
        query.stop()
    assert held() == {2} and query.exception() is None
