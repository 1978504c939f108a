"""Sites that commit, log, cascade and propagate: replicas equal the composition computed from the central state."""

import random
from dataclasses import replace

import pytest

from siteshard.operators.network import Network, Refused
from siteshard.plans.shipping import local_rows
from siteshard.rules import Hop, OwnDirect, OwnEntire, OwnPath, RuleSet, ShipAll, ShipListed, ShipLookup
from siteshard.schemes import Database

RULES = RuleSet(
    "t", ("A", "B", "C"), None, {"item": ("k",), "part": ("p",), "item_ship": ("k", "sender", "recipient"), "table_ship": ("tab", "sender", "recipient")},
    {"item": OwnDirect("home"), "part": OwnPath((Hop("item", (("k", "k"),)),), "home"), "item_ship": OwnDirect("sender"), "table_ship": OwnDirect("sender")},
    {"item": [ShipListed("item"), ShipLookup("item_ship", (("k", "k"),))], "part": [ShipLookup("item_ship", (("k", "k"),), (Hop("item", (("k", "k"),)),))]},
)
SCHEMAS = {"item": "k long, home string, v long", "part": "p long, k long, w long", "item_ship": "k long, sender string, recipient string", "table_ship": "tab string, sender string, recipient string"}


class Central:
    """The state that all sites together should show."""

    def __init__(self, spark):
        self.spark = spark
        self.rows = {"item": {(k, "AB"[k % 2], k * 10) for k in range(6)}, "part": {(p, p % 6, p) for p in range(9)}, "item_ship": {(0, "A", "B"), (1, "B", "C"), (2, "A", "C")}, "table_ship": {("item", "A", "C")}}

    def frame(self, tab, rows):
        return self.spark.createDataFrame(sorted(rows), SCHEMAS[tab])

    def database(self):
        return Database(self.spark, "/none", {t: self.frame(t, r) for t, r in self.rows.items()})


def check(network, central):
    db = central.database()
    for tab in RULES.own:
        wanted = {}
        for r in local_rows(db, RULES, tab).collect():
            wanted.setdefault(r["site"], set()).add(tuple(r)[: len(db[tab].columns)])
        for site in network.sites:
            assert {tuple(r) for r in network.held(site, tab).select(*network.schemas[tab].names).collect()} == wanted.get(site, set()), (tab, site)


def submit(network, central, site, tab, before, after):
    refused = network.submit(site, tab, central.frame(tab, before), central.frame(tab, after))
    if refused is None:
        central.rows[tab] = (central.rows[tab] - before) | after
    return refused


@pytest.fixture
def made(spark, tmp_path):
    central, network = Central(spark), Network(spark, str(tmp_path), RULES)
    network.bootstrap(central.database())
    return network, central


def test_updates_cascades_and_refusals(made):
    network, central = made
    check(network, central)
    assert submit(network, central, "B", "item", {(0, "A", 0)}, {(0, "A", 1)}) == Refused(2)
    assert submit(network, central, "A", "item", {(0, "A", 0)}, {(0, "B", 0)}) == Refused(2)  # ownership does not move
    assert submit(network, central, "A", "item", {(0, "A", 0)}, {(0, "A", 1)}) is None
    assert submit(network, central, "A", "item_ship", {(2, "A", "C")}, {(2, "A", "B"), (4, "A", "B")}) is None  # item 2 still goes to C by the list, its parts do not
    assert submit(network, central, "B", "part", {(1, 1, 1)}, {(1, 1, 5), (20, 1, 7)}) is None
    assert network.pending()
    network.propagate()
    check(network, central)
    assert not network.pending()
    network.propagate(recipients=["B"])  # again: nothing changes
    check(network, central)


def test_lookup_row_away_and_back_in_one_batch(made):
    network, central = made
    assert submit(network, central, "B", "item_ship", {(1, "B", "C")}, set()) is None
    assert submit(network, central, "B", "item_ship", set(), {(1, "B", "C")}) is None
    assert submit(network, central, "B", "part", {(1, 1, 1), (7, 1, 7)}, set()) is None  # children, then their parent
    assert submit(network, central, "B", "item", {(1, "B", 10)}, set()) is None
    network.propagate(senders=["B"])
    check(network, central)


def test_random_histories(made):
    network, central = made
    draw = random.Random(11)
    for _ in range(4):
        tab = draw.choice(["item", "item_ship", "part"])
        site = draw.choice("AB")
        mine = {(k, h, v) for k, h, v in central.rows["item"] if h == site}
        if tab == "item":
            before = set(draw.sample(sorted(mine), min(len(mine), 1)))
            after = {(k, h, v + 1) for k, h, v in before}
        elif tab == "part":
            before = {r for r in central.rows["part"] if r[1] in {m[0] for m in mine} and draw.random() < 0.4}
            after = {(p, k, w + 1) for p, k, w in before}
        else:
            before = {r for r in central.rows["item_ship"] if r[1] == site and draw.random() < 0.5}
            after = {(k, site, r) for k, _, _ in mine for r in "ABC" if r != site and draw.random() < 0.3}
        submit(network, central, site, tab, before, after)
        if draw.random() < 0.5:
            network.propagate()
    network.propagate()
    check(network, central)


def test_import_cascades_where_the_centre_owns_the_lookup(spark, tmp_path):
    """Export rows of the centre reach the owner by import only; its dependants are then logged there and go out in the next round."""
    named = {"sender": "exporter", "recipient": "importer"}
    ship = {t: [replace(r, **named) if isinstance(r, ShipLookup) else r for r in rs] for t, rs in RULES.ship.items()}
    rules = RuleSet("central", RULES.sites, None, {**RULES.keys, "item_ship": ("k", *named.values())}, {**RULES.own, "item_ship": OwnEntire("C")}, {**ship, "item_ship": [ShipAll()]})
    assert rules.dictionaries() == []
    central, network = Central(spark), Network(spark, str(tmp_path), rules)
    db = central.database()
    network.bootstrap(db.put(**{**db.tables, "item_ship": db["item_ship"].withColumnsRenamed(named)}))
    ships = lambda *rows: central.frame("item_ship", set(rows)).withColumnsRenamed(named)
    held = lambda site, tab: {tuple(r) for r in network.held(site, tab).select(*network.schemas[tab].names).collect()}
    assert network.submit("A", "item_ship", ships(), ships((4, "A", "B"))) == Refused(1)
    assert network.submit("C", "item_ship", ships((0, "A", "B")), ships((4, "A", "B"))) is None
    network.propagate(recipients=["A"])  # the owner learns of it; nothing of its own has gone out yet
    assert (4, "A", 40) not in held("B", "item")
    rounds = 0
    while network.pending():
        network.propagate()
        rounds += 1
    assert 1 <= rounds <= 3 and (4, "A", 40) in held("B", "item") and (0, "A", 0) not in held("B", "item")
    assert {(4, 4, 4)} <= held("B", "part") and not {(0, 0, 0), (6, 0, 6)} & held("B", "part")


def test_units_are_seen_whole(made):
    """A crash before the decision of a unit over all sites leaves nothing of it; afterwards all is there at once."""
    network, central = made
    assert submit(network, central, "A", "item", {(0, "A", 0), (2, "A", 20)}, {(0, "A", 1), (2, "A", 21)}) is None

    class Dead(Exception):
        pass

    def die(step):
        raise Dead

    before = {s: st.manifest()["version"] for s, st in network.stores.items()}
    with pytest.raises(Dead):
        network.propagate(unit="all", between=die)
    assert before == {s: st.manifest()["version"] for s, st in network.stores.items()}
    done = network.propagate(unit="all")
    assert len(done.commits) == 1 and done.rows > 0
    check(network, central)


def test_local_commits_overtake_only_their_table(made):
    network, central = made
    assert submit(network, central, "A", "item", {(0, "A", 0)}, {(0, "A", 1)}) is None  # item 0 goes to B and C
    local = lambda step: submit(network, central, "B", "item", {(1, "B", 10)}, {(1, "B", 11)})
    done = network.propagate(between=local)
    assert done.conflicts == 1 and {(c[2], c[3]) for c in done.commits} == {("A", "C")}
    assert network.propagate().conflicts == 0
    check(network, central)


def test_many_versions_are_written_as_one(made, monkeypatch):
    from siteshard.operators import network as module

    monkeypatch.setattr(module, "COMPACT", 2)
    network, central = made
    for v in range(3):
        assert submit(network, central, "A", "item", {(0, "A", v)}, {(0, "A", v + 1)}) is None
    network.propagate()
    assert len(network.stores["A"].manifest()["tables"]["item"]) == 1
    check(network, central)
