"""The propagation application: local databases in site stores, guarded commits with logs and cascades, rounds of propagation.

All sites are worked on in one plan; each has a store of its own, whose manifest says which files it sees. A table at a site is a
list of versions: a first one and small ones after it that hold changed rows only, newest last. A commit adds what it changes.
A log holds each changed image of an owned row once; deletes are stamped with the recipients that they had in the state before,
inserts are judged when extracted. A round replaces or deletes each affected row at each recipient by what supports it now, so
that overlapping rules, repeated rounds and order within a round do no harm. Log numbers are given at commit, not by a clock.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StringType, StructType

from siteshard.operators import verify
from siteshard.operators.changes import cascade, tag
from siteshard.plans import extraction
from siteshard.plans.compiler import dependants
from siteshard.plans.ownership import owner_of
from siteshard.plans.shipping import local_rows, own_columns, recipients_of
from siteshard.rules import Hop, OwnDirect, OwnPath, OwnSql, RuleSet, ShipLookup, ShipSql, order
from siteshard.schemes import Database
from siteshard.sources.store import CommitConflict, SiteStore, two_phase

#: Versions of a table at a site from which on they are written as one.
COMPACT = 8
UNITS = ("table", "txn", "all")


@dataclass(frozen=True)
class Refused:
    """A change that the guard turned back."""

    foreign: int


@dataclass
class Round:
    """What a round did: commits as (unit, tables, sender, recipient, rows), commits lost to local ones, rows that must be done again."""

    commits: list[tuple[str, str, str, str, int]] = field(default_factory=list)
    conflicts: int = 0
    redone: int = 0

    @property
    def rows(self) -> int:
        return sum(c[4] for c in self.commits)


def reached(db: Database, rules: RuleSet, tab: str, changed: str, rows: DataFrame) -> DataFrame:
    """Rows of tab whose shipping reads the given rows of another table, followed back along the foreign keys."""
    parts = []
    for rule in rules.ship.get(tab, []):
        if not isinstance(rule, ShipLookup):
            continue
        steps = [*[(h.table, h.pairs) for h in rule.hops], (rule.lookup, rule.pairs)]
        at = next((n for n, (t, _) in enumerate(steps) if t == changed), None)
        if at is None:
            continue
        found = rows
        for n in range(at, -1, -1):
            here = db[steps[n - 1][0]] if n else db[tab]
            keys = found.select(*[F.col(b).alias(f"_r{i}") for i, (_, b) in enumerate(steps[n][1])]).distinct()
            found = here.join(keys, [F.col(a) == F.col(f"_r{i}") for i, (a, _) in enumerate(steps[n][1])], "left_semi")
        parts.append(found)
    if not parts:
        return db[tab].where("false")
    return reduce(DataFrame.unionByName, parts).dropDuplicates(list(rules.keys[tab]))


class Network:
    """The sites of a rule set under one root folder."""

    def __init__(self, spark: SparkSession, root: str, rules: RuleSet, manifests: str | None = None) -> None:
        self.spark, self.root, self.rules = spark, root, rules
        self.sites = rules.everyone()
        home = manifests or root
        self.stores = {s: SiteStore(spark, f"{home}/sites/{s.replace(' ', '_')}") for s in self.sites}
        self.schemas: dict[str, StructType] = {}
        self.last: Round | None = None

    def fork(self, manifests: str) -> Network:
        """Another network that starts from what all sites see now; the files are shared, as none is ever changed."""
        out = Network(self.spark, self.root, self.rules, manifests)
        out.schemas = dict(self.schemas)
        for site, store in out.stores.items():
            now = self.stores[site].manifest()
            now.pop("decision", None)
            store._claim(now["version"])
            store._put(f"{store.root}/manifests/{now['version']}", json.dumps(now))
        return out

    # Files.

    def _write(self, kind: str, df: DataFrame, by: list[str]) -> tuple[str, dict[str, int]]:
        """df, with the columns by in folders, in one job; its path and the rows of each site (the first of by)."""
        path = f"{self.root}/{kind}/{uuid.uuid4().hex}"
        df.hint("rebalance", *[F.col(c) for c in by]).write.partitionBy(*by).parquet(path)
        store = next(iter(self.stores.values()))
        there = [s for s in self.sites if store.exists(f"{path}/{by[0]}={s}")]
        if not there:
            return path, {}
        rows = self.spark.read.schema(df.schema).parquet(path).groupBy(by[0]).agg(F.count("*").alias("n")).collect()  # a row per site
        return path, {r[0]: r["n"] for r in rows}

    def _versions(self, tab: str, manifests: dict[str, dict]) -> DataFrame:
        """Rows of all sites, every version: columns, _op, _owner, _site, _at (number of the version at the site). One scan for each file set.

        A version is a path, or path#sender: of the files of a round only those of one sender.
        """
        wide = StructType([*self.schemas[tab].fields]).add("_op", "string").add("_owner", "string").add("_site", "string")
        places: dict[str, dict[str, int]] = {}
        for site, now in manifests.items():
            for n, version in enumerate(now["tables"].get(tab, [])):
                path, _, sender = version.partition("#")
                places.setdefault(path, {})[f"{site}#{sender}"] = n
        out = None
        for path, at in places.items():
            numbers = F.create_map(*[F.lit(x) for pair in at.items() for x in pair])
            found = F.coalesce(F.try_element_at(numbers, F.concat("_site", F.lit("#"), "_owner")), F.try_element_at(numbers, F.concat("_site", F.lit("#"))))
            sites = sorted({k.partition("#")[0] for k in at})
            one = self.spark.read.schema(wide).parquet(path).where(F.col("_site").isin(sites)).withColumn("_at", found).where("_at is not null")
            out = one if out is None else out.unionByName(one)
        return self.spark.createDataFrame([], wide).withColumn("_at", F.lit(0)) if out is None else out

    def _now(self) -> dict[str, dict]:
        return {s: st.manifest() for s, st in self.stores.items()}

    def held_all(self, tab: str, manifests: dict[str, dict] | None = None) -> DataFrame:
        """What all sites hold: columns, _owner, _site. Of each key at a site the newest version counts."""
        manifests = manifests or self._now()
        every = self._versions(tab, manifests)
        key = ["_site", *self.rules.keys[tab]]
        named = [F.col(c) for c in (*self.schemas[tab].names, "_owner", "_site")]
        if all(len(m["tables"].get(tab, [])) <= 1 for m in manifests.values()):
            return every.where("_op = 'i'").select(*named)
        changed = every.where("_at > 0").groupBy(*key).agg(F.max_by(F.struct(*[F.col(c) for c in every.columns if c not in key]), "_at").alias("x")).select(*key, "x.*")
        kept = every.where("_at = 0").join(changed.select(*[F.col(c).alias(f"_c{i}") for i, c in enumerate(key)]), [F.col(c).eqNullSafe(F.col(f"_c{i}")) for i, c in enumerate(key)], "left_anti")
        return kept.select(*named).unionByName(changed.where("_op = 'i'").select(*named))

    def compact(self) -> None:
        """Write as one what has become many versions: a table whose changes at some site are COMPACT or more."""
        for tab in self.rules.own:
            now = self._now()
            many = [s for s, m in now.items() if len({v.partition("#")[0] for v in m["tables"].get(tab, [])}) > COMPACT]
            if not many:
                continue
            rows = self.held_all(tab, now).where(F.col("_site").isin(many)).withColumn("_op", F.lit("i"))
            path, there = self._write(f"data/{tab}", rows, ["_site", "_owner"])
            for site in many:
                if site in there:
                    self.stores[site].decide(now[site], replaced={tab: path})

    def held(self, site: str, tab: str, manifests: dict[str, dict] | None = None) -> DataFrame:
        """Rows at a site with _owner."""
        return self.held_all(tab, manifests).where(F.col("_site") == site).drop("_site")

    def local(self, site: str, manifests: dict[str, dict] | None = None) -> Database:
        """What one site can see: its local database."""
        return Database(self.spark, "/none", {t: self.held(site, t, manifests).select(*self.schemas[t].names) for t in self.rules.own})

    def owned(self) -> Database:
        """All that anybody owns: the owners' fragments, which together are the central database."""
        now = self._now()
        return Database(self.spark, "/none", {t: self.held_all(t, now).where(F.col("_site") == F.col("_owner")).select(*self.schemas[t].names) for t in self.rules.own})

    def log_schema(self, tab: str) -> StructType:
        return StructType([*self.schemas[tab].fields]).add("_op", "string").add("_seq", "long").add("_txn", "string").add("_ts", "timestamp").add("_recipients", ArrayType(StringType())).add("owner", "string")

    def log(self, tab: str) -> DataFrame:
        """The logs of all owners: columns of the table, owner, _seq, _txn, _ts, _op, _recipients."""
        wide = self.log_schema(tab)
        paths: dict[str, list[str]] = {}
        for site, store in self.stores.items():
            for path in store.manifest()["tables"].get(f"log_{tab}", []):
                paths.setdefault(path, []).append(site)
        parts = [self.spark.read.schema(wide).parquet(path).where(F.col("owner").isin(sites)) for path, sites in paths.items()]
        return reduce(DataFrame.unionByName, parts) if parts else self.spark.createDataFrame([], wide)

    # Local changes.

    def bootstrap(self, central: Database) -> None:
        """Initial distribution: every site gets what it owns and what the others export to it; one job for each table."""
        staged: dict[str, tuple[str, dict[str, int]]] = {}
        for tab in self.rules.own:
            self.schemas[tab] = central[tab].schema
            here = local_rows(central, self.rules, tab).select(*own_columns(central[tab]), F.lit("i").alias("_op"), F.col("owner").alias("_owner"), F.col("site").alias("_site"))
            staged[tab] = self._write(f"data/{tab}", here, ["_site", "_owner"])
        for site, store in self.stores.items():
            store.decide(store.manifest(), replaced={t: path for t, (path, rows) in staged.items() if rows.get(site)}, offsets={"seq": 0})

    def judge(self, changes: dict[str, DataFrame], before: Database, after: Database) -> DataFrame:
        """(_txn): transactions with a foreign image, over all tables they change."""
        bad = [tag(self.rules, t, df, before, after).where("foreign").select("_txn") for t, df in changes.items()]
        return reduce(DataFrame.unionByName, bad).distinct()

    def commit(self, changes: dict[str, DataFrame], between: Callable[[str], None] = lambda step: None) -> dict[str, int]:
        """Many transactions of many sites at once: {table: images (columns, _op, _seq, _txn, _ts, submitted_at)}.

        The guard judges each transaction as a whole. State, logs and cascades of all that pass are seen at once. Returns images
        {asked, refused} and rows logged {log <table>}.
        """
        rules = self.rules
        base = self._now()
        before = self.owned()
        changes = {t: self._fixed(changes[t]) for t in order(rules) if t in changes}
        loose = [t for t, df in changes.items() if not self._steady(t, df)]
        asked_after = before.put(**{**before.tables, **{t: self._after(before[t], t, changes[t]) for t in loose}}) if loose else before
        bad = self._fixed(self.judge(changes, before, asked_after))
        good = {t: self._fixed(df.join(bad, "_txn", "left_anti")) for t, df in changes.items()}
        out = {"asked": sum(df.count() for df in changes.values())}
        out["refused"] = out["asked"] - sum(df.count() for df in good.values())
        after = before.put(**{**before.tables, **{t: self._after(before[t], t, good[t]) for t in loose}}) if loose else before
        appended: dict[str, dict[str, str]] = {s: {} for s in self.sites}
        top = 0
        for tab, images in good.items():
            key, names = list(rules.keys[tab]), self.schemas[tab].names
            top = max(top, images.agg(F.coalesce(F.max("_seq"), F.lit(0))).collect()[0][0])
            net = images.groupBy(*key).agg(F.max_by(F.struct(*[F.col(c) for c in names if c not in key], "_op", "submitted_at"), "_seq").alias("x")).select(*key, "x.*")
            self._add(appended, tab, net.select(*names, "_op", F.col("submitted_at").alias("_owner"), F.col("submitted_at").alias("_site")))
            if rules.ship.get(tab):
                sent = recipients_of(before, rules, tab, owner_of(before, rules, tab, images.where("_op = 'd'").select(*key, *self._read(tab)).distinct(), few=True), few=True)
                to = sent.groupBy(*key).agg(F.collect_set("recipient").alias("_recipients"))
                logged = images.join(to, key, "left").withColumn("_recipients", F.when(F.col("_op") == "d", F.coalesce("_recipients", F.array().cast("array<string>"))))
                out[f"log {tab}"] = self._log(appended, tab, logged.withColumnRenamed("submitted_at", "owner"))
        for tab in loose:
            touched = good[tab].select(*self.schemas[tab].names)
            for child in dependants(rules, tab):
                moved = self._cascaded(child, tab, touched, before, after)
                n = self._log(appended, child, moved.withColumn("_seq", F.lit(top).cast("long")))
                out[f"log {child}"] = out.get(f"log {child}", 0) + n
        units = [(self.stores[s], base[s], {"extra": self._extended(base[s], parts), "offsets": {"seq": max(top, base[s]["offsets"].get("seq", 0) + 1)}}) for s, parts in appended.items() if parts]
        if not two_phase(units, between):
            raise CommitConflict("a site has moved on")
        return out

    def _steady(self, tab: str, images: DataFrame) -> bool:
        """Whether images only update rows, and no column that a rule reads: nothing that others decide by changes then."""
        read = {*self.rules.keys[tab]}
        for other, own in self.rules.own.items():
            steps = [own.hops] if isinstance(own, OwnPath) else []
            steps += [(*r.hops, Hop(r.lookup, r.pairs)) for r in self.rules.ship.get(other, []) if isinstance(r, ShipLookup)]
            for hops in steps:
                here = other
                for hop in hops:
                    read |= {a for a, _ in hop.pairs if here == tab} | {b for _, b in hop.pairs if hop.table == tab}
                    here = hop.table
            if isinstance(own, OwnPath) and own.hops[-1].table == tab or isinstance(own, OwnDirect) and other == tab:
                read.add(own.column)
        if tab in ("owner_of_table", "table_ship") or any(isinstance(r, ShipLookup) and r.lookup == tab for rs in self.rules.ship.values() for r in rs):
            return False
        if isinstance(self.rules.own[tab], OwnSql) or any(isinstance(r, ShipSql) for r in self.rules.ship.get(tab, [])):
            read |= set(self.schemas[tab].names) if dependants(self.rules, tab) and not isinstance(self.rules.own[tab], OwnPath) else set()
        rest = sorted(read - {*self.rules.keys[tab]})
        values = F.struct(*[F.col(c) for c in rest]) if rest else F.lit(0)
        per = images.groupBy(*self.rules.keys[tab]).agg(F.min(values).alias("a"), F.max(values).alias("b"), F.count_if(F.col("_op") == "d").alias("d"), F.count_if(F.col("_op") == "i").alias("i"))
        return per.where((F.col("d") != F.col("i")) | ~F.col("a").eqNullSafe(F.col("b"))).isEmpty()

    def submit(self, site: str, tab: str, before: DataFrame, after: DataFrame, guarded: bool = True) -> Refused | None:
        """One transaction on one table at one site. Unguarded: nothing is judged, logged or cascaded, as in a central database."""
        seq = self.stores[site].manifest()["offsets"].get("seq", 0) + 1
        names = self.schemas[tab].names
        mark = lambda df, op: df.select(*names).withColumn("_op", F.lit(op)).withColumn("_seq", F.lit(seq + (op == "i")).cast("long"))
        asked = mark(before, "d").unionByName(mark(after, "i")).withColumn("_txn", F.lit(uuid.uuid4().hex)).withColumn("_ts", F.current_timestamp()).withColumn("submitted_at", F.lit(site))
        if not guarded:
            appended: dict[str, dict[str, str]] = {s: {} for s in self.sites}
            base = self.stores[site].manifest()
            net = self._fixed(asked).groupBy(*self.rules.keys[tab]).agg(F.max_by(F.struct(*[F.col(c) for c in names if c not in self.rules.keys[tab]], "_op"), "_seq").alias("x")).select(*self.rules.keys[tab], "x.*")
            self._add(appended, tab, net.select(*names, "_op", F.lit(site).alias("_owner"), F.lit(site).alias("_site")))
            self.stores[site].decide(base, extra=self._extended(base, appended[site]))
            return None
        done = self.commit({tab: self._fixed(asked)})
        return Refused(done["refused"]) if done["refused"] else None

    def _fixed(self, df: DataFrame) -> DataFrame:
        """A few rows, written and read back, so that nothing computes them again."""
        path = f"{self.root}/scratch/{uuid.uuid4().hex}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def _after(self, held: DataFrame, tab: str, images: DataFrame) -> DataFrame:
        """A table after the images, the last of each key deciding."""
        key, names = list(self.rules.keys[tab]), self.schemas[tab].names
        net = images.groupBy(*key).agg(F.max_by(F.struct(*[F.col(c) for c in names if c not in key], "_op"), "_seq").alias("x")).select(*key, "x.*")
        return held.join(net.select(*key), key, "left_anti").select(*names).unionByName(net.where("_op = 'i'").select(*names))

    def _read(self, tab: str) -> list[str]:
        """Columns beside the key that ownership or shipping of a table may read."""
        return [c for c in self.schemas[tab].names if c not in self.rules.keys[tab]]

    def _add(self, appended: dict[str, dict[str, str]], tab: str, rows: DataFrame) -> int:
        path, there = self._write(f"data/{tab}", rows, ["_site", "_owner"])
        for site in there:
            appended[site][tab] = path
        return sum(there.values())

    def _log(self, appended: dict[str, dict[str, str]], tab: str, rows: DataFrame) -> int:
        names = [*self.schemas[tab].names, "_op", "_seq", "_txn", "_ts", "_recipients", "owner"]
        path, there = self._write(f"log/{tab}", rows.select(*names), ["owner"])
        for site in there:
            appended[site].setdefault(f"log_{tab}", path)
            if appended[site][f"log_{tab}"] != path:
                appended[site][f"log_{tab}"] += ";" + path
        return sum(there.values())

    @staticmethod
    def _extended(base: dict, parts: dict[str, str]) -> dict:
        return {"tables": {**base["tables"], **{n: [*base["tables"].get(n, []), *p.split(";")] for n, p in parts.items()}}}

    def _cascaded(self, child: str, changed: str, rows: DataFrame, before: Database, after: Database) -> DataFrame:
        """Log rows of child that changed rows of another table cause; deletes stamped, inserts to be judged."""
        key = list(self.rules.keys[child])
        rows = self._fixed(rows)
        touched = self._fixed(reached(before, self.rules, child, changed, rows).unionByName(reached(after, self.rules, child, changed, rows)).dropDuplicates(key))
        moved = self._fixed(cascade(self.rules, child, touched, before, after))
        gone = moved.where("op = 'd'").groupBy(*key).agg(F.collect_set("recipient").alias("_recipients")).withColumn("_op", F.lit("d"))
        come = moved.where("op = 'i'").select(*key).distinct().withColumn("_recipients", F.lit(None).cast("array<string>")).withColumn("_op", F.lit("i"))
        marked = gone.unionByName(come).join(touched, key)
        return owner_of(after, self.rules, child, marked, few=True).where("owner is not null").withColumn("_txn", F.lit(None).cast("string")).withColumn("_ts", F.current_timestamp())

    # Propagation.

    def offsets(self) -> DataFrame:
        """(tab, sender, recipient, last_seq): how far each recipient has had each log."""
        rows = [(name.split(" ", 1)[0], name.split(" ", 1)[1], site, at) for site, st in self.stores.items() for name, at in st.manifest()["offsets"].items() if " " in name]
        return self.spark.createDataFrame(rows, "tab string, sender string, recipient string, last_seq long")

    def extracted(self, tab: str, upto: int | None = None, senders: list[str] | None = None, recipients: list[str] | None = None) -> DataFrame:
        """Log rows that recipients have not had, with recipient, by the rewritten form on the owners' state now."""
        pairs = [(s, r) for s in senders or self.sites for r in recipients or self.sites if s != r]
        had = {(r, s): self.stores[r].manifest()["offsets"].get(f"{tab} {s}", 0) for s, r in pairs}
        at = self.spark.createDataFrame([(s, r, had[r, s]) for s, r in pairs], "_s string, _r string, _had long")
        log = self.log(tab).where(F.col("_seq") > (min(had.values()) if had else 0))
        log = log if upto is None else log.where(F.col("_seq") <= upto)
        sent = extraction.rewritten(self.owned(), self.rules, tab, log)
        return sent.join(F.broadcast(at), (F.col("owner") == F.col("_s")) & (F.col("recipient") == F.col("_r")) & (F.col("_seq") > F.col("_had"))).drop("_s", "_r", "_had")

    def monitor(self) -> DataFrame:
        """(tab, sender, recipient, pending, oldest, since): log rows that recipients have not had, their least number and time."""
        parts = [self.extracted(t).groupBy(F.lit(t).alias("tab"), F.col("owner").alias("sender"), "recipient").agg(F.count("*").alias("pending"), F.min("_seq").alias("oldest"), F.min("_ts").alias("since")) for t in self.rules.ship if self._logged(t)]
        return reduce(DataFrame.unionByName, parts) if parts else self.spark.createDataFrame([], "tab string, sender string, recipient string, pending long, oldest long, since timestamp")

    def _logged(self, tab: str) -> bool:
        return any(f"log_{tab}" in st.manifest()["tables"] for st in self.stores.values())

    def pending(self) -> dict[tuple[str, str, str], int]:
        """{(table, sender, recipient): log rows}; a row per pair and table on the driver."""
        return {(r["tab"], r["sender"], r["recipient"]): r["pending"] for r in self.monitor().collect()}

    def whole_upto(self, mark: int) -> int:
        """The largest log number, at most mark, that parts no transaction."""
        logs = [self.log(t).where("_txn is not null").select("_txn", "_seq") for t in self.rules.ship if self._logged(t)]
        spans = self._fixed(reduce(DataFrame.unionByName, logs).groupBy("_txn").agg(F.min("_seq").alias("a"), F.max("_seq").alias("b")))
        while True:
            first = spans.where((F.col("a") <= mark) & (F.col("b") > mark)).agg(F.min("a")).collect()[0][0]
            if first is None:
                return mark
            mark = first - 1

    def propagate(self, senders: list[str] | None = None, recipients: list[str] | None = None, tabs: list[str] | None = None, unit: str = "table", upto: int | None = None, between: Callable[[str], None] = lambda step: None) -> Round:
        """One round; senders or recipients alone give an export or an import on demand.

        unit: what is committed at once. table: one table, sender and recipient. txn: all tables of a sender and recipient, up to a
        log number that parts no transaction. all: everything. Pairs with nothing pending commit nothing but their offset.
        A commit that a local one on the same table overtakes is left to the next round. between is called with 'staged' before
        commits.
        """
        assert unit in UNITS
        upto = self.whole_upto(2**62 if upto is None else upto) if unit == "txn" and any(map(self._logged, self.rules.ship)) else upto
        base = self._now()
        marks = {s: base[s]["offsets"].get("seq", 0) if upto is None else min(upto, base[s]["offsets"].get("seq", 0)) for s in self.sites}
        work: dict[tuple[str, str, str], tuple[str, int]] = {}
        todo = [t for t in (tabs or list(self.rules.ship)) if self._logged(t)]
        state = self.owned()
        for tab in todo:
            key, names = list(self.rules.keys[tab]), self.schemas[tab].names
            affected = self._fixed(self.extracted(tab, upto, senders, recipients).select(*key, F.col("owner").alias("_owner"), F.col("recipient").alias("_site")).distinct())
            rows = state[tab].join(affected.select(*key).distinct(), key, "left_semi")
            now = recipients_of(state, self.rules, tab, owner_of(state, self.rules, tab, rows, few=True), few=True).withColumnRenamed("recipient", "_site").withColumnRenamed("owner", "_owner")
            supported = affected.join(now.withColumn("_there", F.lit(1)), [*key, "_owner", "_site"], "left").select(*names, F.when(F.col("_there").isNull(), "d").otherwise("i").alias("_op"), "_owner", "_site")
            path = f"{self.root}/data/{tab}/{uuid.uuid4().hex}"
            supported.hint("rebalance", F.col("_site"), F.col("_owner")).write.partitionBy("_site", "_owner").parquet(path)
            if any(next(iter(self.stores.values())).exists(f"{path}/_site={s}") for s in self.sites):
                for r in self.spark.read.schema(supported.schema).parquet(path).groupBy("_site", "_owner").agg(F.count("*").alias("n")).collect():  # a row per pair of sites
                    work[tab, r["_owner"], r["_site"]] = (path, r["n"])
        between("staged")
        done = self._decide(work, base, marks, todo, senders, recipients, unit)
        for tab in todo:
            for site in sorted({c[3] for c in done.commits if tab in c[1].split(",")} & set(self.sites) or ({r for t, _, r in work if t == tab} if unit == "all" and done.commits else set())):
                self._import_cascade(tab, site, base)
        self.compact()
        return done

    def _import_cascade(self, tab: str, site: str, base: dict[str, dict]) -> None:
        """Imported rows pass no guard and no log of their own table, but where rules of others read them (a lookup that another site
        owns), the site's own rows that depend on them are logged, by what the site holds before and after."""
        for child in [c for c in dependants(self.rules, tab) if verify.reads_imports(self.rules, c, tab)]:
            new = [v for v in self.stores[site].manifest()["tables"].get(tab, []) if v not in base[site]["tables"].get(tab, [])]
            rows = self._versions(tab, {site: {"tables": {tab: new}}}).select(*self.schemas[tab].names)
            before, after = self.local(site, base), self.local(site)
            full = before[tab].unionByName(after[tab]).join(rows.select(*self.rules.keys[tab]), list(self.rules.keys[tab]), "left_semi")
            now = self.stores[site].manifest()
            seq = now["offsets"].get("seq", 0) + 1
            moved = self._cascaded(child, tab, full, before, after).where(F.col("owner") == site).withColumn("_seq", F.lit(seq).cast("long"))
            appended: dict[str, dict[str, str]] = {s: {} for s in self.sites}
            if self._log(appended, child, moved):
                self.stores[site].decide(now, extra=self._extended(now, appended[site]), offsets={"seq": seq})

    def _decide(self, work: dict[tuple[str, str, str], tuple[str, int]], base: dict[str, dict], marks: dict[str, int], tabs: list[str], senders: list[str] | None, recipients: list[str] | None, unit: str) -> Round:
        done = Round()
        pairs = [(s, r) for r in recipients or self.sites for s in senders or self.sites if s != r]
        if unit == "all":
            units = []
            for r in dict.fromkeys(r for _, r in pairs):
                mine = {(t, s): work.get((t, s, r)) for s, r2 in pairs if r2 == r for t in tabs}
                units.append((self.stores[r], base[r], self._parts(base[r], mine, marks, r)))
            if two_phase(units):
                done.commits = [("all", ",".join(tabs), "*", "*", sum(n for _, n in work.values()))]
            else:
                done.conflicts, done.redone = 1, sum(n for _, n in work.values())
            return done
        for s, r in pairs:
            for group in [[t] for t in tabs] if unit == "table" else [tabs]:
                mine = {(t, s): work.get((t, s, r)) for t in group}
                rows = sum(w[1] for w in mine.values() if w)
                now = self.stores[r].manifest()
                if any(now["tables"].get(t) != base[r]["tables"].get(t) and not self._ours(now, base[r], t, work) for t in group if rows):
                    done.conflicts, done.redone = done.conflicts + 1, done.redone + rows
                    continue
                try:
                    self.stores[r].decide(now, **self._parts(now, mine, marks, r))
                except CommitConflict:
                    done.conflicts, done.redone = done.conflicts + 1, done.redone + rows
                    continue
                if rows:
                    done.commits.append((unit, ",".join(group), s, r, rows))
        return done

    @staticmethod
    def _ours(now: dict, base: dict, tab: str, work: dict[tuple[str, str, str], tuple[str, int]]) -> bool:
        """Whether a table at a recipient has changed by this round's own commits only."""
        paths = {p for (t, _, _), (p, _) in work.items() if t == tab}
        return [v for v in now["tables"].get(tab, []) if v.partition("#")[0] not in paths] == base["tables"].get(tab, [])

    def _parts(self, base: dict, mine: dict[tuple[str, str], tuple[str, int] | None], marks: dict[str, int], recipient: str) -> dict:
        tables = {t: list(v) for t, v in base["tables"].items()}
        for (tab, sender), found in mine.items():
            if found:
                path = f"{found[0]}#{sender}"  # of a round's files only those of the sender
                tables[tab] = [*tables.get(tab, []), path]
        return {"extra": {"tables": tables}, "offsets": {f"{t} {s}": max(marks[s], base["offsets"].get(f"{t} {s}", 0)) for t, s in mine}}

    # Upkeep.

    def trim(self) -> dict[str, tuple[int, int]]:
        """Drop log rows that all recipients have had: {table: (kept, dropped)}. A log whose rows all stay is not written again."""
        had = {(r["tab"], r["sender"]): r["at"] for r in self.offsets().groupBy("tab", "sender").agg(F.min("last_seq").alias("at"), F.count("*").alias("n")).where(F.col("n") >= len(self.sites) - 1).collect()}  # a row per table and site
        out = {}
        for tab in self.rules.ship:
            floor = {s: at for (t, s), at in had.items() if t == tab}
            if not floor or not self._logged(tab):
                continue
            now, log = self._now(), self.log(tab)
            at = F.coalesce(F.try_element_at(F.create_map(*[F.lit(x) for pair in floor.items() for x in pair]), F.col("owner")), F.lit(0))
            n = log.agg(F.count_if(F.col("_seq") > at).alias("kept"), F.count_if(F.col("_seq") <= at).alias("dropped")).collect()[0]
            out[tab] = (n["kept"], n["dropped"])
            if not n["dropped"]:
                continue
            path, there = self._write(f"log/{tab}", log.where(F.col("_seq") > at), ["owner"])
            for site in floor:
                tables = {**now[site]["tables"], f"log_{tab}": [path] if site in there else []}
                self.stores[site].decide(now[site], extra={"tables": tables})
        return out

    def full_refresh(self, tab: str) -> int:
        """Send every recipient its whole fragment again, in place of increments. Returns the rows sent."""
        state, now = self.owned(), self._now()
        sent = recipients_of(state, self.rules, tab).select(*self.schemas[tab].names, F.lit("i").alias("_op"), F.col("owner").alias("_owner"), F.col("recipient").alias("_site"))
        own = self.held_all(tab, now).where(F.col("_site") == F.col("_owner")).withColumn("_op", F.lit("i"))
        path, there = self._write(f"data/{tab}", sent.unionByName(own), ["_site", "_owner"])
        for site, store in self.stores.items():
            marks = {f"{tab} {s}": now[s]["offsets"].get("seq", 0) for s in self.sites if s != site}
            store.decide(now[site], extra={"tables": {**now[site]["tables"], tab: [path] if site in there else []}}, offsets=marks)
        return sent.count()

    def reconfigure(self, change: Callable[[Database], Database], between: Callable[[str], None] = lambda step: None) -> DataFrame:
        """Change frozen dictionaries, and with them who owns what: (tab, from_owner, to_owner, n).

        Drain: rounds until nothing is pending, so that no change is in flight. Swap: every site's tables by the new rules and
        the new dictionaries are staged. Move: all sites change over in one commit, their offsets set to the logs' ends. Until
        then nothing is seen of it, and after a crash it can start again.
        """
        for _ in range(len(self.rules.own) + 1):
            if not self.pending():
                break
            self.propagate()
        now, central = self._now(), self.owned()
        after = change(central)
        moved = []
        staged: dict[str, tuple[str, dict[str, int]]] = {}
        for tab in self.rules.own:
            key = list(self.rules.keys[tab])
            old, new = (owner_of(d, self.rules, tab, d[tab].withColumnsRenamed({"owner": "_own_owner"})).select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(key)], F.col("owner").alias(n)) for d, n in ((central, "from_owner"), (after, "to_owner")))
            both = old.join(new, [f"_k{i}" for i in range(len(key))], "full_outer").where(~F.col("from_owner").eqNullSafe(F.col("to_owner")))
            moved.append(both.groupBy(F.lit(tab).alias("tab"), "from_owner", "to_owner").agg(F.count("*").alias("n")))
            here = local_rows(after, self.rules, tab).select(*own_columns(after[tab]), F.lit("i").alias("_op"), F.col("owner").alias("_owner"), F.col("site").alias("_site"))
            staged[tab] = self._write(f"data/{tab}", here, ["_site", "_owner"])
        moves = self._fixed(reduce(DataFrame.unionByName, moved))
        units = []
        for site, store in self.stores.items():
            tables = {**now[site]["tables"], **{t: [path] if rows.get(site) else [] for t, (path, rows) in staged.items()}}
            marks = {f"{t} {s}": now[s]["offsets"].get("seq", 0) for t in self.rules.ship for s in self.sites if s != site}
            units.append((store, now[site], {"extra": {"tables": tables}, "offsets": marks}))
        if not two_phase(units, between):
            raise CommitConflict("a site changed something meanwhile")
        return moves

    def remote_update(self, changes: dict[str, DataFrame], via: str, vote: Callable[[str, DataFrame], DataFrame] | None = None) -> dict[str, int]:
        """Changes of rows that other sites own, submitted at submitted_at.

        owner: each owner is asked for its part, which it runs as a transaction of its own. two_phase: the transactions stay
        whole; every owner prepares its part, or votes against it, and one vote against aborts the transaction everywhere. vote:
        from a table's name and images (with owner) to those that the owner refuses. Returns what commit() returns.
        """
        assert via in ("owner", "two_phase")
        state = self.owned()
        owned = {t: self._fixed(owner_of(state, self.rules, t, df, few=True)) for t, df in changes.items()}
        if vote is not None:
            against = self._fixed(reduce(DataFrame.unionByName, [vote(t, df).select("_txn", "owner") for t, df in owned.items()]).distinct())
            by = ["_txn", "owner"] if via == "owner" else ["_txn"]
            owned = {t: df.join(against.select(*by).distinct(), by, "left_anti") for t, df in owned.items()}
        sent = {t: df.withColumn("submitted_at", F.coalesce("owner", "submitted_at")) for t, df in owned.items()}
        if via == "owner":
            sent = {t: df.withColumn("_txn", F.concat_ws(" ", "_txn", "owner")) for t, df in sent.items()}
        return self.commit({t: self._fixed(df.drop("owner")) for t, df in sent.items()})
