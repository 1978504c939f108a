"""Declarative rules: who owns which row of a table, and which owned rows are copied to whom."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Hop:
    """A step along a foreign key: (column here, column there) pairs."""

    table: str
    pairs: tuple[tuple[str, str], ...]


@dataclass(frozen=True)
class OwnEntire:
    """One site owns the table. site None: read from the dictionary of owners when the plan is made."""

    site: str | None = None


@dataclass(frozen=True)
class OwnDirect:
    column: str


@dataclass(frozen=True)
class OwnPath:
    """The owner stands in a column of the table at the end of a chain of foreign keys (one hop: a lookup)."""

    hops: tuple[Hop, ...]
    column: str


@dataclass(frozen=True)
class OwnSql:
    """Any SQL expression of the row that gives a site; its correctness is the author's."""

    text: str


@dataclass(frozen=True)
class ShipAll:
    pass


@dataclass(frozen=True)
class ShipListed:
    """To the recipients listed for the table and the sender."""

    tab: str


@dataclass(frozen=True)
class ShipLookup:
    """To the recipients that a lookup of (row key, sender, recipient) names, itself reached over zero or more hops.

    sender, recipient: the lookup's columns. A lookup that is shipped itself must not name them owner, recipient or site.
    """

    lookup: str
    pairs: tuple[tuple[str, str], ...]
    hops: tuple[Hop, ...] = ()
    sender: str = "sender"
    recipient: str = "recipient"


@dataclass(frozen=True)
class ShipSql:
    """Rows that a SQL predicate selects, to one recipient. Only owned rows are ever taken."""

    text: str
    recipient: str


Own = OwnEntire | OwnDirect | OwnPath | OwnSql
Ship = ShipAll | ShipListed | ShipLookup | ShipSql


@dataclass
class RuleSet:
    name: str
    sites: tuple[str, ...]
    hub: str | None
    keys: dict[str, tuple[str, ...]]
    own: dict[str, Own] = field(default_factory=dict)
    ship: dict[str, list[Ship]] = field(default_factory=dict)
    #: (table, column) that lists the sites, if the rules do not name them; see schemes.with_sites.
    sites_from: tuple[str, str] | None = None

    def reads(self, tab: str) -> list[tuple[str, str, int]]:
        """(table read, kind, hops) of each table that decides ownership or shipping of tab."""
        own = self.own[tab]
        out = [(h.table, "own", n) for n, h in enumerate(own.hops, 1)] if isinstance(own, OwnPath) else []
        if isinstance(own, OwnEntire) and own.site is None:
            out.append(("owner_of_table", "own", 1))
        for rule in self.ship.get(tab, []):
            if isinstance(rule, ShipListed):
                out.append(("table_ship", "ship", 1))
            elif isinstance(rule, ShipLookup):
                out += [(h.table, "ship", n) for n, h in enumerate(rule.hops, 1)] + [(rule.lookup, "ship", len(rule.hops) + 1)]
        return out

    def check(self, columns: dict[str, dict[str, str]] | None = None) -> None:
        """Raise ValueError for an unknown table or column, a pair of columns of different types, an owner column that is no string, or a cycle.

        columns: {table: {column: type}}, types as Spark names them; integers of all widths go together.
        """
        for tab in self.own:
            for other, _, _ in self.reads(tab):
                if other not in self.own:
                    raise ValueError(f"{tab}: no rule owns {other}")
        if columns is not None:
            for tab, own in self.own.items():
                if isinstance(own, OwnDirect):
                    _typed(columns, tab, own.column, "string")
                if isinstance(own, OwnPath):
                    end = _walk(columns, tab, own.hops)
                    _typed(columns, end, own.column, "string")
                for rule in self.ship.get(tab, []):
                    if isinstance(rule, ShipLookup):
                        _walk(columns, tab, (*rule.hops, Hop(rule.lookup, rule.pairs)))
                        for name in (rule.sender, rule.recipient):
                            _typed(columns, rule.lookup, name, "string")
        order(self)

    def dictionaries(self) -> list[str]:
        """Tables owned entirely that decide ownership of others: frozen in normal operation. Lookups that decide only shipping are not."""
        read = {o for t in self.own for o, kind, _ in self.reads(t) if kind == "own"}
        return sorted(t for t in read if isinstance(self.own[t], OwnEntire))

    def only(self, tabs: list[str]) -> RuleSet:
        """The rules of tabs and of all tables that decide them."""
        wanted: set[str] = set()
        open_ = list(tabs)
        while open_:
            tab = open_.pop()
            if tab not in wanted:
                wanted.add(tab)
                open_ += [o for o, _, _ in self.reads(tab) if o in self.own]
        keep = lambda held: {t: v for t, v in held.items() if t in wanted}
        return RuleSet(self.name, self.sites, self.hub, keep(self.keys), keep(self.own), keep(self.ship), self.sites_from)

    def everyone(self) -> list[str]:
        """All sites, the hub included."""
        return [*self.sites, *([self.hub] if self.hub else [])]


_WHOLE = {"tinyint", "smallint", "int", "bigint"}


def _typed(columns: dict[str, dict[str, str]], tab: str, column: str, wanted: str | None = None) -> str:
    if tab not in columns or column not in columns[tab]:
        raise ValueError(f"no column {column} of {tab}")
    kind = columns[tab][column]
    if wanted is not None and kind != wanted:
        raise ValueError(f"{tab}.{column} is {kind}, not {wanted}")
    return kind


def _walk(columns: dict[str, dict[str, str]], tab: str, hops: tuple[Hop, ...]) -> str:
    """The table at the end of a path whose pairs are all of one type."""
    for hop in hops:
        for a, b in hop.pairs:
            left, right = _typed(columns, tab, a), _typed(columns, hop.table, b)
            if left != right and not {left, right} <= _WHOLE:
                raise ValueError(f"{tab}.{a} is {left}, {hop.table}.{b} is {right}")
        tab = hop.table
    return tab


def order(rules: RuleSet) -> list[str]:
    """Tables so that each comes after those it reads."""
    done: list[str] = []
    doing: list[str] = []

    def visit(tab: str) -> None:
        if tab in done:
            return
        if tab in doing:
            raise ValueError("rules read each other: " + " -> ".join([*doing, tab]))
        doing.append(tab)
        for other, _, _ in rules.reads(tab):
            if other in rules.own:
                visit(other)
        doing.pop()
        done.append(tab)

    for tab in sorted(rules.own):
        visit(tab)
    return done
