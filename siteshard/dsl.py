"""The rule language: text to RuleSet.

    scheme regions; sites 'AFRICA', 'ASIA' hub 'HUB';
    keyed customer (c_custkey);
    own customer by via org_unit on (c_nationkey = unit) yielding owner;
    ship customer to listed;
    ship orders to via customer on (o_custkey = c_custkey) lookup customer_ship on (c_custkey = custkey);
"""

from __future__ import annotations

import re

from siteshard.rules import Hop, OwnDirect, OwnEntire, OwnPath, OwnSql, RuleSet, ShipAll, ShipListed, ShipLookup, ShipSql

_TOKEN = re.compile(r"\s*(?:(--[^\n]*)|('(?:[^']|'')*')|([A-Za-z_][A-Za-z_0-9]*)|([(),=;]))")


def tokens(text: str) -> list[str]:
    out, at = [], 0
    text = text.rstrip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read rules at: {text[at:at + 30]!r}")
        at = m.end()
        if not m[1]:
            out.append(m[2] or m[3] or m[4])
    return out


class _Reader:
    def __init__(self, text: str) -> None:
        self.tokens, self.at = tokens(text), 0

    def peek(self) -> str:
        return self.tokens[self.at] if self.at < len(self.tokens) else ""

    def take(self, *wanted: str) -> str:
        got = self.peek()
        if not got or (wanted and got not in wanted):
            raise ValueError(f"expected {' or '.join(wanted) or 'a word'}, found {got or 'the end'!r}")
        self.at += 1
        return got

    def name(self) -> str:
        got = self.take()
        if not re.fullmatch(r"[A-Za-z_]\w*", got):
            raise ValueError(f"expected a name, found {got!r}")
        return got

    def string(self) -> str:
        got = self.take()
        if got[0] != "'":
            raise ValueError(f"expected a string, found {got!r}")
        return got[1:-1].replace("''", "'")

    def skip(self, word: str) -> bool:
        if self.peek() == word:
            self.at += 1
            return True
        return False

    def pairs(self) -> tuple[tuple[str, str], ...]:
        self.take("(")
        out = []
        while True:
            left = self.name()
            self.take("=")
            out.append((left, self.name()))
            if self.take(",", ")") == ")":
                return tuple(out)

    def path(self) -> tuple[Hop, ...]:
        hops = []
        while True:
            table = self.name()
            self.take("on")
            hops.append(Hop(table, self.pairs()))
            if not self.skip("then"):
                return tuple(hops)


def parse(text: str) -> RuleSet:
    """Raises ValueError with what was expected where the text is wrong."""
    r = _Reader(text)
    r.take("scheme")
    rules = RuleSet(r.name(), (), None, {})
    r.take(";")
    r.take("sites")
    if r.skip("from"):
        table = r.name()
        r.take("(")
        rules.sites_from = (table, r.name())
        r.take(")")
    else:
        sites = [r.string()]
        while r.skip(","):
            sites.append(r.string())
        rules.sites = tuple(sites)
    if r.skip("hub"):
        rules.hub = r.string()
    r.take(";")
    while r.peek():
        what, tab = r.take("keyed", "own", "ship"), r.name()
        if what == "keyed":
            r.take("(")
            columns = [r.name()]
            while r.take(",", ")") == ",":
                columns.append(r.name())
            rules.keys[tab] = tuple(columns)
        elif what == "own":
            if tab in rules.own:
                raise ValueError(f"{tab} has two rules of ownership")
            r.take("by")
            kind = r.take("site", "dictionary", "column", "via", "sql")
            if kind == "site":
                rules.own[tab] = OwnEntire(r.string())
            elif kind == "dictionary":
                rules.own[tab] = OwnEntire()
            elif kind == "column":
                rules.own[tab] = OwnDirect(r.name())
            elif kind == "sql":
                rules.own[tab] = OwnSql(r.string())
            else:
                hops = r.path()
                r.take("yielding")
                rules.own[tab] = OwnPath(hops, r.name())
        else:
            r.take("to")
            kind = r.take("all", "listed", "lookup", "via", "sql")
            if kind == "all":
                rule = ShipAll()
            elif kind == "listed":
                rule = ShipListed(tab)
            elif kind == "sql":
                text_, _ = r.string(), r.take("at")
                rule = ShipSql(text_, r.string())
            else:
                hops = ()
                if kind == "via":
                    hops = r.path()
                    r.take("lookup")
                lookup, _ = r.name(), r.take("on")
                rule = ShipLookup(lookup, r.pairs(), hops)
            rules.ship.setdefault(tab, []).append(rule)
        r.take(";")
    for tab in rules.ship:
        if tab not in rules.own:
            raise ValueError(f"{tab} is shipped but not owned")
    return rules
