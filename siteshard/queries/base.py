"""Registration of queries, and the SQL tables that their oracles share."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from siteshard.schemes import Database, scheme

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

#: Named SQL tables; each may use those before it.
CTES = {
    "site_dir": "SELECT r_name AS site, 'region' AS kind FROM region UNION ALL SELECT 'HUB', 'hub'",
    "owner_of_table": "SELECT unnest(['org_unit', 'region', 'nation', 'part', 'benchmark', 'site_dir']) AS tab, 'HUB' AS owner",
    "org_unit": "SELECT n_nationkey AS unit, r_name AS owner, n_name AS name FROM nation JOIN region ON n_regionkey = r_regionkey",
    "table_ship": "SELECT unnest(['customer', 'supplier']) AS tab, r_name AS sender, 'HUB' AS recipient FROM region",
    "c_own": "SELECT customer.*, owner FROM customer LEFT JOIN org_unit ON c_nationkey = unit",
    "s_own": "SELECT supplier.*, owner FROM supplier LEFT JOIN org_unit ON s_nationkey = unit",
    "o_own": "SELECT orders.*, owner FROM orders LEFT JOIN (SELECT c_custkey, owner FROM c_own) ON o_custkey = c_custkey",
    "l_own": "SELECT lineitem.*, owner, o_custkey FROM lineitem LEFT JOIN (SELECT o_orderkey, o_custkey, owner FROM o_own) ON l_orderkey = o_orderkey",
    "e_own": "SELECT events.*, owner FROM events LEFT JOIN (SELECT c_custkey, owner FROM c_own) ON user_id = c_custkey",
    "crossing": "SELECT l.o_custkey, l.l_suppkey, l.owner AS c_owner, s.owner AS s_owner FROM l_own l JOIN s_own s ON l.l_suppkey = s.s_suppkey WHERE l_quantity >= 50 AND l_returnflag = 'R' AND l.owner <> s.owner",
    "customer_ship": "SELECT DISTINCT o_custkey AS custkey, c_owner AS sender, s_owner AS recipient FROM crossing",
    "supplier_ship": "SELECT DISTINCT l_suppkey AS suppkey, s_owner AS sender, c_owner AS recipient FROM crossing",
    "regs": "SELECT r_name, r_regionkey, lead(r_name, 1, (SELECT min(r_name) FROM region)) OVER (ORDER BY r_regionkey) AS next_name FROM region",
    "chg": "SELECT event_id, user_id AS custkey, owner, ts, event_type, CAST(round(value * 100) AS BIGINT) AS cents, CASE WHEN event_type = 'error' THEN next_name ELSE owner END AS submitted_at, event_type <> 'error' AS ok_row, bool_and(event_type <> 'error') OVER (PARTITION BY user_id, CAST(ts AS DATE)) AS ok_set FROM e_own JOIN regs ON owner = r_name",
    "acc": "SELECT a.*, lag(a.cents) OVER (PARTITION BY a.custkey ORDER BY event_id) AS prev FROM chg a WHERE ok_set",
    "clog": "SELECT CAST(2 * event_id AS BIGINT) AS seq, 'd' AS op, custkey, owner, ts, coalesce(prev, CAST(round(c_acctbal * 100) AS BIGINT)) AS cents FROM acc JOIN customer ON custkey = c_custkey UNION ALL SELECT CAST(2 * event_id + 1 AS BIGINT), 'i', custkey, owner, ts, cents FROM acc",
    "c_rec": "SELECT c_custkey AS custkey, owner AS sender, 'HUB' AS recipient FROM c_own WHERE owner IS NOT NULL UNION SELECT custkey, sender, recipient FROM customer_ship",
    "o_rec": "SELECT o.o_orderkey, o.owner AS sender, x.recipient FROM o_own o JOIN customer_ship x ON o.o_custkey = x.custkey AND o.owner = x.sender UNION SELECT o_orderkey, owner, 'HUB' FROM o_own WHERE o_totalprice >= 490000",
    "l_rec": "SELECT l.*, x.recipient FROM l_own l JOIN customer_ship x ON l.o_custkey = x.custkey AND l.owner = x.sender",
    "e_rec": "SELECT e.*, x.recipient FROM e_own e JOIN customer_ship x ON e.user_id = x.custkey AND e.owner = x.sender",
    "s_rec": "SELECT s_suppkey AS suppkey, owner AS sender, 'HUB' AS recipient FROM s_own UNION SELECT suppkey, sender, recipient FROM supplier_ship",
    "cut": "SELECT CAST(2 * min(event_id) AS BIGINT) AS mark FROM events WHERE CAST(ts AS DATE) = (SELECT CAST(ts AS DATE) FROM events WHERE event_id = (SELECT count(*) // 2 FROM events))",
    "touched": "SELECT custkey, CAST(ts AS DATE) AS day, owner, max(event_id) AS last_id, max(ts) AS ts FROM acc GROUP BY 1, 2, 3",
    "olog": "SELECT CAST(2 * last_id + CASE op WHEN 'i' THEN 1 ELSE 0 END AS BIGINT) AS seq, op, o_orderkey, t.owner, t.ts, t.custkey, t.day FROM touched t JOIN orders ON o_custkey = t.custkey AND month(o_orderdate) = 1, (SELECT unnest(['d', 'i']) AS op)",
    "sent": "SELECT 'customer' AS tab, x.sender, x.recipient, l.seq, l.op, l.ts, CAST(l.custkey AS VARCHAR) AS k, CAST(l.custkey AS VARCHAR) || ' ' || CAST(CAST(l.ts AS DATE) AS VARCHAR) AS txn FROM clog l JOIN c_rec x ON l.custkey = x.custkey AND l.owner = x.sender UNION ALL SELECT 'orders', x.sender, x.recipient, l.seq, l.op, l.ts, CAST(l.o_orderkey AS VARCHAR), CAST(l.custkey AS VARCHAR) || ' ' || CAST(l.day AS VARCHAR) FROM olog l JOIN o_rec x ON l.o_orderkey = x.o_orderkey",
    "lk_slice": "SELECT * FROM customer_ship WHERE custkey % 10 = 3",
    "lk_num": "SELECT r_name, r_regionkey AS k FROM region",
    "lk_moved": "SELECT custkey, sender, CASE WHEN (r.k + 1) % 5 = s.k THEN (r.k + 2) % 5 ELSE (r.k + 1) % 5 END AS k FROM lk_slice JOIN lk_num s ON sender = s.r_name JOIN lk_num r ON recipient = r.r_name",
    "ship2": "SELECT * FROM customer_ship WHERE custkey % 10 <> 3 UNION SELECT custkey, sender, r_name FROM lk_moved JOIN lk_num USING (k)",
    "fstate": "SELECT c_custkey AS custkey, owner, coalesce(last, CAST(round(c_acctbal * 100) AS BIGINT)) AS cents FROM c_own LEFT JOIN (SELECT custkey, arg_max(cents, event_id) AS last FROM acc GROUP BY 1) ON c_custkey = custkey",
}


def sql(body: str) -> str:
    """body with the shared tables that it uses, in front."""
    needed: set[str] = set()
    stack = [body]
    while stack:
        text = stack.pop()
        for name in CTES:
            if name not in needed and re.search(rf"\b{name}\b", text):
                needed.add(name)
                stack.append(CTES[name])
    shared = [f"{n} AS ({t})" for n, t in CTES.items() if n in needed]
    body = body.strip()
    if not shared:
        return body
    if body.upper().startswith("WITH "):
        return "WITH " + ",\n".join(shared) + ",\n" + body[5:]
    return "WITH " + ",\n".join(shared) + "\n" + body


def query(name: str, oracle: str | None = None) -> Callable[[Callable[[Database], DataFrame]], Callable[[Database], DataFrame]]:
    """Register a function of a Database under name, with its SQL."""

    def register(f: Callable[[Database], DataFrame]) -> Callable[[Database], DataFrame]:
        assert name not in QUERIES, name
        QUERIES[name] = lambda spark, sf_dir: f(Database(spark, sf_dir))
        if oracle is not None:
            ORACLE_SQL[name] = sql(oracle)
        return f

    return register


def cents(column: str | Column) -> Column:
    return F.round((F.col(column) if isinstance(column, str) else column) * 100).cast("long")


def count(alias: str = "n") -> Column:
    return F.count("*").cast("long").alias(alias)


def rows(db: Database, schema: str, data: list[tuple]) -> DataFrame:
    """A small table of metadata."""
    return db.spark.createDataFrame(data, schema)


def values(columns: str, data: list[tuple]) -> str:
    """The same table as SQL."""
    show = lambda v: "NULL" if v is None else "true" if v is True else "false" if v is False else str(v) if isinstance(v, int) else "'" + str(v).replace("'", "''") + "'"
    body = ", ".join("(" + ", ".join(show(v) for v in row) + ")" for row in data)
    return f"SELECT * FROM (VALUES {body}) AS t({columns})"


REGIONS, LANGUAGE, SUPPLY = scheme("regions"), scheme("language"), scheme("supply")
