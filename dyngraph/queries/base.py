"""Shared pieces of the queries' SQL: the graph views, written with plain joins."""

from __future__ import annotations

from collections.abc import Callable

TRADE = """trade AS (
  SELECT o_custkey * 4 AS src, l_suppkey * 4 + 1 AS dst, CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS lam,
         CAST(l_quantity AS BIGINT) AS w, l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"""
MONTH = TRADE + """,
month AS (SELECT * FROM trade WHERE lam BETWEEN 425 AND 455),
marc AS (SELECT src, dst, lam, w FROM month UNION ALL SELECT dst, src, lam, w FROM month),
mv AS (SELECT DISTINCT src AS vid FROM marc)"""
WEEK = TRADE + """,
week AS (SELECT * FROM trade WHERE lam BETWEEN 425 AND 431),
warc AS (SELECT DISTINCT src, dst FROM week UNION SELECT dst, src FROM week),
wv AS (SELECT DISTINCT src AS vid FROM warc)"""
ENGAGE = """engage AS (
  SELECT user_id * 4 AS src, CAST(json_extract(props, '$.k') AS BIGINT) * 4 + 2 AS dst,
         CAST(date_diff('second', TIMESTAMP '2024-01-01', ts) AS BIGINT) AS lam, event_id AS eid FROM events)"""
MIX = ENGAGE + """,
mix AS (
  SELECT eid AS seq, 1 AS op, src, dst, lam FROM engage WHERE eid % 4 <> 3
  UNION ALL
  SELECT d.seq, -1, e.src, e.dst, e.lam
  FROM (SELECT eid AS seq, (((eid * 48271 + 11) * 16807) % 2147483647) % eid AS target FROM engage WHERE eid % 4 = 3) d
  JOIN engage e ON e.eid = d.target WHERE d.target % 4 <> 3)"""
TEMPORAL_PATHS = """paths AS (
  SELECT src AS root, dst AS vid, lam, 1 AS hops, [src, dst] AS walk FROM marc WHERE src <> dst
  UNION ALL
  SELECT p.root, a.dst, a.lam, p.hops + 1, list_append(p.walk, a.dst) FROM paths p JOIN marc a ON a.src = p.vid AND a.lam > p.lam
  WHERE NOT list_contains(p.walk, a.dst))"""
SHORTEST = """least AS (SELECT root, vid, min(hops) AS hops FROM paths GROUP BY ALL),
best AS (SELECT p.* FROM paths p JOIN least USING (root, vid, hops)),
sig AS (SELECT root, vid, hops, count(*) AS sigma FROM best GROUP BY ALL)"""


class Area:
    """Collects the queries of one module."""

    def __init__(self):
        self.queries: dict[str, Callable] = {}
        self.oracle: dict[str, str] = {}

    def add(self, sql: str | None = None, name: str | None = None):
        def keep(f):
            key = name or f.__name__
            self.queries[key] = f
            if sql:
                self.oracle[key] = sql
            return f
        return keep
