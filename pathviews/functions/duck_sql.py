"""DuckDB SQL for path queries on the derived graphs, for checking results side by side."""

from __future__ import annotations

from itertools import count

from ..plans import rpq as q

_K = 10**12
_NEXT_USER = "SELECT user_id, event_type, value, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events"
H_EDGES = f"""SELECT DISTINCT user_id AS src, event_type || suffix AS label, nxt AS dst
FROM ({_NEXT_USER}) e, (VALUES ('', -1e300), ('_hi', 100), ('_top', 150)) AS s(suffix, above)
WHERE nxt IS NOT NULL AND (suffix = '' OR value > above)"""
C_EDGES = """SELECT event_id AS src, event_type AS label, nxt AS dst
FROM (SELECT *, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) e WHERE nxt IS NOT NULL"""
T_EDGES = """SELECT conv_id * 100 + turn AS src, role AS label, conv_id * 100 + nxt AS dst
FROM (SELECT *, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) c WHERE nxt IS NOT NULL"""
B_EDGES = f"""SELECT o_custkey AS src, 'places' AS label, {_K} + o_orderkey AS dst FROM orders
UNION SELECT {_K} + l_orderkey, 'contains', 2 * {_K} + l_partkey FROM lineitem
UNION SELECT {_K} + l_orderkey, 'contains_' || l_returnflag, 2 * {_K} + l_partkey FROM lineitem
UNION SELECT 2 * {_K} + l_partkey, 'offered_by', 3 * {_K} + l_suppkey FROM lineitem
UNION SELECT c_custkey, 'buyer_nation', 4 * {_K} + CAST(c_nationkey AS BIGINT) FROM customer
UNION SELECT 3 * {_K} + s_suppkey, 'seller_nation', 4 * {_K} + CAST(s_nationkey AS BIGINT) FROM supplier
UNION SELECT 4 * {_K} + CAST(n_nationkey AS BIGINT), 'in_region', 5 * {_K} + CAST(n_regionkey AS BIGINT) FROM nation
UNION SELECT {_K} + o_orderkey, 'next_' || left(o_orderpriority, 1), {_K} + nxt
FROM (SELECT *, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS nxt FROM orders) o WHERE nxt IS NOT NULL"""
EDGES = {"H": H_EDGES, "C": C_EDGES, "B": B_EDGES, "T": T_EDGES, "U": f"{H_EDGES}\nUNION {B_EDGES}"}


def with_edges(graph: str, select: str) -> str:
    """A statement that reads the graph as ``edges`` and its nodes as ``nodes``."""
    return f"WITH edges AS MATERIALIZED ({EDGES[graph]}), nodes AS (SELECT src AS id FROM edges UNION SELECT dst FROM edges)\n{select}"


def pairs_sql(r: q.Rpq, names=None) -> tuple[str, bool]:
    """A select of a query's pairs over ``edges``, and whether the empty path belongs to it."""
    names = count() if names is None else names
    if isinstance(r, q.Eps):
        return "SELECT src, dst FROM edges WHERE false", True
    if isinstance(r, q.Lab):
        ends = "dst AS src, src AS dst" if r.inv else "src, dst"
        return f"SELECT {ends} FROM edges WHERE label = '{r.name}'", False
    if isinstance(r, q.Alt):
        parts = [pairs_sql(p, names) for p in r.parts]
        return " UNION ".join(f"SELECT * FROM ({s})" for s, _ in parts), any(e for _, e in parts)
    if isinstance(r, q.Cat):
        out, eps = pairs_sql(r.parts[0], names)
        for p in r.parts[1:]:
            then, empty = pairs_sql(p, names)
            joined = f"SELECT a.src, b.dst FROM ({out}) a JOIN ({then}) b ON a.dst = b.src"
            out = " UNION ".join([joined, *([f"SELECT src, dst FROM ({then})"] if eps else []), *([f"SELECT src, dst FROM ({out})"] if empty else [])])
            out, eps = f"SELECT DISTINCT * FROM ({out})", eps and empty
        return out, eps
    body, eps = pairs_sql(r.body, names)
    if isinstance(r, q.Opt):
        return body, True
    n = next(names)
    loop = f"WITH RECURSIVE b{n} AS MATERIALIZED ({body}), c{n} AS (SELECT src, dst FROM b{n} UNION SELECT c.src, b.dst FROM c{n} c JOIN b{n} b ON c.dst = b.src) SELECT src, dst FROM c{n}"
    return f"SELECT * FROM ({loop})", eps or isinstance(r, q.Star)


def answer_select(text: str) -> str:
    body, eps = pairs_sql(q.parse(text))
    return f"SELECT src, dst FROM ({body}) UNION SELECT id, id FROM nodes" if eps else f"SELECT DISTINCT src, dst FROM ({body})"


def answer_sql(graph: str, text: str) -> str:
    return with_edges(graph, answer_select(text))
