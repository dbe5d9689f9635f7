"""SQL of the graph views and of fixpoints over them, for checks by another engine (DuckDB's dialect)."""

from __future__ import annotations

N_ORDERS = "(SELECT max(o_orderkey) + 1 FROM orders)"
CENTS = "cast(round({} * 100) AS BIGINT)"
SAME_LEVEL = "((o + 2) & (o + 1)) <> 0"


def road(back: bool = True) -> str:
    returning = "UNION ALL SELECT 2 * o + 1, o, u + 3 FROM o WHERE s = 'F' AND 2 * o + 1 < n" if back else ""
    return f"""o AS (SELECT o_orderkey AS o, 1 + {CENTS.format('o_totalprice')} % 3000 AS u, o_orderstatus AS s, {N_ORDERS} AS n FROM orders),
    raw AS (SELECT o AS src, 2 * o + 1 AS dst, u AS w FROM o WHERE 2 * o + 1 < n UNION ALL SELECT o, 2 * o + 2, u + 1 FROM o WHERE 2 * o + 2 < n
    UNION ALL SELECT o, o + 1, u + 2 FROM o WHERE s = 'P' AND o + 1 < n AND {SAME_LEVEL} {returning})"""


RANDOM = f"raw AS (SELECT l_orderkey AS src, (l_partkey * 7919 + l_suppkey * 104729 + l_linenumber * 31) % {N_ORDERS} AS dst, 1 + {CENTS.format('l_extendedprice')} % 3000 AS w FROM lineitem WHERE l_linenumber <= 3)"
RANDOM_SOURCE = "(SELECT min(src) FROM (SELECT src FROM raw GROUP BY src HAVING count(*) >= 3))"
TRUST = f"raw AS (SELECT o_custkey AS src, (l_partkey * 31 + l_suppkey * 17) % (SELECT count(*) FROM customer) AS dst, 1 + {CENTS.format('l_extendedprice')} % 3000 AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_linenumber = 1)"
SOCIAL = """pairs AS (SELECT DISTINCT l_suppkey AS s, l_partkey + 1000000 AS p FROM lineitem),
    raw AS (SELECT s AS src, p AS dst, 1 + (s * 131 + p * 17) % 3000 AS w FROM pairs UNION ALL SELECT p, s, 1 + (s * 131 + p * 17) % 3000 FROM pairs)"""
BIO = """q AS (SELECT vec_id, list_transform(embedding, lambda x: cast(round(cast(x AS DOUBLE) * 10000) AS BIGINT)) AS v FROM embeddings),
    far AS (SELECT a.vec_id AS src, b.vec_id AS dst, cast(list_sum(list_transform(list_zip(a.v, b.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS BIGINT) AS d FROM q a JOIN q b ON a.vec_id <> b.vec_id),
    raw AS (SELECT src, dst, 1 + d % 3000 AS w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY d, dst) AS rn FROM far) WHERE rn <= 3)"""
TRADE_ROWS = """t AS (SELECT cast(c_nationkey AS BIGINT) AS src, cast(s_nationkey AS BIGINT) AS dst, cast(round(l_extendedprice * 100) AS BIGINT) AS cents
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey)"""
TRADE = TRADE_ROWS + ", raw AS (SELECT src, dst, 1 + min(cents) % 3000 AS w FROM t GROUP BY ALL)"
SCHEMA = """base AS (SELECT DISTINCT cast(n_regionkey AS BIGINT) AS src, cast(n_nationkey AS BIGINT) + 1000 AS dst, 'has_nation' AS label FROM nation
    UNION ALL SELECT DISTINCT cast(c_nationkey AS BIGINT) + 1000, c_custkey + 1000000, 'has_customer' FROM customer UNION ALL SELECT DISTINCT o_custkey + 1000000, o_orderkey + 1000000000, 'placed' FROM orders
    UNION ALL SELECT DISTINCT l_orderkey + 1000000000, l_suppkey + 1000000000000, 'ships_from' FROM lineitem UNION ALL SELECT DISTINCT s_suppkey + 1000000000000, cast(s_nationkey AS BIGINT) + 1000, 'based_in' FROM supplier),
    raw AS (SELECT src, dst, label, 1 + (src * 7 + dst * 3) % 10 AS w FROM base)"""
SESSION = """raw AS (SELECT * FROM (SELECT event_id AS src, lead(event_id) OVER w AS dst, lead(event_type) OVER w AS label, 1 + cast(floor(epoch(lead(ts) OVER w)) AS BIGINT) - cast(floor(epoch(ts)) AS BIGINT) AS w
    FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE dst IS NOT NULL)"""
TURNS = """raw AS (SELECT * FROM (SELECT conv_id * 1000 + turn AS src, conv_id * 1000 + lead(turn) OVER w AS dst, lead(role) OVER w AS label, 1 AS w
    FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE dst IS NOT NULL)"""
TRANSITIONS = """t AS (SELECT event_type AS a, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events),
    c AS (SELECT a, b, count(*) AS n FROM t WHERE b IS NOT NULL GROUP BY ALL)"""
CHAIN = f"""raw AS (SELECT * FROM (SELECT o_orderkey AS src, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst,
    1 + {CENTS.format('o_totalprice')} % 3000 AS w FROM orders) WHERE dst IS NOT NULL)"""
WEIGHT = {"original": "w", "random": "1 + (src * 2654435761 + dst * 40503 + 12345) % 3000", "same": "1"}


def edges(view: str, w: str = "w") -> str:
    return f"{view}, e AS (SELECT src, dst, cast({w} AS BIGINT) AS w FROM raw)"


def distances(view: str, source: str = "0", w: str = "w") -> str:
    return f"""WITH RECURSIVE {edges(view, w)}, d(id, w) USING KEY (id) AS (SELECT cast({source} AS BIGINT), cast(0 AS BIGINT)
    UNION SELECT e.dst, min(d.w + e.w) FROM d JOIN e ON e.src = d.id LEFT JOIN recurring.d r ON r.id = e.dst WHERE r.w IS NULL OR d.w + e.w < r.w GROUP BY e.dst)
    SELECT cast(id AS BIGINT) AS id, cast(w AS BIGINT) AS w FROM d"""


def hops(view: str, source: str = "0") -> str:
    return distances(view, source, "1").replace("AS w FROM d", "AS hops FROM d")


def reach(view: str, source: str = "0") -> str:
    return f"WITH RECURSIVE {edges(view)}, r(id) AS (SELECT cast({source} AS BIGINT) UNION SELECT e.dst FROM r JOIN e ON e.src = r.id) SELECT id, true AS w FROM r"


def feature_edges(view: str, k: int, m: int) -> str:
    rows = " UNION ALL ".join(f"SELECT src, dst, {i} AS dim, (w * {2 * i + 1} + src * {i} + dst) % {m} AS f FROM raw" for i in range(1, k + 1))
    return f"{view}, e AS (SELECT src, dst, cast(dim AS INTEGER) AS dim, cast(f AS BIGINT) AS f FROM ({rows}))"


def chains(prefix: str, dims: int, source: str, better: str, times: str, one: str, columns: list[str], out: str = "{}", zero: int | None = None) -> str:
    """Fixpoint for every dim of ``e(src, dst, dim, f)``; better is < or >. Rows that are zero in all columns go."""
    agg = "min" if better == "<" else "max"
    picks = ", ".join(f"cast({out.format(f'coalesce(max(CASE WHEN dim = {i + 1} THEN f END), {zero})')} AS BIGINT) AS {c}" for i, c in enumerate(columns))
    tail = "" if zero is None else " WHERE " + " OR ".join(f"{c} <> {zero}" for c in columns)
    seeds = " UNION ALL ".join(f"SELECT {i + 1} AS dim, cast({source} AS BIGINT) AS id, cast({one} AS BIGINT) AS f" for i in range(dims))
    step = f"{times}(d.f, e.f)"
    return f"""WITH RECURSIVE {prefix}, d(dim, id, f) USING KEY (dim, id) AS (SELECT * FROM ({seeds})
    UNION SELECT e.dim, e.dst, {agg}({step}) FROM d JOIN e ON e.src = d.id AND e.dim = d.dim LEFT JOIN recurring.d r ON r.id = e.dst AND r.dim = e.dim WHERE r.f IS NULL OR {step} {better} r.f GROUP BY e.dim, e.dst)
    SELECT * FROM (SELECT cast(id AS BIGINT) AS id, {picks} FROM d GROUP BY id){tail}"""


def topk(view: str, k: int, source: str = "0", w: str = "w", max_hops: int = 60) -> str:
    return f"""WITH RECURSIVE {edges(view, w)}, p(id, w, h) AS (SELECT cast({source} AS BIGINT), cast(0 AS BIGINT), 0
    UNION ALL SELECT id, w, h FROM (SELECT e.dst AS id, p.w + e.w AS w, p.h + 1 AS h, row_number() OVER (PARTITION BY e.dst ORDER BY p.w + e.w) AS rn FROM p JOIN e ON e.src = p.id WHERE p.h < {max_hops}) WHERE rn <= {k})
    SELECT cast(id AS BIGINT) AS id, cast(rank AS INTEGER) AS rank, cast(w AS BIGINT) AS dist FROM (SELECT id, w, row_number() OVER (PARTITION BY id ORDER BY w) AS rank FROM p) WHERE rank <= {k}"""


def dag_counts(view: str, source: str = "0", w: str = "1") -> str:
    return f"""WITH RECURSIVE {edges(view, w)}, p(id, n, h) AS (SELECT cast({source} AS BIGINT), cast(1 AS HUGEINT), 0
    UNION ALL SELECT e.dst, cast(sum(p.n * e.w) AS HUGEINT), p.h + 1 FROM p JOIN e ON e.src = p.id GROUP BY e.dst, p.h)
    SELECT cast(id AS BIGINT) AS id, cast(sum(n) AS BIGINT) AS n_paths FROM p GROUP BY id"""


def counts(view: str, source: str = "0") -> str:
    """Path counts with -1 for infinity: peeling leaves what lies on or after a cycle of the reached part."""
    return f"""WITH RECURSIVE {edges(view, '1')}, r(id) AS (SELECT cast({source} AS BIGINT) UNION SELECT e.dst FROM r JOIN e ON e.src = r.id),
    f AS (SELECT src, dst, count(*) AS m FROM e WHERE src IN (SELECT id FROM r) GROUP BY ALL),
    deep(id, h) AS (SELECT id, 0 FROM r UNION SELECT f.dst, deep.h + 1 FROM deep JOIN f ON f.src = deep.id WHERE deep.h < 60),
    endless AS (SELECT DISTINCT id FROM deep WHERE h = 60),
    p(id, n, h) AS (SELECT cast({source} AS BIGINT), cast(1 AS HUGEINT), 0 UNION ALL SELECT f.dst, cast(sum(p.n * f.m) AS HUGEINT), p.h + 1 FROM p JOIN f ON f.src = p.id WHERE p.h < 60 AND f.dst NOT IN (SELECT id FROM endless) GROUP BY f.dst, p.h),
    s AS (SELECT id, sum(n) AS n FROM p GROUP BY id)
    SELECT cast(r.id AS BIGINT) AS id, cast(CASE WHEN x.id IS NOT NULL THEN -1 ELSE s.n END AS BIGINT) AS n_paths FROM r LEFT JOIN endless x ON x.id = r.id LEFT JOIN s ON s.id = r.id"""


def all_pairs(view: str, better: str = "<", step: str = "d.w + e.w", one: str = "0", value: str = "w", w: str = "w") -> str:
    agg = "min" if better == "<" else "max"
    return f"""WITH RECURSIVE {edges(view, w)}, v AS (SELECT src AS id FROM e UNION SELECT dst FROM e), d(a, b, w) USING KEY (a, b) AS (SELECT id, id, cast({one} AS BIGINT) FROM v
    UNION SELECT d.a, e.dst, {agg}({step}) FROM d JOIN e ON e.src = d.b LEFT JOIN recurring.d r ON r.a = d.a AND r.b = e.dst WHERE r.w IS NULL OR {step} {better} r.w GROUP BY d.a, e.dst)
    SELECT cast(a AS BIGINT) AS src, cast(b AS BIGINT) AS dst, cast(w AS BIGINT) AS {value} FROM d"""


def rpq(view: str, moves: list[tuple[int, str, int]], accepting: list[int], source: str) -> str:
    """Least distance over paths whose labels drive the automaton from state 0 to an accepting one."""
    rows = ", ".join(f"({a}, '{x}', {b})" for a, x, b in moves)
    return f"""WITH RECURSIVE {view}, m(q, label, q2) AS (VALUES {rows}), e AS (SELECT src, dst, m.q, m.q2, cast(w AS BIGINT) AS w FROM raw JOIN m ON raw.label = m.label),
    d(id, q, w) USING KEY (id, q) AS (SELECT cast({source} AS BIGINT), 0, cast(0 AS BIGINT)
    UNION SELECT e.dst, e.q2, min(d.w + e.w) FROM d JOIN e ON e.src = d.id AND e.q = d.q LEFT JOIN recurring.d r ON r.id = e.dst AND r.q = e.q2 WHERE r.w IS NULL OR d.w + e.w < r.w GROUP BY e.dst, e.q2)
    SELECT cast(id AS BIGINT) AS id, cast(min(w) AS BIGINT) AS w FROM d WHERE q IN ({', '.join(map(str, accepting))}) GROUP BY id"""
