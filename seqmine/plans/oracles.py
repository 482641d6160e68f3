"""DuckDB SQL for the mining queries: the same definitions, written level by level as plain SQL."""

from __future__ import annotations

_ORDERS = "SELECT o.o_custkey AS cid, o.o_orderdate AS t, {item} AS item FROM orders o JOIN lineitem l ON l.l_orderkey = o.o_orderkey JOIN part q ON q.p_partkey = l.l_partkey"
PURCHASES = {
    "W1": _ORDERS.format(item="q.p_type"),
    "W2": _ORDERS.format(item="q.p_brand"),
    "W3": _ORDERS.format(item="q.p_brand || '/' || q.p_type"),
    "W4": "SELECT o.o_custkey AS cid, o.o_orderdate AS t, CAST(l.l_partkey AS VARCHAR) AS item FROM orders o JOIN lineitem l ON l.l_orderkey = o.o_orderkey",
    "W5": "SELECT user_id AS cid, date_trunc('day', ts) AS t, event_type AS item FROM events WHERE event_type IN ('purchase', 'click')",
    "W6": "SELECT user_id AS cid, date_trunc('week', ts) AS t, event_type AS item FROM events WHERE event_type IN ('purchase', 'error')",
    "W7": "SELECT conv_id AS cid, turn AS t, role AS item FROM conversations",
    "W8": "SELECT doc_id AS cid, t, item FROM (SELECT doc_id, t, unnest(list_distinct(string_split(lower(line), ' '))) AS item FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS t FROM documents)) WHERE regexp_full_match(item, '[a-z]+')",
}
for _class in ("toxic=1", "toxic=0"):
    PURCHASES[f"W9:{_class}"] = f"SELECT * FROM ({PURCHASES['W8']}) WHERE cid IN (SELECT doc_id FROM labels WHERE {_class})"
POPULATION = {w: f"SELECT DISTINCT doc_id FROM labels WHERE {w[3:]}" if w.startswith("W9:") else "SELECT DISTINCT doc_id FROM documents" if w == "W8" else ("SELECT DISTINCT user_id FROM events" if w in ("W5", "W6") else "SELECT DISTINCT conv_id FROM conversations" if w == "W7" else "SELECT DISTINCT o_custkey FROM orders") for w in PURCHASES}


def prelude(workload: str, minsup: str, max_size: int, max_len: int, unit: str = "customer") -> str:
    """CTEs p, n, lit, ev and g1 ... g<max_len> (seq, support). The last itemset and sequence levels have to be empty."""
    owner = "cid" if unit == "customer" else "(cid, t)"
    parts = [
        f"p AS (SELECT DISTINCT cid, t, item FROM ({PURCHASES[workload]}))",
        f"n AS (SELECT count(*) AS n, CAST(ceil(CAST({minsup} AS DECIMAL(9,4)) * count(*)) AS BIGINT) AS need FROM ({POPULATION[workload]}))",
        "s1 AS (SELECT cid, t, [item] AS s FROM p)",
        f"f1 AS (SELECT s, count(DISTINCT {owner}) AS support FROM s1 GROUP BY s HAVING support >= (SELECT need FROM n))",
    ]
    for k in range(2, max_size + 1):
        parts += [
            f"s{k} AS (SELECT a.cid, a.t, list_append(a.s, p.item) AS s FROM s{k - 1} a JOIN f{k - 1} USING (s) JOIN p ON p.cid = a.cid AND p.t = a.t AND p.item > a.s[-1])",
            f"f{k} AS (SELECT s, count(DISTINCT {owner}) AS support FROM s{k} GROUP BY s HAVING support >= (SELECT need FROM n))",
        ]
    sets = " UNION ALL ".join(f"SELECT s, support FROM f{k}" for k in range(1, max_size + 1))
    hits = " UNION ALL ".join(f"SELECT cid, t, s FROM s{k}" for k in range(1, max_size + 1))
    parts += [
        f"lit AS (SELECT CAST(row_number() OVER (ORDER BY len(s), s) AS INT) AS lid, s AS items, support FROM ({sets}))",
        f"ev AS MATERIALIZED (SELECT DISTINCT cid, t, lid FROM ({hits}) h JOIN lit ON lit.items = h.s)",
        "e1 AS (SELECT cid, [lid] AS seq, min(t) AS e FROM ev GROUP BY cid, lid)",
        "g1 AS (SELECT seq, count(*) AS support FROM e1 GROUP BY seq)",
    ]
    for k in range(2, max_len + 1):
        parts += [
            f"e{k} AS MATERIALIZED (SELECT a.cid, list_append(a.seq, ev.lid) AS seq, min(ev.t) AS e FROM e{k - 1} a JOIN g{k - 1} USING (seq) JOIN ev ON ev.cid = a.cid AND ev.t > a.e GROUP BY a.cid, list_append(a.seq, ev.lid))",
            f"g{k} AS MATERIALIZED (SELECT seq, count(*) AS support FROM e{k} GROUP BY seq HAVING support >= (SELECT need FROM n))",
        ]
    levels = " UNION ALL ".join(f"SELECT {k} AS k, seq, support FROM g{k}" for k in range(1, max_len + 1))
    parts += [
        f"lrg AS MATERIALIZED (SELECT row_number() OVER () AS pid, k, seq, support FROM ({levels}))",
        "el AS MATERIALIZED (SELECT pid, i, lit.items FROM (SELECT pid, unnest(seq) AS lid, generate_subscripts(seq, 1) AS i FROM lrg) x JOIN lit USING (lid))",
        "pat AS MATERIALIZED (SELECT pid, string_agg('(' || array_to_string(items, ' ') || ')', '' ORDER BY i) AS pattern, sum(len(items)) AS n_items FROM el GROUP BY pid)",
    ]
    return "WITH " + ",\n".join(parts)


_OUT = "pattern, CAST(k AS INT) AS k, CAST(n_items AS INT) AS n_items, support AS support_count, round(support / (SELECT n FROM n), 6) AS support"


def litemsets(workload: str, minsup: str, max_size: int, unit: str = "customer") -> str:
    return prelude(workload, minsup, max_size, 1, unit) + "\nSELECT array_to_string(items, ' ') AS itemset, support AS support_count FROM lit"


def large(workload: str, minsup: str, max_size: int, max_len: int) -> str:
    return prelude(workload, minsup, max_size, max_len) + f"\nSELECT {_OUT} FROM lrg JOIN pat USING (pid)"


def maximal(workload: str, minsup: str, max_size: int, max_len: int) -> str:
    """Patterns that no single deletion of an item from another large sequence gives (the large set is closed)."""
    tail = f""",
it AS MATERIALIZED (SELECT pid, i, unnest(items) AS item, generate_subscripts(items, 1) AS j FROM el),
cut AS (SELECT d.pid, d.i AS di, d.j AS dj, r.i, string_agg(r.item, ' ' ORDER BY r.j) AS e FROM it d JOIN it r ON r.pid = d.pid AND NOT (r.i = d.i AND r.j = d.j) GROUP BY d.pid, d.i, d.j, r.i),
sub AS (SELECT DISTINCT pattern FROM (SELECT string_agg('(' || e || ')', '' ORDER BY i) AS pattern FROM cut GROUP BY pid, di, dj))
SELECT {_OUT} FROM lrg JOIN pat USING (pid) WHERE pattern NOT IN (SELECT pattern FROM sub)"""
    return prelude(workload, minsup, max_size, max_len) + tail


def maximal_atomic(workload: str, minsup: str, max_len: int) -> str:
    """With single items an atomic answer: sequences that no one-element deletion of a longer one gives."""
    tail = """,
cut AS (SELECT pid, list_concat(seq[1:i - 1], seq[i + 1:]) AS seq FROM (SELECT pid, seq, generate_subscripts(seq, 1) AS i FROM lrg))
SELECT pattern, CAST(k AS INT) AS k, support AS support_count FROM lrg JOIN pat USING (pid) WHERE seq NOT IN (SELECT seq FROM cut)"""
    return prelude(workload, minsup, 1, max_len) + tail


def prefix_ratios(workload: str, minsup: str, max_len: int) -> str:
    tail = """,
cut AS (SELECT pid, list_concat(seq[1:i - 1], seq[i + 1:]) AS seq FROM (SELECT pid, seq, generate_subscripts(seq, 1) AS i FROM lrg)),
best AS (SELECT pid, seq FROM lrg WHERE seq NOT IN (SELECT seq FROM cut) AND len(seq) > 1)
SELECT pattern, CAST(s.i AS INT) AS k, h.support AS head_support, m.support AS more_support, round(m.support / h.support, 6) AS ratio
FROM (SELECT pid, seq, unnest(range(1, len(seq))) AS i FROM best) s JOIN pat USING (pid) JOIN lrg h ON h.seq = s.seq[1:s.i] JOIN lrg m ON m.seq = s.seq[1:s.i + 1]"""
    return prelude(workload, minsup, 1, max_len) + tail


def passes(workload: str, minsup: str, max_size: int, max_len: int) -> str:
    """Of the miner that counts every length: candidates, large sequences, and its wasted work of each pass; candidates
    of length 2 are all pairs, longer ones joined on all but the last element and pruned by their deletions."""
    parts = ["c2 AS (SELECT count(*) * count(*) AS n FROM g1)"]
    for k in range(3, max_len + 1):
        head = " AND ".join(f"a.seq[{i}] = b.seq[{i}]" for i in range(1, k - 1))
        checks = " AND ".join(f"list_concat(seq[1:{d - 1}], seq[{d + 1}:]) IN (SELECT seq FROM g{k - 1})" for d in range(1, k + 1))
        parts.append(f"c{k} AS (SELECT count(*) AS n FROM (SELECT list_append(a.seq, b.seq[{k - 1}]) AS seq FROM g{k - 1} a JOIN g{k - 1} b ON {head}) WHERE {checks})")
    rows = " UNION ALL ".join(f"SELECT {k} AS k, (SELECT n FROM c{k}) AS n_candidates, (SELECT count(*) FROM g{k}) AS n_large, (SELECT count(*) FROM best WHERE k = {k}) AS n_maximal" for k in range(2, max_len + 1))
    best = maximal(workload, minsup, max_size, max_len)
    return best[: best.rindex("\nSELECT")] + ",\n" + ",\n".join(parts) + f""",
best AS (SELECT k FROM lrg JOIN pat USING (pid) WHERE pattern NOT IN (SELECT pattern FROM sub))
SELECT CAST(k AS INT) AS k, n_candidates, n_large, n_large - n_maximal AS n_not_maximal, n_candidates - n_large AS n_small FROM ({rows}) WHERE n_candidates > 0"""
