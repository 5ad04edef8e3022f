"""Reference SQL building blocks: an independent, unpruned enumeration for a single-node SQL engine."""

from __future__ import annotations

M = 4
ITEMS = {
    "brand": "p_brand",
    "type": "p_type",
    "part": "CAST(l_partkey AS VARCHAR)",
    "tail": "CAST(((l_partkey * 7919) % 20011) * ((l_partkey * 7919) % 20011) * ((l_partkey * 7919) % 20011) // 1602640267 AS VARCHAR)",
    "log": "lpad(CAST(CAST(floor(4 * log2(1 + p_partkey)) AS INT) AS VARCHAR), 2, '0')",
}
CLICK = {"k": "lpad(CAST(k AS VARCHAR), 2, '0')", "k20": "lpad(CAST(k % 20 AS VARCHAR), 2, '0')", "type": "event_type"}
WIDE = (
    "CAST(least(100, greatest(1, floor(exp(2.5::DOUBLE + 1.8::DOUBLE * ((((7919 * p_partkey) % 1009) / 1009::DOUBLE"
    " + ((104729 * p_partkey) % 1013) / 1013::DOUBLE + ((1299709 * p_partkey) % 1019) / 1019::DOUBLE) - 1.5::DOUBLE))))) AS BIGINT)"
)


def _cells(order: str) -> str:
    return (
        f"cells AS (SELECT seq, CAST(seq % {M} AS INT) AS pid, CAST(dense_rank() OVER (PARTITION BY seq ORDER BY {order}) AS INT) AS e,"
        " CAST(item AS VARCHAR) AS item, CAST(u AS BIGINT) AS u FROM facts WHERE u > 0 AND seq IS NOT NULL AND item IS NOT NULL)"
    )


def basket(kind: str = "log", per_year: bool = True, wide: bool = False) -> str:
    seq = "o_custkey * 10 + (year(o_orderdate) - 1992)" if per_year else "o_custkey"
    qty = "(1 + (CAST(l_quantity AS BIGINT) * 31 + l_linenumber) % 100)" if wide else "CAST(l_quantity AS BIGINT)"
    weight = WIDE if wide else "CAST(round(p_retailprice * 100) AS BIGINT)"
    return (
        f"facts AS (SELECT CAST({seq} AS BIGINT) AS seq, o_orderdate, o_orderkey, {ITEMS[kind]} AS item, sum({qty} * {weight}) AS u"
        " FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL), " + _cells("o_orderdate, o_orderkey")
    )


def dwell(cap: int = 86400) -> str:
    return (
        "nxt AS (SELECT event_id, user_id, ts, event_type, CAST(json_extract_string(props, '$.k') AS INT) AS k,"
        " lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM events),"
        f" dwell AS (SELECT event_id, user_id, ts, event_type, k, CAST(greatest(1, least(datesub('second', ts, n), {cap})) AS BIGINT) AS dwell FROM nxt WHERE n IS NOT NULL)"
    )


def freshness(kind: str = "k20") -> str:
    item = CLICK[kind]
    return (
        dwell() + f", fst AS (SELECT {item} AS item, min(ts) AS f FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events) GROUP BY 1),"
        f" fresh AS (SELECT dwell.*, fst.item, CAST(1000 // (date_diff('day', f, ts) + 1) AS BIGINT) AS weight FROM dwell JOIN fst ON fst.item = {item})"
    )


def click(kind: str = "k20", aged: bool = False, cap: int = 86400) -> str:
    source = freshness(kind) if aged else dwell(cap) + f", fresh AS (SELECT *, {CLICK[kind]} AS item, 1 AS weight FROM dwell)"
    return (
        source + ", facts AS (SELECT CAST(user_id * 1000 + date_diff('day', DATE '2024-01-01', CAST(date_trunc('week', ts) AS DATE)) // 7 AS BIGINT) AS seq,"
        " ts, event_id, item, sum(dwell * weight) AS u FROM fresh GROUP BY ALL), " + _cells("ts, event_id")
    )


def words() -> str:
    return (
        "lines AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS body, generate_subscripts(string_split(text, chr(10)), 1) AS line FROM documents),"
        " ws AS (SELECT doc_id, line, unnest(regexp_extract_all(lower(body), '([a-z]+)', 1)) AS w FROM lines),"
        " facts AS (SELECT doc_id AS seq, line, w AS item, sum(length(w)) AS u FROM ws GROUP BY ALL), " + _cells("line")
    )


def roles() -> str:
    return "facts AS (SELECT conv_id AS seq, turn, role AS item, sum(length(text)) AS u FROM conversations GROUP BY ALL), " + _cells("turn")


def genes() -> str:
    letter = "CAST(ascii(substr(text, CAST(codon * 3 + {k} AS INT), 1)) % 4 AS VARCHAR)"
    x, y, z = (letter.format(k=k) for k in (1, 2, 3))
    return (
        "cut AS (SELECT item_id, text, unnest(range(0, length(text) // 3)) AS codon FROM benchmark),"
        f" abc AS (SELECT item_id, codon, {x} AS x, {y} AS y, {z} AS z FROM cut),"
        " facts AS (SELECT item_id AS seq, codon, x || y || z AS item, len(list_distinct([x, y, z])) AS u FROM abc), " + _cells("codon")
    )


def gswu(cells: str = "cells") -> str:
    return f"persu AS (SELECT seq, sum(u) AS su FROM {cells} GROUP BY 1), gswu AS (SELECT item, CAST(sum(su) AS BIGINT) AS gswu FROM (SELECT DISTINCT seq, item FROM {cells}) JOIN persu USING (seq) GROUP BY 1)"


def pruned(num: int, den: int) -> str:
    """Cells without unpromising items, as ``base``."""
    return gswu() + f", tot AS (SELECT sum(u) AS t FROM cells), base AS (SELECT c.* FROM cells c JOIN gswu USING (item), tot WHERE gswu * {den} >= {num} * t)"


def occurrences(max_len: int, base: str = "cells") -> str:
    return (
        f"occ AS (SELECT '{{' || item || '}}' AS pattern, seq, pid, e, item, u AS util, 1 AS len FROM {base} UNION ALL"
        " SELECT CASE WHEN c.e = o.e THEN left(o.pattern, length(o.pattern) - 1) || ',' || c.item || '}' ELSE o.pattern || '{' || c.item || '}' END,"
        f" o.seq, o.pid, c.e, c.item, o.util + c.u, o.len + 1 FROM occ o JOIN {base} c ON c.seq = o.seq AND (c.e > o.e OR (c.e = o.e AND c.item > o.item)) WHERE o.len < {max_len}),"
        " best AS (SELECT pattern, seq, pid, max(util) AS su FROM occ GROUP BY ALL), loc AS (SELECT pattern, pid, CAST(sum(su) AS BIGINT) AS su FROM best GROUP BY ALL)"
    )


def answers(source: str, num: int, den: int, max_len: int) -> str:
    """(pattern, utility) of all answers up to ``max_len`` items."""
    return (
        f"WITH RECURSIVE {source}, {occurrences(max_len)} SELECT pattern, CAST(sum(su) AS BIGINT) AS utility FROM loc GROUP BY 1"
        f" HAVING sum(su) * {den} >= {num} * (SELECT sum(u) FROM cells)"
    )


def locals_(source: str, num: int, den: int, max_len: int) -> str:
    """CTEs up to ``hu``: local rows under updated partition totals, plus ``tots`` (pid, total)."""
    return (
        f"WITH RECURSIVE {source}, {pruned(num, den)}, {occurrences(max_len, 'base')}, tots AS (SELECT pid, CAST(sum(u) AS BIGINT) AS total FROM base GROUP BY 1),"
        f" hu AS (SELECT pattern, pid, su FROM loc JOIN tots USING (pid) WHERE su * {den} >= {num} * total)"
    )


def bounded(num: int, den: int) -> str:
    """``cand``: local patterns with their scaled bound."""
    return (
        f", cand AS (SELECT pattern, CAST(sum(su * {den} - {num} * total) + (SELECT {num} * sum(total) FROM tots) AS BIGINT) AS bound, CAST(sum(su) AS BIGINT) AS known"
        " FROM hu JOIN tots USING (pid) GROUP BY 1)"
    )
