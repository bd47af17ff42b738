"""SQL that states the same results for DuckDB, independently of the engine."""

from __future__ import annotations

from .workloads import SQL

_ESC = r"replace(replace(replace({0}, '\', '\\'), ' ', '\ '), '>', '\>')"


def clean(log: str) -> str:
    """Distinct (sid, eid, item) rows; times as they compare."""
    return f"SELECT DISTINCT CAST(sid AS VARCHAR) AS sid, eid, {_ESC.format('CAST(item AS VARCHAR)')} AS item FROM ({log}) WHERE sid IS NOT NULL AND eid IS NOT NULL AND item IS NOT NULL"


def threshold(min_sup) -> str:
    return str(min_sup) if isinstance(min_sup, int) else f"(SELECT CAST(ceil({min_sup!r} * count(DISTINCT sid)) AS BIGINT) FROM log)"


def mined_cte(log: str, min_sup, max_k: int) -> str:
    """WITH RECURSIVE ... ending in mined(pattern, k, n_events, support)."""
    kept = "SELECT k, n_events, pattern, last, sid, eid FROM (SELECT *, max(r) OVER (PARTITION BY pattern) AS sup FROM (SELECT *, dense_rank() OVER (PARTITION BY pattern ORDER BY sid) AS r FROM ({0}))) WHERE sup >= (SELECT t FROM thr)"
    first = "SELECT 1 AS k, 1 AS n_events, item AS pattern, item AS last, sid, eid FROM log"
    more = f"""SELECT DISTINCT g.k + 1 AS k, g.n_events + CASE WHEN i.eid = g.eid THEN 0 ELSE 1 END AS n_events,
        g.pattern || CASE WHEN i.eid = g.eid THEN ' ' ELSE ' -> ' END || i.item AS pattern, i.item AS last, g.sid, i.eid
        FROM (SELECT *, min(eid) OVER (PARTITION BY pattern, sid) AS low FROM grown WHERE k < {max_k}) g
        JOIN frequent i ON g.sid = i.sid AND ((i.eid = g.eid AND i.item > g.last) OR (i.eid > g.eid AND g.eid = g.low))"""
    return f"""WITH RECURSIVE log AS MATERIALIZED ({clean(log)}), thr AS MATERIALIZED (SELECT {threshold(min_sup)} AS t),
    frequent AS MATERIALIZED (SELECT * FROM log WHERE item IN (SELECT item FROM log GROUP BY item HAVING count(DISTINCT sid) >= (SELECT t FROM thr))),
    grown AS ({kept.format(first)} UNION ALL {kept.format(more)}),
    mined AS MATERIALIZED (SELECT pattern, k, n_events, count(DISTINCT sid) AS support FROM grown GROUP BY ALL)"""


COLUMNS = "pattern, CAST(k AS INTEGER) AS k, CAST(n_events AS INTEGER) AS n_events, CAST(support AS BIGINT) AS support"


def mine(workload: str, min_sup, max_k: int, where: str = "") -> str:
    return f"{mined_cte(SQL[workload], min_sup, max_k)} SELECT {COLUMNS} FROM mined {where}"


def _whole(c: str) -> str:
    """Escaped blanks as one character, so that splitting at blanks is right."""
    return f"replace({c}, '\\ ', chr(1))"


def events_of(p: str) -> str:
    return f"[string_split(e, ' ') FOR e IN string_split({_whole(p)}, ' -> ')]"


def embeds(a: str, b: str) -> str:
    """a, b: SQL of lists of item lists."""
    fold = f"list_min(list_filter(range(1, len({b}) + 1), lambda j: j > acc AND list_has_all(({b})[j], ({a})[i])))"
    return f"list_reduce(list_prepend(CAST(0 AS BIGINT), range(1, len({a}) + 1)), lambda acc, i: CASE WHEN acc < 0 THEN CAST(-1 AS BIGINT) ELSE coalesce({fold}, CAST(-1 AS BIGINT)) END) >= 0"


def pairs(workload: str, min_sup) -> str:
    return f"""{mined_cte(SQL[workload], min_sup, 2)}
    SELECT CASE WHEN n_events = 2 THEN string_split(pattern, ' -> ')[1] ELSE string_split(pattern, ' ')[1] END AS first,
           CASE WHEN n_events = 2 THEN string_split(pattern, ' -> ')[2] ELSE string_split(pattern, ' ')[2] END AS second,
           CASE WHEN n_events = 2 THEN 'SEQ' ELSE 'SET' END AS relation, CAST(support AS BIGINT) AS support FROM mined WHERE k = 2"""


def rules(workload: str, min_sup, max_k: int, min_conf: float, lhs: str) -> str:
    test = embeds("a.ev", "b.ev") if lhs == "any" else "starts_with(b.pattern, a.pattern || ' ')"
    return f"""{mined_cte(SQL[workload], min_sup, max_k)}, p AS MATERIALIZED (SELECT pattern, support, {events_of('pattern')} AS ev FROM mined)
    SELECT a.pattern AS lhs, b.pattern AS rhs, CAST(a.support AS BIGINT) AS lhs_support, CAST(b.support AS BIGINT) AS rhs_support, round(b.support / a.support, 6) AS confidence
    FROM p a JOIN p b ON a.pattern <> b.pattern AND len(a.pattern) < len(b.pattern) WHERE b.support / a.support >= {min_conf} AND {test}"""


def labelled_cte(bad: str, good: str, min_sup, max_k: int) -> str:
    return f"""{mined_cte(SQL[bad], min_sup, max_k)},
    good_events AS (SELECT sid, eid, list({_whole("item")}) AS items FROM ({clean(good)}) GROUP BY ALL),
    good AS MATERIALIZED (SELECT sid, list(items ORDER BY eid) AS ev FROM good_events GROUP BY sid),
    p AS MATERIALIZED (SELECT pattern, k, support, {events_of('pattern')} AS ev FROM mined),
    counts AS (SELECT p.pattern, count(*) AS n FROM p JOIN good ON {embeds('p.ev', 'good.ev')} GROUP BY p.pattern),
    lab AS MATERIALIZED (SELECT p.pattern, p.ev, CAST(p.k AS INTEGER) AS k, CAST(p.support AS BIGINT) AS sup_bad, CAST(coalesce(n, 0) AS BIGINT) AS sup_good,
        p.support / (p.support + coalesce(n, 0)) AS confidence FROM p LEFT JOIN counts ON p.pattern = counts.pattern),
    s1 AS MATERIALIZED (SELECT * FROM lab WHERE sup_good <= 0.25 * (SELECT count(*) FROM good)),
    s2 AS MATERIALIZED (SELECT * FROM s1 b WHERE NOT EXISTS (SELECT 1 FROM s1 a WHERE a.k < b.k AND a.sup_bad = b.sup_bad AND {embeds('a.ev', 'b.ev')})),
    s3 AS MATERIALIZED (SELECT * FROM s2 b WHERE NOT EXISTS (SELECT 1 FROM s2 a WHERE a.k < b.k AND a.confidence > b.confidence AND {embeds('a.ev', 'b.ev')}))"""
