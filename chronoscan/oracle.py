"""SQL for DuckDB that says what the queries say, written apart from them."""

from __future__ import annotations

_DAY = "datediff('day', DATE '1992-01-01', CAST({0} AS DATE))"
_LINK = "SELECT page_id, url, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages"

GRAPH_SQL = {
    "hub": f"""SELECT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst, {_DAY.format('l_shipdate')} AS start,
       {_DAY.format('l_shipdate')} + l_linenumber AS "end", CAST(round(l_extendedprice * 100) AS BIGINT) AS weight
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey""",
    "trade": f"""SELECT 2 * l_suppkey + 1 AS src, 2 * o_custkey AS dst, {_DAY.format('l_shipdate')} AS start,
       {_DAY.format('l_shipdate')} + l_linenumber AS "end", CAST(round(l_extendedprice * 100) AS BIGINT) AS weight
FROM lineitem JOIN orders ON l_orderkey = o_orderkey
UNION ALL
SELECT 2 * o_custkey, 2 * l_suppkey + 1, {_DAY.format('o_orderdate')}, {_DAY.format('o_orderdate')} + 1 + (l_orderkey + l_linenumber) % 3, CAST(round(l_extendedprice * 100) AS BIGINT) // 10
FROM lineitem JOIN orders ON l_orderkey = o_orderkey""",
    "events": """SELECT user_id AS src, CAST(json_extract(props, '$.k') AS BIGINT) AS dst, epoch_us(ts) AS start,
       epoch_us(ts) + 60000000 * (1 + event_id % 30) AS "end", CAST(round(value * 100) AS BIGINT) AS weight FROM events""",
    "part": """SELECT l_partkey AS src, (31 * l_partkey + 17 * l_suppkey + l_linenumber) % (SELECT count(*) FROM part) AS dst,
       (7919 * l_orderkey + 104729 * l_linenumber + 31 * l_partkey) % 1000 AS start,
       (7919 * l_orderkey + 104729 * l_linenumber + 31 * l_partkey) % 1000 + 1 + l_suppkey % 5 AS "end", CAST(round(l_quantity) AS BIGINT) AS weight FROM lineitem""",
    "web": f"""SELECT page_id AS src, CAST('0x' || substr(md5(href), 1, 8) AS BIGINT) % (SELECT count(*) FROM pages) AS dst,
       CAST('0x' || substr(md5(url || href), 1, 8) AS BIGINT) % 1000 AS start,
       CAST('0x' || substr(md5(url || href), 1, 8) AS BIGINT) % 1000 + 1 + CAST('0x' || substr(md5(href), 9, 8) AS BIGINT) % 5 AS "end", length(href) AS weight FROM ({_LINK})""",
}


def edges(graph: str, window: tuple[int, int] | None = None) -> str:
    """CTEs `e`: the graph's edges, all or in a window, and `f`: the least departure vertex."""
    where = f' WHERE start >= {window[0]} AND "end" <= {window[1]}' if window else ""
    return f"""g AS MATERIALIZED ({GRAPH_SQL[graph]}),
e AS MATERIALIZED (SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(start AS BIGINT) AS start, CAST("end" AS BIGINT) AS "end", CAST(weight AS BIGINT) AS weight FROM g{where}),
f AS (SELECT min(src) AS source FROM e)"""


#: problem: (label of a departure from the source, update, best, answer from (d, t), best answer, its column)
LABELS = {
    "reach": ("0", "s.d", "min", "0", "min", "hit"),
    "earliest": ('"end"', 'e."end"', "min", "t", "min", "arrival"),
    "fastest": ("start", "s.d", "max", "t - d", "min", "duration"),
    "shortest": ("weight", "s.d + e.weight", "min", "d", "min", "dist"),
    "minhops": ("1", "s.d + 1", "min", "d", "min", "hops"),
    "widest": ("weight", "least(s.d, e.weight)", "max", "d", "max", "width"),
    "latest": ("start", "s.d", "max", "d", "max", "departure"),
    "reliable": ("1000000 * weight // (1 + weight)", "s.d * e.weight // (1 + e.weight)", "max", "d", "max", "millionths"),
}


def labels(graph: str, problem: str, strict: bool = False, window: tuple[int, int] | None = None, sources: str | None = None) -> str:
    """CTEs with `s` (source, vid, t, d): the best label of every arrival time, by keyed recursion."""
    first, update, best, *_ = LABELS[problem]
    better = "<" if best == "min" else ">"
    legal = "<" if strict else "<="
    chosen = f"q AS ({sources})" if sources else "q AS (SELECT source FROM f)"
    return f"""WITH RECURSIVE {edges(graph, window)},
{chosen},
s(source, vid, t, d) USING KEY (source, vid, t) AS (
  SELECT q.source, dst, "end", CAST({best}({first}) AS BIGINT) FROM e JOIN q ON e.src = q.source GROUP BY ALL
  UNION
  SELECT c.source, c.vid, c.t, c.d FROM (
    SELECT s.source, e.dst AS vid, e."end" AS t, CAST({best}({update}) AS BIGINT) AS d FROM s JOIN e ON e.src = s.vid AND s.t {legal} e.start GROUP BY ALL) c
  LEFT JOIN recurring.s r ON r.source = c.source AND r.vid = c.vid AND r.t = c.t WHERE r.d IS NULL OR c.d {better} r.d)
"""


def answers(graph: str, problem: str, **options) -> str:
    _, _, _, answer, best, column = LABELS[problem]
    if problem == "reach":
        return labels(graph, problem, **options) + "SELECT DISTINCT source, vid FROM s WHERE vid <> source"
    return labels(graph, problem, **options) + f"SELECT source, vid, {best}({answer}) AS {column} FROM s WHERE vid <> source GROUP BY source, vid"


def top_k(graph: str, **options) -> str:
    n = "(SELECT count(*) // 10 FROM (SELECT src FROM g UNION SELECT dst FROM g))"
    return labels(graph, "shortest", **options) + f""", a AS (SELECT source, vid, min(d) AS dist FROM s WHERE vid <> source GROUP BY source, vid)
SELECT source, CAST(rank AS BIGINT) AS rank, vid, dist FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY dist, vid) AS rank FROM a) WHERE rank <= {n}"""


def instances(graph: str, strict: bool = False, window: tuple[int, int] | None = None) -> str:
    """CTEs `i` (vid, time, kind) and `h`: with the hyper node of each, found by as-of joins, not by windows over kinds."""
    legal, after, fresh = ("<", ">", ">=") if strict else ("<=", ">=", ">")
    return f"""WITH {edges(graph, window)},
o AS (SELECT DISTINCT src AS vid, start AS time FROM e),
a AS (SELECT DISTINCT dst AS vid, "end" AS time FROM e),
i AS (SELECT vid, time, 0 AS kind FROM a UNION ALL SELECT vid, time, 1 FROM o),
p AS (SELECT vid, time, lag(time) OVER (PARTITION BY vid ORDER BY time) AS prev FROM o),
l AS (SELECT p.vid, p.time, p.prev, a.time AS latest FROM p ASOF LEFT JOIN a ON p.vid = a.vid AND p.time {after} a.time),
y AS MATERIALIZED (SELECT vid, time FROM l WHERE prev IS NULL OR latest {fresh} prev),
h AS MATERIALIZED (
  SELECT a.vid, a.time, 0 AS kind, y.time AS h_time FROM a ASOF LEFT JOIN y ON a.vid = y.vid AND a.time {legal} y.time
  UNION ALL SELECT o.vid, o.time, 1, y.time FROM o ASOF LEFT JOIN y ON o.vid = y.vid AND o.time >= y.time)
"""
