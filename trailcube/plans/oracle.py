"""The same rows in SQL (DuckDB): network, walks and windows from the tables, and brute-force answers."""

from __future__ import annotations

W = "w AS (SELECT CAST(floor(sqrt(count(*))) AS BIGINT) AS w FROM part)"

NODES = """nodes AS (
  SELECT p_partkey::BIGINT AS node_id, (1000 * (p_partkey % w) + 8 * p_size)::BIGINT AS x,
         (1000 * (p_partkey // w) + 8 * ((31 * p_size + 17 * p_partkey) % 50))::BIGINT AS y
  FROM part, w WHERE p_partkey < w * w)"""

ARCS = """moves(d, dx, dy) AS (VALUES (0, 1, 0), (1, -1, 0), (2, 0, 1), (3, 0, -1)),
arcs AS (
  SELECT 4 * src + d AS arc_id, src, hy * w + hx AS dst,
         1000 * (CASE WHEN lane % 8 = 0 THEN 10 WHEN lane % 4 = 0 THEN 20 ELSE 40 END)
           + (7919 * src + 104729 * (hy * w + hx)) % 997 AS cost
  FROM (SELECT node_id AS src, d, w, node_id % w + dx AS hx, node_id // w + dy AS hy,
               CASE WHEN dx <> 0 THEN node_id // w ELSE node_id % w END AS lane
        FROM nodes, w, moves)
  WHERE hx >= 0 AND hy >= 0 AND hx < w AND hy < w)"""

GEO = """geo AS (
  SELECT arc_id, a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by_
  FROM arcs JOIN nodes a ON a.node_id = src JOIN nodes b ON b.node_id = dst)"""

EVENT_STOPS = """stops AS (
  SELECT 10 * user_id + floor((epoch_us(ts) - 1704067200000000) / (7 * 86400 * 1000000::BIGINT))::BIGINT AS trip_id,
         (7919 * user_id) % (w - 9) + CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS gx,
         (104729 * user_id) % (w - 9) + CAST(floor(100 * value + 0.5) AS BIGINT) % 10 AS gy,
         epoch_us(ts) AS tm, event_id AS o
  FROM events, w)"""

ORDER_STOPS = """stops AS (
  SELECT l_orderkey AS trip_id, l_partkey % w AS gx, l_partkey // w AS gy, 0::BIGINT AS tm,
         row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice) AS o
  FROM lineitem, w WHERE l_partkey < w * w)"""

WALK = """legs AS (
  SELECT *, hx - ox AS dx, hy - oy AS dy, abs(hx - ox) + abs(hy - oy) AS n FROM (
    SELECT trip_id, gx AS hx, gy AS hy, tm AS b, lag(gx) OVER v AS ox, lag(gy) OVER v AS oy, lag(tm) OVER v AS a,
           row_number() OVER v AS leg
    FROM stops WINDOW v AS (PARTITION BY trip_id ORDER BY tm, o))),
numbered AS (
  SELECT *, coalesce(sum(n) OVER (PARTITION BY trip_id ORDER BY leg ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS leg0
  FROM legs WHERE n > 0),
walked AS (SELECT *, unnest(range(n)) AS i FROM numbered),
placed AS (
  SELECT trip_id, (leg0 + i)::INT AS pos, n, i, a, b,
         CASE WHEN i < abs(dx) THEN ox + sign(dx) * i ELSE hx END::BIGINT AS gx,
         CASE WHEN i < abs(dx) THEN oy ELSE oy + sign(dy) * (i - abs(dx)) END::BIGINT AS gy,
         CASE WHEN i < abs(dx) THEN (CASE WHEN dx > 0 THEN 0 ELSE 1 END) ELSE (CASE WHEN dy > 0 THEN 2 ELSE 3 END) END AS d
  FROM walked)"""

EVENT_STEPS = """steps AS (
  SELECT trip_id, pos, 4 * (gy * w + gx) + d AS arc_id, a + ((b - a) * i) // n AS u0, a + ((b - a) * (i + 1)) // n AS u1
  FROM placed, w)"""

ORDER_STEPS = """timed AS (
  SELECT trip_id, pos, 4 * (gy * w + gx) + d AS arc_id, 1 + (31 * trip_id + 17 * pos) % 9 AS s FROM placed, w),
steps AS (
  SELECT trip_id, pos, arc_id, t0 + 1000000 * (run - s) AS u0, t0 + 1000000 * run AS u1 FROM (
    SELECT t.*, epoch_us(o_orderdate) + (o_orderkey % 86400) * 1000000 AS t0,
           (sum(s) OVER (PARTITION BY trip_id ORDER BY pos))::BIGINT AS run
    FROM timed t JOIN orders ON o_orderkey = trip_id))"""


def net(*more: str) -> str:
    return "WITH " + ", ".join([W, NODES, ARCS, *more])


def event_steps() -> list[str]:
    return [EVENT_STOPS, WALK, EVENT_STEPS]


#: Where week intervals start: (table, key 0..n-1 without gaps, time).
EVENT_TIMES, ORDER_TIMES = ("events", "event_id", "ts"), ("orders", "o_orderkey", "o_orderdate")


def windows(rs: list[int], n: int = 100, interval: bool = False, slots: bool = False, times: tuple[str, str, str] = EVENT_TIMES) -> list[str]:
    """CTE q: qid, r, box, u0/u1 (null without interval), lo/hi slots (null without slots; k = 64)."""
    values = ", ".join(f"({r})" for r in rs)
    time = "e.tm" if interval else "NULL::BIGINT"
    until = "e.tm + 7 * 86400 * 1000000::BIGINT" if interval else "NULL::BIGINT"
    lo, hi = ("(qid % 7) * 64 // 7", "((qid % 7 + 1) * 64 - 1) // 7") if slots else ("NULL::INT", "NULL::INT")
    source, key, ts = times
    join = f"JOIN (SELECT {key} AS k, epoch_us({ts}) AS tm FROM {source}) e ON e.k = (qid * 7919) % (SELECT count(*) FROM {source})" if interval else ""
    return [
        "box AS (SELECT count(*) AS n, max(x) - min(x) AS wx, max(y) - min(y) AS wy FROM nodes)",
        f"""q AS (
  SELECT qid, r, x AS x0, y AS y0, x + (wx >> r) AS x1, y + (wy >> r) AS y1, {time} AS q0, {until} AS q1, {lo} AS lo, {hi} AS hi
  FROM (SELECT unnest(range({n}))::INT AS qid) g CROSS JOIN (VALUES {values}) s(r) CROSS JOIN box
  JOIN nodes ON node_id = (qid * 7919::BIGINT + 13) % n {join})""",
    ]


HIT = """hit AS (
  SELECT qid, r, arc_id FROM (
    SELECT qid, r, arc_id,
           (bx - ax) * (y0 - ay) - (by_ - ay) * (x0 - ax) AS s1, (bx - ax) * (y1 - ay) - (by_ - ay) * (x0 - ax) AS s2,
           (bx - ax) * (y0 - ay) - (by_ - ay) * (x1 - ax) AS s3, (bx - ax) * (y1 - ay) - (by_ - ay) * (x1 - ax) AS s4
    FROM geo JOIN q ON least(ax, bx) <= x1 AND greatest(ax, bx) >= x0 AND least(ay, by_) <= y1 AND greatest(ay, by_) >= y0)
  WHERE least(s1, s2, s3, s4) <= 0 AND greatest(s1, s2, s3, s4) >= 0)"""


def slot(us: str) -> str:
    return f"((({us} + 259200000000) % 604800000000) * 64) // 604800000000"


#: Does the run of slots from c0 to c1 (times) meet lo..hi? A run of a period or more, or one that comes back to its
#: own first slot, meets all.
SLOT_TEST = f"""(lo IS NULL OR c1 - c0 >= 604800000000
   OR ({slot('c0')} = {slot('c1')} AND (c1 - c0) * 64 > 604800000000)
   OR ({slot('c0')} <= {slot('c1')} AND {slot('c0')} <= hi AND {slot('c1')} >= lo)
   OR ({slot('c0')} > {slot('c1')} AND ({slot('c0')} <= hi OR {slot('c1')} >= lo)))"""

ANSWERS = f"""answers AS (
  SELECT DISTINCT r, qid, trip_id FROM (
    SELECT q.r, q.qid, trip_id, lo, hi, greatest(u0, coalesce(q0, u0)) AS c0, least(u1, coalesce(q1, u1)) AS c1
    FROM steps JOIN hit USING (arc_id) JOIN q ON q.qid = hit.qid AND q.r = hit.r
    WHERE q0 IS NULL OR (u0 <= q1 AND u1 >= q0))
  WHERE {SLOT_TEST})"""


def order_steps() -> list[str]:
    return [ORDER_STOPS, WALK, ORDER_STEPS]


def answers(rs: list[int], select: str = "SELECT qid, trip_id FROM answers", n: int = 100, interval: bool = False, slots: bool = False, orders: bool = False) -> str:
    steps, times = (order_steps(), ORDER_TIMES) if orders else (event_steps(), EVENT_TIMES)
    return net(GEO, *steps, *windows(rs, n, interval, slots, times), HIT, ANSWERS) + " " + select


def grid(rs: list[int], orders: bool = False) -> str:
    """(kind, r, n): answers under each set of constraints, by window size."""
    kinds = (("space", False, False), ("interval", True, False), ("slots", False, True), ("both", True, True))
    return " UNION ALL ".join(f"SELECT * FROM ({answers(rs, f"SELECT '{kind}' AS kind, r, count(*) AS n FROM answers GROUP BY r", 100, i, s, orders)})" for kind, i, s in kinds)


#: The network of nearest neighbours, and walks of five arcs from every node on it.
NEIGHBOURS = """p AS (SELECT vec_id AS node_id, round(embedding[1]::DOUBLE * 1000000)::BIGINT AS x, round(embedding[2]::DOUBLE * 1000000)::BIGINT AS y FROM embeddings),
near AS (SELECT a.node_id AS src, b.node_id AS dst, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2 FROM p a JOIN p b ON a.node_id <> b.node_id
         QUALIFY row_number() OVER (PARTITION BY a.node_id ORDER BY d2, b.node_id) <= 3),
pairs AS (SELECT src, dst, d2 FROM near UNION SELECT dst, src, d2 FROM near),
arcs AS (SELECT row_number() OVER (ORDER BY src, dst) - 1 AS arc_id, src, dst, floor(sqrt(d2::DOUBLE))::BIGINT * 1000 + (7919 * src + 104729 * dst) % 997 AS cost FROM pairs),
nodes AS (SELECT * FROM p)"""

NEIGHBOUR_WALKS = """ranked AS (SELECT arc_id, src, dst, row_number() OVER (PARTITION BY src ORDER BY arc_id) - 1 AS k, count(*) OVER (PARTITION BY src) AS deg FROM arcs),
walk(trip_id, pos, node, arc_id) AS (
  SELECT node_id, -1, node_id, NULL::BIGINT FROM nodes
  UNION ALL
  SELECT trip_id, pos + 1, dst, r.arc_id FROM walk JOIN ranked r ON r.src = walk.node AND r.k = (trip_id + pos + 1) % deg WHERE pos < 4),
steps AS (SELECT trip_id, pos, arc_id, 1704067200000000 + 60000000 * pos AS u0, 1704067260000000 + 60000000 * pos AS u1 FROM walk WHERE pos >= 0)"""


def neighbour_answers(r: int) -> str:
    return "WITH RECURSIVE " + ", ".join([NEIGHBOURS, GEO, NEIGHBOUR_WALKS, *windows([r]), HIT, ANSWERS]) + " SELECT qid, trip_id FROM answers"


def stamp(us: str, name: str) -> str:
    return f"make_timestamp({us}) AT TIME ZONE 'UTC' AS {name}"
