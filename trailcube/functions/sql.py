"""SQL-visible functions: scalar macros, table functions over index views, and a walk as a Python table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from trailcube.operators.index import TripIndex

SCALARS = [
    "box_overlaps(a0 BIGINT, b0 BIGINT, a1 BIGINT, b1 BIGINT, c0 BIGINT, d0 BIGINT, c1 BIGINT, d1 BIGINT) RETURNS BOOLEAN RETURN a0 <= c1 AND a1 >= c0 AND b0 <= d1 AND b1 >= d0",
    "box_contains(a0 BIGINT, b0 BIGINT, a1 BIGINT, b1 BIGINT, c0 BIGINT, d0 BIGINT, c1 BIGINT, d1 BIGINT) RETURNS BOOLEAN RETURN a0 <= c0 AND a1 >= c1 AND b0 <= d0 AND b1 >= d1",
    "haversine_km(lon0 DOUBLE, lat0 DOUBLE, lon1 DOUBLE, lat1 DOUBLE) RETURNS DOUBLE RETURN 2 * 6371.0 * asin(sqrt(pow(sin((radians(lat1) - radians(lat0)) / 2), 2) + cos(radians(lat0)) * cos(radians(lat1)) * pow(sin((radians(lon1) - radians(lon0)) / 2), 2)))",
    "slot_of(ts TIMESTAMP, k INT) RETURNS INT RETURN CAST((pmod(unix_micros(ts) + 259200000000, 604800000000) * k) DIV 604800000000 AS INT)",
]


class WalkLeg:
    """The axis walk of one leg: (i, arc_id), first along x, then along y."""

    def eval(self, ox: int, oy: int, hx: int, hy: int, w: int):
        x, y, i = ox, oy, 0
        while x != hx:
            yield i, 4 * (y * w + x) + (0 if hx > x else 1)
            x, i = x + (1 if hx > x else -1), i + 1
        while y != hy:
            yield i, 4 * (y * w + x) + (2 if hy > y else 3)
            y, i = y + (1 if hy > y else -1), i + 1


def register(spark: SparkSession, index: TripIndex | None = None) -> None:
    """Register the functions; with an index also its views and ``window_trips`` and ``expand_arc`` over them."""
    for body in SCALARS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {body}")
    spark.udtf.register("walk_leg", F.udtf(WalkLeg, returnType="i int, arc_id long"))
    if index is None:
        return
    index.arcs.createOrReplaceTempView("trail_arcs")
    kids = index.arcs.filter("left_arc is not null").select(F.col("arc_id").alias("parent"), F.explode(F.array("left_arc", "right_arc")).alias("child"))
    kids.createOrReplaceTempView("trail_children")
    depth = index.hierarchy.max_depth + 2
    spark.sql(f"""
CREATE OR REPLACE TEMPORARY FUNCTION expand_arc(id BIGINT) RETURNS TABLE (arc_id BIGINT)
RETURN WITH RECURSIVE walk(arc_id) MAX RECURSION LEVEL {depth} AS (
  SELECT arc_id FROM trail_arcs WHERE arc_id = id
  UNION ALL
  SELECT child FROM walk JOIN trail_children ON parent = walk.arc_id)
SELECT walk.arc_id FROM walk JOIN trail_arcs a ON a.arc_id = walk.arc_id WHERE a.left_arc IS NULL""")
    index.postings.createOrReplaceTempView("trail_postings")
    # The undecided arcs are unpacked down to base arcs inside the query: a recursive walk bounded by the depth.
    spark.sql(f"""
CREATE OR REPLACE TEMPORARY FUNCTION window_trips(qx0 BIGINT, qy0 BIGINT, qx1 BIGINT, qy1 BIGINT, t0 TIMESTAMP, t1 TIMESTAMP, mask BIGINT)
RETURNS TABLE (trip_id BIGINT)
RETURN WITH RECURSIVE walk(root, arc_id, left_arc, right_arc, x0, y0, x1, y1, ax, ay, bx, by) MAX RECURSION LEVEL {depth} AS (
  SELECT arc_id, arc_id, left_arc, right_arc, x0, y0, x1, y1, ax, ay, bx, by FROM trail_arcs
  WHERE NOT obsolete AND x0 <= qx1 AND x1 >= qx0 AND y0 <= qy1 AND y1 >= qy0
  UNION ALL
  SELECT walk.root, c.arc_id, c.left_arc, c.right_arc, c.x0, c.y0, c.x1, c.y1, c.ax, c.ay, c.bx, c.by
  FROM walk JOIN trail_children ON parent = walk.arc_id JOIN trail_arcs c ON c.arc_id = child
  WHERE NOT (walk.ax BETWEEN qx0 AND qx1 AND walk.ay BETWEEN qy0 AND qy1) AND NOT (walk.bx BETWEEN qx0 AND qx1 AND walk.by BETWEEN qy0 AND qy1)
    AND c.x0 <= qx1 AND c.x1 >= qx0 AND c.y0 <= qy1 AND c.y1 >= qy0)
SELECT DISTINCT p.trip_id FROM trail_postings p JOIN (
  SELECT DISTINCT root FROM walk
  WHERE (ax BETWEEN qx0 AND qx1 AND ay BETWEEN qy0 AND qy1) OR (bx BETWEEN qx0 AND qx1 AND by BETWEEN qy0 AND qy1)
     OR (left_arc IS NULL
         AND least((bx - ax) * (qy0 - ay) - (by - ay) * (qx0 - ax), (bx - ax) * (qy1 - ay) - (by - ay) * (qx0 - ax),
                   (bx - ax) * (qy0 - ay) - (by - ay) * (qx1 - ax), (bx - ax) * (qy1 - ay) - (by - ay) * (qx1 - ax)) <= 0
         AND greatest((bx - ax) * (qy0 - ay) - (by - ay) * (qx0 - ax), (bx - ax) * (qy1 - ay) - (by - ay) * (qx0 - ax),
                   (bx - ax) * (qy0 - ay) - (by - ay) * (qx1 - ax), (bx - ax) * (qy1 - ay) - (by - ay) * (qx1 - ax)) >= 0)) r
  ON p.arc_id = r.root
WHERE (t0 IS NULL OR (p.t_in <= t1 AND p.t_out >= t0)) AND (mask IS NULL OR (p.slots & mask) <> 0)""")
