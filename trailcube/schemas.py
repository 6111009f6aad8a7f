"""Fixed schemas of the index tables and the names of the input tables."""

from __future__ import annotations

TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"]

NODES = "node_id long, x long, y long"
BASE_ARCS = "arc_id long, src long, dst long, cost long"
#: Boxes are four flat columns, so that Parquet statistics and pushed filters see them.
BOX = "x0 long, y0 long, x1 long, y1 long"
#: Span box, then the start (a) and the end (b) of the path.
ARCS = f"arc_id long, src long, dst long, cost long, left_arc long, right_arc long, depth int, lo_node long, hi_node long, {BOX}, ax long, ay long, bx long, by long"
LEVELS = f"node_id long, level int, {BOX}"
STEPS = "trip_id long, pos int, arc_id long, t_in timestamp, t_out timestamp"
POSTINGS = "arc_id long, trip_id long, pos int, t_in timestamp, t_out timestamp, slots long"
WINDOWS = f"qid int, r int, {BOX}, t0 timestamp, t1 timestamp, slots long"
