"""Baselines: linear scan of all steps, and inverted indexes without the hierarchy as a spatial index."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trailcube.functions.geometry import segment_hits
from trailcube.operators.index import TripIndex
from trailcube.operators.search import asked, clipped_slots, exact_hits, posting_hits, refine_candidates, slots_open, time_open, with_ends


def linear_scan(steps: DataFrame, nodes: DataFrame, base_arcs: DataFrame, windows: DataFrame, k: int = 64) -> DataFrame:
    """(qid, trip_id): every step of every trip is tested against every window. The windows are a stated set and are
    sent to the steps; exact in space and time."""
    geo = with_ends(base_arcs, nodes)
    rows = steps.join(geo, "arc_id").join(F.broadcast(asked(windows)), segment_hits("ax", "ay", "bx", "by") & time_open("t_in", "t_out"))
    return rows.filter(slots_open(clipped_slots(k=k))).select("qid", "trip_id").distinct()


def inverted_base(steps: DataFrame, nodes: DataFrame, base_arcs: DataFrame, windows: DataFrame, k: int = 64) -> DataFrame:
    """(qid, trip_id): base arcs in the window, then their postings."""
    q = asked(windows)
    hits = exact_hits(base_arcs, nodes, q)
    rows = steps.join(hits, "arc_id").join(F.broadcast(q.select("qid", "qt0", "qt1", "qslots")), "qid")
    return rows.filter(time_open("t_in", "t_out") & slots_open(clipped_slots(k=k))).select("qid", "trip_id").distinct()


def inverted_hierarchy(index: TripIndex, windows: DataFrame) -> DataFrame:
    """(qid, trip_id): every arc of the hierarchy is tested against every window, without descent or skipping; then
    refinement and postings as in the index."""
    q = F.broadcast(asked(windows))
    from trailcube.functions.geometry import overlaps

    found = index.arcs.join(q, overlaps()).select("qid", "arc_id", F.lit(False).alias("sure"))
    return posting_hits(index, windows, refine_candidates(index, windows, found, {"endpoint", "points"})).select("qid", "trip_id").distinct()
