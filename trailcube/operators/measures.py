"""Cost and accuracy measures of the experiments."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trailcube.operators.baselines import inverted_base
from trailcube.operators.hierarchy import Hierarchy
from trailcube.operators.index import TripIndex
from trailcube.operators.search import asked, exact_hits, find_candidates, flat_confirmed, posting_hits, refine_candidates, window_query


def timed(make: Callable[[], DataFrame], repeats: int = 1) -> tuple[float, int]:
    """(mean seconds, rows) of running a query to a count."""
    rows, begin = 0, time.perf_counter()
    for _ in range(repeats):
        rows = make().count()
    return (time.perf_counter() - begin) / repeats, rows


def step_times(ix: TripIndex, windows: DataFrame) -> dict[str, float]:
    """Seconds of the three steps of a batch of windows, each from written inputs."""
    out, begin = {}, time.perf_counter()
    found = ix.store.put(find_candidates(ix, windows), "timed-candidates")
    out["candidates"] = time.perf_counter() - begin
    begin = time.perf_counter()
    confirmed = refine_candidates(ix, windows, found)
    out["refine"] = time.perf_counter() - begin
    out["collect"], out["answers"] = timed(lambda: posting_hits(ix, windows, confirmed).select("qid", "trip_id").distinct())
    return out


def counters(ix: TripIndex, windows: DataFrame) -> DataFrame:
    """(counter, n): candidate arcs, those certain from containment, confirmed arcs, postings touched, answers."""
    found = ix.store.put(find_candidates(ix, windows), "counted-candidates")
    confirmed = refine_candidates(ix, windows, found)
    hits = posting_hits(ix, windows, confirmed)
    rows = [
        ("candidates", found), ("contained", found.filter("sure")), ("confirmed", confirmed), ("postings", hits), ("answers", hits.select("qid", "trip_id").distinct()),
    ]
    out = None
    for name, df in rows:
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("counter"), "n")
        out = one if out is None else out.unionAll(one)
    return out


def precision(ix: TripIndex, steps: DataFrame, net: tuple[DataFrame, DataFrame, int], windows: dict[int, DataFrame]) -> DataFrame:
    """(r, exact, missed, reported, ratio): exact answers, those that the index lacks (none), reported ones, and exact over
    reported, by window size."""
    out = None
    for r, w in windows.items():
        exact = inverted_base(steps, net[0], net[1], w).withColumn("is_exact", F.lit(1))
        said = window_query(ix, w).withColumn("is_said", F.lit(1))
        both = exact.join(said, ["qid", "trip_id"], "full")
        row = both.agg(F.count("is_exact").alias("exact"), F.count_if(F.col("is_said").isNull()).alias("missed"), F.count("is_said").alias("reported"))
        row = row.select(F.lit(r).alias("r"), "exact", "missed", "reported", F.round(F.col("exact") / F.col("reported"), 4).alias("ratio"))
        out = row if out is None else out.unionAll(row)
    return out


def one_batch(sizes: dict[int, DataFrame]) -> tuple[DataFrame, Column]:
    """The windows of all sizes under one numbering, and the size by these numbers."""
    rs, batch = list(sizes), None
    for j, r in enumerate(rs):
        w = sizes[r].withColumn("qid", F.col("qid") * len(rs) + j)
        batch = w if batch is None else batch.unionAll(w)
    return batch, F.element_at(F.array(*map(F.lit, rs)), F.col("qid") % len(rs) + 1)


def answers_by_kind(ix: TripIndex, steps: DataFrame, windows: dict[str, dict[int, DataFrame]]) -> DataFrame:
    """(kind, r, n): exact answers of the index under each set of constraints, by window size. The windows of all sizes of a kind
    are one batch."""
    out = None
    for kind, sizes in windows.items():
        batch, r = one_batch(sizes)
        found = window_query(ix, batch, verify=None if kind == "space" else steps)
        rows = found.groupBy(r.alias("r")).agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "r", "n")
        out = rows if out is None else out.unionAll(rows)
    return out


def _every_size(rows: DataFrame, sizes: dict[int, DataFrame]) -> DataFrame:
    """Rows by r, with a row for sizes without any."""
    return rows.sparkSession.createDataFrame([(r,) for r in sizes], "r int").join(rows, "r", "left")


def answer_sizes(ix: TripIndex, windows: dict[int, DataFrame]) -> DataFrame:
    """(r, n): answers by window size; all sizes are one batch."""
    batch, r = one_batch(windows)
    rows = window_query(ix, batch).groupBy(r.alias("r")).agg(F.count("*").alias("n"))
    return _every_size(rows, windows).select("r", F.coalesce("n", F.lit(0)).alias("n"))


def answered_lengths(ix: TripIndex, steps: DataFrame, windows: dict[int, DataFrame]) -> DataFrame:
    """(r, mean_arcs): base arcs of an answered trip, over all answers; all sizes are one batch."""
    length = steps.groupBy("trip_id").agg(F.count("*").alias("arcs"))
    batch, r = one_batch(windows)
    per = window_query(ix, batch).groupBy("trip_id", r.alias("r")).agg(F.count("*").alias("n"))
    rows = per.join(length.hint("merge"), "trip_id").groupBy("r").agg(F.round(F.sum(F.col("n") * F.col("arcs")) / F.sum("n"), 4).alias("mean_arcs"))
    return _every_size(rows, windows).select("r", "mean_arcs")


def disk_or_memory(ix: TripIndex, windows: DataFrame) -> dict[str, float]:
    """Seconds of collecting trips of confirmed arcs with the postings read from files, and with them held in memory."""
    confirmed = ix.store.put(flat_confirmed(ix, windows), "placed-confirmed")
    out = {}
    for name in ("disk", "memory"):
        held = replace(ix, postings=ix.postings.persist() if name == "memory" else ix.postings)
        held.postings.count()
        out[name] = timed(lambda held=held: posting_hits(held, windows, confirmed).select("qid", "trip_id").distinct())[0]
    ix.postings.unpersist()
    return out


def arcs_inside(base_arcs: DataFrame, nodes: DataFrame, windows: dict[int, DataFrame]) -> DataFrame:
    """(r, n): base arcs that meet the windows of each size, all windows together."""
    out = None
    for r, w in windows.items():
        row = exact_hits(base_arcs, nodes, asked(w)).agg(F.count("*").alias("n")).select(F.lit(r).alias("r"), "n")
        out = row if out is None else out.unionAll(row)
    return out


def network_report(h: Hierarchy) -> DataFrame:
    """(nodes, base_arcs, arcs, max_depth, levels)."""
    arcs = h.arcs.agg(F.count_if(F.col("left_arc").isNull()).alias("base_arcs"), F.count("*").alias("arcs"), F.max("depth").alias("max_depth"))
    nodes = h.nodes.agg(F.count("*").alias("nodes"), F.count_distinct("level").alias("levels"))
    return nodes.join(F.broadcast(arcs))


def compression_report(steps: DataFrame, coded: dict[str, DataFrame]) -> DataFrame:
    """(coding, arcs, ratio): arcs of the coded trips, and how many times fewer these are."""
    before = steps.count()
    out = None
    for name, df in coded.items():
        row = df.agg(F.count("*").alias("arcs")).select(F.lit(name).alias("coding"), "arcs", F.round(F.lit(before) / F.col("arcs"), 4).alias("ratio"))
        out = row if out is None else out.unionAll(row)
    return out


def bytes_of(ix: TripIndex, part: str) -> int:
    """Size of a stored part of the index."""
    jvm = ix.spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(ix.store.path(dict((name, path) for name, path, _ in ix.parts).get(part, part)))
    return p.getFileSystem(ix.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()
