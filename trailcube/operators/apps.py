"""Uses of the index: travel times, popular paths, flows, positions, meetings, pictures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trailcube.functions.temporal import slot_of


def flow_by_slot(steps: DataFrame, k: int = 7) -> DataFrame:
    """(arc_id, slot, n): entries of each arc in each slot of the week."""
    return steps.groupBy("arc_id", slot_of(F.col("t_in"), k).alias("slot")).agg(F.count("*").alias("n"))


def popular_paths(steps: DataFrame, answers: DataFrame, length: int, k: int) -> DataFrame:
    """(path, n): the k most used runs of ``length`` arcs among the answered trips."""
    by = Window.partitionBy("trip_id").orderBy("pos")
    mine = steps.join(answers.select("trip_id").distinct(), "trip_id", "left_semi")
    runs = mine.select(F.array("arc_id", *(F.lead("arc_id", i).over(by) for i in range(1, length))).alias("arcs")).filter(F.element_at("arcs", length).isNotNull())
    named = runs.select(F.array_join(F.col("arcs").cast("array<string>"), "-").alias("path"))
    return named.groupBy("path").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "path").limit(k)


def travel_times(steps: DataFrame) -> DataFrame:
    """(arc_id, n, mean_s, sd_s): seconds on each arc."""
    s = (F.unix_micros("t_out") - F.unix_micros("t_in")) / 1e6
    return steps.groupBy("arc_id").agg(F.count("*").alias("n"), F.avg(s).alias("mean_s"), F.stddev_samp(s).alias("sd_s"))


def travel_time_anomalies(steps: DataFrame, answers: DataFrame, z: float = 3.0) -> DataFrame:
    """(trip_id, pos, arc_id): steps of the answered trips that took z standard deviations longer than usual."""
    s = (F.unix_micros("t_out") - F.unix_micros("t_in")) / 1e6
    mine = steps.join(answers.select("trip_id").distinct(), "trip_id", "left_semi")
    usual = travel_times(steps).filter("n > 2 and sd_s > 0")
    return mine.join(usual, "arc_id").filter(s > F.col("mean_s") + z * F.col("sd_s")).select("trip_id", "pos", "arc_id")


def positions_at(steps: DataFrame, moments: DataFrame) -> DataFrame:
    """(trip_id, qid, pos, arc_id): as-of join, the last step that each trip had entered at each moment (qid, at). The
    moments are a stated set and are sent to the trips."""
    met = steps.join(F.broadcast(moments), F.col("t_in") <= F.col("at"))
    last = met.groupBy("trip_id", "qid").agg(F.max_by(F.struct("pos", "arc_id"), F.struct("t_in", "pos")).alias("s"))
    return last.select("trip_id", "qid", "s.pos", "s.arc_id")


def meetings(steps: DataFrame, bin_s: int = 3600) -> DataFrame:
    """(a, b, n): pairs of trips that were on an arc at the same time, by an equi-join on (arc, time bin); a pair of
    steps is taken in the first bin that both touch."""
    bins = lambda c: F.floor(F.unix_micros(c) / (bin_s * 1_000_000))
    rows = steps.select("arc_id", "trip_id", "pos", "t_in", "t_out", bins("t_in").alias("b0"), F.explode(F.sequence(bins("t_in"), bins("t_out"))).alias("bin"))
    other = rows.select("arc_id", "bin", *(F.col(c).alias(f"o_{c}") for c in ("trip_id", "pos", "t_in", "t_out", "b0")))
    met = rows.join(other, ["arc_id", "bin"]).filter("trip_id < o_trip_id and t_in <= o_t_out and t_out >= o_t_in and bin = greatest(b0, o_b0)")
    return met.groupBy(F.col("trip_id").alias("a"), F.col("o_trip_id").alias("b")).agg(F.count("*").alias("n"))


def trip_lines(steps: DataFrame, answers: DataFrame, arcs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(id, points) of the answered trips, for a picture."""
    at = nodes.select(F.col("node_id").alias("dst"), "x", "y")
    mine = steps.join(answers.select("trip_id").distinct(), "trip_id", "left_semi").join(arcs.select("arc_id", "dst"), "arc_id").join(at, "dst")
    pts = F.array_sort(F.collect_list(F.struct("pos", "x", "y")))
    return mine.groupBy(F.col("trip_id").alias("id")).agg(F.transform(pts, lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))).alias("points"))
