"""Trips as steps (trip_id, pos, arc_id, t_in, t_out) on the lattice network, and generators of further trips."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trailcube.sources.network import lattice_side
from trailcube.sources.tables import load_table


def _walk(stops: DataFrame, w: int, order: list, start: DataFrame | None = None) -> DataFrame:
    """(trip_id, leg0, n, i, src, dir, a, b): the steps of axis walks, first along x then along y, between successive
    stops (trip_id, gx, gy, at); i counts inside a leg, leg0 is the position where the leg starts, a and b are the
    stops' values of ``at``. start: (trip_id, t0), joined to the legs, which lie by trip already; the steps, hundreds of times as
    many, are neither dealt nor sorted."""
    by = Window.partitionBy("trip_id").orderBy(*order)
    legs = stops.select("trip_id", F.col("gx").alias("hx"), F.col("gy").alias("hy"), F.col("at").alias("b"), *(F.lag(c).over(by).alias(a) for c, a in (("gx", "ox"), ("gy", "oy"), ("at", "a"))), F.row_number().over(by).alias("leg"))
    legs = legs.withColumns({"dx": F.col("hx") - F.col("ox"), "dy": F.col("hy") - F.col("oy")}).withColumn("n", F.abs("dx") + F.abs("dy")).filter("n > 0")
    before = Window.partitionBy("trip_id").orderBy("leg").rowsBetween(Window.unboundedPreceding, -1)
    legs = legs.withColumn("leg0", F.coalesce(F.sum("n").over(before), F.lit(0)))
    legs = legs if start is None else legs.join(start.hint("merge"), "trip_id")
    steps = legs.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("i"))
    j = F.col("i") - F.abs("dx")
    along = F.col("i") < F.abs("dx")
    x = F.when(along, F.col("ox") + F.signum("dx").cast("long") * F.col("i")).otherwise(F.col("hx"))
    y = F.when(along, F.col("oy")).otherwise(F.col("oy") + F.signum("dy").cast("long") * j)
    way = F.when(along, F.when(F.col("dx") > 0, 0).otherwise(1)).otherwise(F.when(F.col("dy") > 0, 2).otherwise(3))
    return steps.select("trip_id", (F.col("leg0") + F.col("i")).cast("int").alias("pos"), ((y * w + x) * 4 + way).cast("long").alias("arc_id"), "n", "i", "a", "b", *([] if start is None else ["t0"]))


def event_trips(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's events of one week are the stops of a trip; the time between two stops is spread evenly."""
    w = lattice_side(spark, sf_dir)
    us = F.unix_micros("ts")
    start = 1_704_067_200_000_000  # 2024-01-01, a Monday
    stops = load_table(spark, sf_dir, "events").select(
        (F.col("user_id") * 10 + F.floor((us - start) / (7 * 86400 * 1_000_000))).cast("long").alias("trip_id"),
        (F.col("user_id") * 7919 % (w - 9) + F.get_json_object("props", "$.k").cast("long") % 10).alias("gx"),
        (F.col("user_id") * 104729 % (w - 9) + F.floor(F.col("value") * 100 + 0.5).cast("long") % 10).alias("gy"),
        us.alias("at"), "event_id",
    )
    at = lambda k: F.timestamp_micros(F.col("a") + F.expr(f"(b - a) * (i + {k}) div n"))
    return _walk(stops, w, ["at", "event_id"]).select("trip_id", "pos", "arc_id", at(0).alias("t_in"), at(1).alias("t_out"))


def order_trips(spark: SparkSession, sf_dir: str, every: int = 1) -> DataFrame:
    """The parts of an order are the stops of a trip, driven on a synthetic clock of 1 to 9 seconds a step; ``every``
    takes one order in so many (a smaller set of trips for sweeps)."""
    w = lattice_side(spark, sf_dir)
    key = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice"]
    lines = load_table(spark, sf_dir, "lineitem").filter((F.col("l_partkey") < w * w) & (F.col("l_orderkey") % every == 0))
    stops = lines.select(F.col("l_orderkey").alias("trip_id"), (F.col("l_partkey") % w).alias("gx"), F.expr(f"l_partkey div {w}").alias("gy"), F.lit(0).cast("long").alias("at"), *key)
    start = load_table(spark, sf_dir, "orders").filter(F.col("o_orderkey") % every == 0).select(F.col("o_orderkey").alias("trip_id"), (F.unix_micros("o_orderdate") + F.col("o_orderkey") % 86400 * 1_000_000).alias("t0"))
    return stamp_steps(_walk(stops, w, key, start).select("trip_id", "pos", "arc_id", "t0"))


def stamp_steps(steps: DataFrame) -> DataFrame:
    """Times of steps (trip_id, pos, arc_id, t0): step i lasts 1 + ((31 trip + 17 i) mod 9) seconds from t0 on. Two
    whole cycles of nine steps last alike, so a step's start needs no running sum."""
    # sum over i < p of ((31 t + 17 i) mod 9): 17 i runs through all residues in nine steps (sum 36); of the r steps behind
    # the last whole cycle each has one less than the one before it, and nine more from 0 on
    p, c = F.col("pos").cast("long"), F.pmod(F.col("trip_id") * 31, F.lit(9))
    r = p % 9
    tail = c * r - F.floor(r * (r - 1) / 2) + F.greatest(F.lit(0).cast("long"), r - 1 - c) * 9
    before = p + F.expr("cast(pos as long) div 9") * 36 + tail
    last = (F.col("trip_id") * 31 + p * 17) % 9 + 1
    t_in = F.col("t0") + before * 1_000_000
    return steps.select("trip_id", "pos", "arc_id", F.timestamp_micros(t_in).alias("t_in"), F.timestamp_micros(t_in + last * 1_000_000).alias("t_out"))


def cut_pieces(steps: DataFrame, lo: int = 8, hi: int = 14) -> DataFrame:
    """Steps with a piece number: each trip in lo..hi pieces of near-equal length (fewer where it is shorter)."""
    n = F.count("*").over(Window.partitionBy("trip_id"))
    want = F.least(F.lit(lo) + F.col("trip_id") % (hi - lo + 1), n)
    return steps.withColumn("piece", F.floor(F.col("pos") * want / n).cast("int"))


def clean_traces(points: DataFrame, max_gap: str = "1 day", max_jump: float = 1e9) -> DataFrame:
    """Raw traces (trip_id, ts, x, y) without traces whose times go back, that pause longer than max_gap or jump."""
    by = Window.partitionBy("trip_id").orderBy("seq")
    gap = F.expr(f"timestamp_seconds(0) + interval {max_gap}").cast("long")
    faults = points.withColumns({"p_ts": F.lag("ts").over(by), "px": F.lag("x").over(by), "py": F.lag("y").over(by)})
    bad = (F.col("ts") <= F.col("p_ts")) | (F.col("ts").cast("long") - F.col("p_ts").cast("long") > gap) | (F.hypot(F.col("x") - F.col("px"), F.col("y") - F.col("py")) > max_jump)
    return points.join(faults.filter(bad).select("trip_id").distinct(), "trip_id", "left_anti")


def trip_stats(steps: DataFrame, nodes: DataFrame, arcs: DataFrame) -> DataFrame:
    """(measure, mean, sigma, most) of arcs and of length in metres per trip."""
    a, b = (nodes.select(F.col("node_id").alias(k), F.col("x").alias(f"{k}x"), F.col("y").alias(f"{k}y")) for k in ("src", "dst"))
    long = arcs.join(a, "src").join(b, "dst").select("arc_id", F.hypot(F.col("dstx") - F.col("srcx"), F.col("dsty") - F.col("srcy")).alias("m"))
    per = steps.join(long, "arc_id").groupBy("trip_id").agg(F.count("*").cast("double").alias("arcs"), F.sum("m").alias("metres"))
    wide = per.select(F.explode(F.array(*(F.struct(F.lit(c).alias("measure"), F.col(c).alias("v")) for c in ("arcs", "metres")))).alias("p")).select("p.*")
    return wide.groupBy("measure").agg(F.round(F.avg("v"), 3).alias("mean"), F.round(F.stddev("v"), 3).alias("sigma"), F.round(F.max("v"), 3).alias("most"))


def neighbour_walks(nodes: DataFrame, arcs: DataFrame, length: int = 5) -> DataFrame:
    """Steps of a trip from every node: its i-th arc is number (trip + i) mod out-degree of those that leave the node, by arc_id; a
    minute each."""
    by = Window.partitionBy("src")
    ranked = arcs.select("arc_id", "src", "dst", (F.row_number().over(by.orderBy("arc_id")) - 1).alias("rank"), F.count("*").over(by).alias("degree"))
    now, out = nodes.select(F.col("node_id").alias("trip_id"), F.col("node_id").alias("at")), None
    when = lambda k: F.timestamp_micros(F.lit(1_704_067_200_000_000 + 60_000_000 * k))
    for i in range(length):
        met = now.join(ranked, F.col("at") == F.col("src")).filter(F.col("rank") == (F.col("trip_id") + i) % F.col("degree"))
        step = met.select("trip_id", F.lit(i).alias("pos"), "arc_id", when(i).alias("t_in"), when(i + 1).alias("t_out"))
        out = step if out is None else out.unionAll(step)
        now = met.select("trip_id", F.col("dst").alias("at"))
    return out
