"""Synthetic trips along shortest paths, as in the large experiments: drawn ends, a distance bound, driven on a clock."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.operators.compress import compress_trips
from trailcube.operators.hierarchy import Hierarchy
from trailcube.operators.index import TripIndex
from trailcube.operators.routing import hierarchy_route
from trailcube.operators.search import window_query
from trailcube.sources.tables import load_table
from trailcube.sources.trips import cut_pieces, stamp_steps


def order_ends(spark: SparkSession, sf_dir: str, nodes: DataFrame) -> DataFrame:
    """(trip_id, src, dst, km, t0): the first and last stop of each order on the network, and their planar distance."""
    key = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice"]
    lines = load_table(spark, sf_dir, "lineitem").join(nodes.select(F.col("node_id").alias("l_partkey")), "l_partkey", "left_semi")
    ends = lines.groupBy(F.col("l_orderkey").alias("trip_id")).agg(F.min_by("l_partkey", F.struct(*key)).alias("src"), F.max_by("l_partkey", F.struct(*key)).alias("dst")).filter("src <> dst")
    at = lambda k: nodes.select(F.col("node_id").alias(k), F.col("x").alias(f"{k}x"), F.col("y").alias(f"{k}y"))
    far = ends.join(at("src"), "src").join(at("dst"), "dst").withColumn("km", F.hypot(F.col("srcx") - F.col("dstx"), F.col("srcy") - F.col("dsty")) / 1000)
    start = load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("trip_id"), (F.unix_micros("o_orderdate") + F.col("o_orderkey") % 86400 * 1_000_000).alias("t0"))
    return far.join(start, "trip_id").select("trip_id", "src", "dst", "km", "t0")


def drawn_ends(nodes: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """(trip_id, src, dst, km, t0): n pairs of nodes drawn by hash, starting at random times from 2008 on."""
    count = nodes.count()
    spark = nodes.sparkSession
    draw = lambda k: F.pmod(F.xxhash64(F.lit(seed), F.lit(k), "id"), F.lit(count))
    rank = nodes.select("node_id", "x", "y")
    pairs = spark.range(n).select(F.col("id").alias("trip_id"), draw(1).alias("src"), draw(2).alias("dst"), (F.lit(1_199_145_600_000_000) + F.pmod(F.xxhash64(F.lit(seed), F.lit(3), "id"), F.lit(10 * 365 * 86400)) * 1_000_000).alias("t0")).filter("src <> dst")
    at = lambda k: rank.select(F.col("node_id").alias(k), F.col("x").alias(f"{k}x"), F.col("y").alias(f"{k}y"))
    far = pairs.join(at("src"), "src").join(at("dst"), "dst")
    return far.select("trip_id", "src", "dst", (F.hypot(F.col("srcx") - F.col("dstx"), F.col("srcy") - F.col("dsty")) / 1000).alias("km"), "t0")


def route_trips(h: Hierarchy, ends: DataFrame) -> DataFrame:
    """Steps of shortest-path trips (trip_id, pos, arc_id, t_in, t_out); each pair of ends is routed once."""
    route = hierarchy_route(h, ends.select("src", "dst").distinct())
    return stamp_steps(ends.join(route, ["src", "dst"]).select("trip_id", "pos", "arc_id", "t0"))


def by_distance(h: Hierarchy, ends: DataFrame, steps: DataFrame, bounds: dict[str, float], windows: DataFrame) -> DataFrame:
    """(d, trips, arcs, whole, pieces, answers): for each bound on the distance of the ends, the size of the set, its
    arcs, the coded arcs (whole trips, and pieces coded alone), and the answers of a batch of windows."""
    coded = h.store.put(compress_trips(steps, h), "synthetic-coded")
    pieces = compress_trips(cut_pieces(steps), h, piece=True)
    said = window_query(TripIndex.build(h, coded, shadows=False), windows)
    per = ends.select("trip_id", "km")
    for name, df in (("arcs", steps), ("whole", coded), ("pieces", pieces), ("answers", said)):
        per = per.join(df.groupBy("trip_id").agg(F.count("*").alias(name)), "trip_id", "left")
    limits = F.array(*(F.struct(F.lit(d).alias("d"), F.lit(float(km)).alias("most")) for d, km in bounds.items()))
    rows = per.filter("arcs is not null").withColumn("b", F.explode(limits)).filter(F.col("km") <= F.col("b.most"))
    sums = [F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("arcs", "whole", "pieces", "answers")]
    return rows.groupBy("b.d").agg(F.count("*").alias("trips"), *sums)
