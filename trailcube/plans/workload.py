"""Experiment windows: rectangles at sampled nodes, with week intervals and weekday slots."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.functions.temporal import SLOTS, weekday_mask

COLUMNS = ["qid", "r", "x0", "y0", "x1", "y1", "t0", "t1", "slots"]


def windows_grid(spark: SparkSession, nodes: DataFrame, r: list[int], n: int = 100) -> DataFrame:
    """n windows for each size: the lower left corner is a node, the sides are 2**-r of the network's box."""
    side = nodes.agg(F.count("*").alias("n"), F.min("x").alias("a"), F.max("x").alias("b"), F.min("y").alias("c"), F.max("y").alias("d")).first()
    grid = spark.range(n).select(F.col("id").cast("int").alias("qid"), ((F.col("id") * 7919 + 13) % side.n).alias("node_id"), F.explode(F.array(*map(F.lit, r))).alias("r"))
    wide, high = (F.call_function("shiftright", F.lit(v).cast("long"), F.col("r")) for v in (side.b - side.a, side.d - side.c))
    at = grid.join(nodes.select("node_id", "x", "y"), "node_id")
    none = F.lit(None).cast("timestamp")
    return at.select("qid", "r", F.col("x").alias("x0"), F.col("y").alias("y0"), (F.col("x") + wide).alias("x1"), (F.col("y") + high).alias("y1"), none.alias("t0"), none.alias("t1"), F.lit(None).cast("long").alias("slots"))


def with_week_interval(windows: DataFrame, times: DataFrame, key: str, ts: str) -> DataFrame:
    """Each window gets the week from the time of row (7919 qid) mod n on; times(key: 0..n-1 without gaps, ts)."""
    n = times.count()
    start = times.select(F.col(key).alias("k"), F.col(ts).cast("timestamp").alias("start"))
    rows = windows.drop("t0", "t1").withColumn("k", F.col("qid").cast("long") * 7919 % n).join(start, "k")
    return rows.withColumns({"t0": F.col("start"), "t1": F.col("start") + F.expr("interval 7 days")}).select(*COLUMNS)


def with_weekday_slots(windows: DataFrame, k: int = SLOTS) -> DataFrame:
    """Each window gets all slots that overlap weekday qid mod 7."""
    masks = F.array(*(F.lit(weekday_mask(d, k)).cast("long") for d in range(7)))
    return windows.withColumn("slots", F.element_at(masks, F.col("qid") % 7 + 1)).select(*COLUMNS)


def site_windows(nodes: DataFrame, suppliers: DataFrame, half: int = 2000) -> DataFrame:
    """Fixed sites: a square around node (7919 s_suppkey) mod n for every supplier."""
    n = nodes.count()
    at = suppliers.select(F.col("s_suppkey").cast("int").alias("qid"), (F.col("s_suppkey") * 7919 % n).alias("node_id")).join(nodes.select("node_id", "x", "y"), "node_id")
    none = F.lit(None).cast("timestamp")
    return at.select("qid", F.lit(0).alias("r"), (F.col("x") - half).alias("x0"), (F.col("y") - half).alias("y0"), (F.col("x") + half).alias("x1"), (F.col("y") + half).alias("y1"), none.alias("t0"), none.alias("t1"), F.lit(None).cast("long").alias("slots"))
