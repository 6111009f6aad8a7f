"""Road networks derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trailcube.sources.tables import load_table


def lattice_side(spark: SparkSession, sf_dir: str) -> int:
    return int(load_table(spark, sf_dir, "part").count() ** 0.5)


def _cost(base) -> F.Column:
    return base * 1000 + (F.col("src") * 7919 + F.col("dst") * 104729) % 997


def lattice_network(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, int]:
    """(nodes, base_arcs, side): a jittered square lattice with three road classes."""
    w = lattice_side(spark, sf_dir)
    node = F.col("p_partkey")
    nodes = load_table(spark, sf_dir, "part").filter(node < w * w).select(
        node.alias("node_id"),
        (node % w * 1000 + F.col("p_size") * 8).cast("long").alias("x"),
        (F.expr(f"p_partkey div {w}") * 1000 + (F.col("p_size") * 31 + node * 17) % 50 * 8).cast("long").alias("y"),
    )
    place = nodes.select(F.col("node_id").alias("src"), (F.col("node_id") % w).alias("gx"), F.expr(f"node_id div {w}").alias("gy"))
    moves = [(0, 1, 0), (1, -1, 0), (2, 0, 1), (3, 0, -1)]
    legs = F.array(*(F.struct(F.lit(d).alias("d"), F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for d, dx, dy in moves))
    steps = place.select("src", "gx", "gy", F.explode(legs).alias("m"))
    steps = steps.withColumns({"hx": F.col("gx") + F.col("m.dx"), "hy": F.col("gy") + F.col("m.dy")}).filter(f"hx >= 0 and hy >= 0 and hx < {w} and hy < {w}")
    lane = F.when(F.col("m.dx") != 0, F.col("gy")).otherwise(F.col("gx"))
    base = F.when(lane % 8 == 0, 10).when(lane % 4 == 0, 20).otherwise(40)
    arcs = steps.select((F.col("src") * 4 + F.col("m.d")).cast("long").alias("arc_id"), "src", (F.col("hy") * w + F.col("hx")).alias("dst"), base.alias("base"))
    return nodes, arcs.select("arc_id", "src", "dst", _cost(F.col("base")).cast("long").alias("cost")), w


def neighbour_network(spark: SparkSession, sf_dir: str, k: int = 3) -> tuple[DataFrame, DataFrame]:
    """(nodes, base_arcs): points from two embedding components, joined to their k nearest, both ways. The points are
    dealt to grid cells; each looks in rings of cells until k neighbours are certain, so no pair of all points is
    formed."""
    raw = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    at = lambda i: F.round(F.element_at("embedding", i).cast("double") * 1_000_000).cast("long")
    nodes = raw.select(F.col("vec_id").alias("node_id"), at(1).alias("x"), at(2).alias("y"))
    # Rings of cells around a point: grow until the ring's inner radius passes the k-th distance.
    span = nodes.agg(F.count("*"), F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    n, x0, x1, y0, y1 = span
    found, left, cell = None, nodes, max(1, int(((x1 - x0) * (y1 - y0) / max(1, n) * 4) ** 0.5))
    while left is not None:
        homes = nodes.select(F.col("node_id").alias("dst"), F.col("x").alias("bx"), F.col("y").alias("by"), F.expr(f"x div {cell}").alias("cx"), F.expr(f"y div {cell}").alias("cy"))
        ring = F.array(*(F.lit(d) for d in (-1, 0, 1)))
        asks = left.select(F.col("node_id").alias("src"), "x", "y", F.explode(ring).alias("dx"), F.lit(0).alias("z")).withColumn("dy", F.explode(ring))
        asks = asks.select("src", "x", "y", (F.expr(f"x div {cell}") + F.col("dx")).alias("cx"), (F.expr(f"y div {cell}") + F.col("dy")).alias("cy"))
        d2 = (F.col("x") - F.col("bx")) * (F.col("x") - F.col("bx")) + (F.col("y") - F.col("by")) * (F.col("y") - F.col("by"))
        near = asks.join(homes, ["cx", "cy"]).filter("src <> dst").select("src", "dst", d2.alias("d2"))
        near = near.withColumn("rank", F.row_number().over(Window.partitionBy("src").orderBy("d2", "dst"))).filter(F.col("rank") <= k)
        whole = cell >= max(x1 - x0, y1 - y0) + 1
        # a point's 3 x 3 cells hold everything nearer than one cell width (truncation towards zero widens cell 0 only)
        sure = near.groupBy("src").agg(F.count("*").alias("c"), F.max("d2").alias("far")).filter(F.lit(whole) | ((F.col("c") == k) & (F.col("far") < F.lit(cell * cell).cast("long")))).select("src")
        part = near.join(sure, "src").select("src", "dst", "d2")
        found = part if found is None else found.unionAll(part)
        if whole:
            break
        rest = left.join(sure, left["node_id"] == sure["src"], "left_anti")
        left = rest if rest.limit(1).count() else None
        cell *= 4
    pairs = found.select(F.explode(F.array(F.struct("src", "dst", "d2"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), "d2"))).alias("p")).select("p.*").distinct()
    cost = F.floor(F.sqrt(F.col("d2").cast("double"))).cast("long") * 1000 + (F.col("src") * 7919 + F.col("dst") * 104729) % 997
    ranked = pairs.withColumn("cost", cost).withColumn("arc_id", F.row_number().over(Window.orderBy("src", "dst")).cast("long") - 1)
    return nodes, ranked.select("arc_id", "src", "dst", F.col("cost").cast("long").alias("cost"))


def network_faults(nodes: DataFrame, arcs: DataFrame) -> DataFrame:
    """(fault, n): dangling ends, loops, repeated ordered pairs, costs that are not positive."""
    ends = arcs.select(F.explode(F.array("src", "dst")).alias("node_id")).distinct()
    counts = [
        ends.join(nodes, "node_id", "left_anti").agg(F.count("*").alias("n")).select(F.lit("dangling").alias("fault"), "n"),
        arcs.filter("src = dst").agg(F.count("*").alias("n")).select(F.lit("loop").alias("fault"), "n"),
        arcs.groupBy("src", "dst").count().filter("count > 1").agg(F.count("*").alias("n")).select(F.lit("repeated").alias("fault"), "n"),
        arcs.filter("cost <= 0").agg(F.count("*").alias("n")).select(F.lit("cost").alias("fault"), "n"),
    ]
    out = counts[0]
    for c in counts[1:]:
        out = out.unionAll(c)
    return out
