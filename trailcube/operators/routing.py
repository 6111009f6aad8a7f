"""Shortest paths on the hierarchy: distances by upward searches that meet, routes by unpacking, optimal pieces."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trailcube.operators.hierarchy import Hierarchy, expand
from trailcube.store import Store, ship_package

#: Upward graphs up to so many arcs are held in a task's memory (about 100 bytes each there).
TASK_ARCS = 3_000_000


def upward_labels(h: Hierarchy, sources: DataFrame, forward: bool = True) -> DataFrame:
    """(start, node, dist, via): distances along arcs to higher nodes only (backwards: of reversed arcs), and the arc
    that is taken last. One relaxation of all labels a round; a label goes on only where it got better."""
    store = Store(h.spark, "labels")
    near, far = ("src", "dst") if forward else ("dst", "src")
    up = h.arcs.filter(F.col("lo_node") == F.col(near)).select(F.col(near).alias("node"), F.col(far).alias("next"), "cost", "arc_id")
    first = sources.select("start").distinct().select("start", F.col("start").alias("node"), F.lit(0).cast("long").alias("dist"), F.lit(None).cast("long").alias("via"))
    labels = front = store.put(first, "labels-0")
    k = 0
    while front.limit(1).count():
        k += 1
        step = front.join(up, "node").select("start", F.col("next").alias("node"), (F.col("dist") + F.col("cost")).alias("dist"), F.col("arc_id").alias("via"))
        best = step.groupBy("start", "node").agg(F.min(F.struct("dist", "via")).alias("b")).select("start", "node", "b.dist", "b.via")
        old = labels.select("start", "node", F.col("dist").alias("had"))
        front = store.put(best.join(old, ["start", "node"], "left").filter("had is null or dist < had").drop("had"), f"front-{k}")
        kept = labels.join(front.select("start", "node"), ["start", "node"], "left_anti")
        labels = store.put(kept.unionAll(front), f"labels-{k}")
    return labels


def hierarchy_distance(h: Hierarchy, pairs: DataFrame) -> DataFrame:
    """(src, dst, dist, meet): shortest distances of the pairs, over the best node where both searches meet."""
    ahead = upward_labels(h, pairs.select(F.col("src").alias("start"))).select(F.col("start").alias("src"), "node", F.col("dist").alias("da"))
    back = upward_labels(h, pairs.select(F.col("dst").alias("start")), False).select(F.col("start").alias("dst"), "node", F.col("dist").alias("db"))
    met = pairs.select("src", "dst").distinct().join(ahead, "src").join(back, ["dst", "node"])
    best = met.groupBy("src", "dst").agg(F.min(F.struct((F.col("da") + F.col("db")).alias("dist"), F.col("node").alias("meet"))).alias("b"))
    return best.select("src", "dst", "b.dist", "b.meet")


def hierarchy_route(h: Hierarchy, pairs: DataFrame) -> DataFrame:
    """(src, dst, pos, arc_id): a shortest path of each pair over base arcs: the labels' last arcs are walked back from
    the meeting node on both sides, and shortcuts are unpacked."""
    found = Store(h.spark, "route").put(hierarchy_distance(h, pairs), "found")
    ends = h.arcs.select(F.col("arc_id").alias("via"), "src", "dst")
    sides = []
    for forward, key in ((True, "src"), (False, "dst")):
        labels = upward_labels(h, found.select(F.col(key).alias("start")), forward)
        tail = ends.select("via", F.col("src" if forward else "dst").alias("before"))
        hop = labels.filter("via is not null").join(tail, "via").select("start", "node", "via", "before")
        now = found.select("src", "dst", F.col(key).alias("start"), F.col("meet").alias("node"))
        store, k = Store(h.spark, "walk"), 0
        while True:
            step = store.put(now.join(hop, ["start", "node"]).select("src", "dst", "start", "via", "before"), f"step-{k}")
            if not step.limit(1).count():
                break
            sides.append(step.select("src", "dst", F.lit(-k - 1 if forward else k).alias("at"), F.col("via").alias("arc_id")))
            now = step.select("src", "dst", "start", F.col("before").alias("node"))
            k += 1
    if not sides:
        return found.select("src", "dst", F.lit(0).alias("pos"), F.lit(0).cast("long").alias("arc_id")).limit(0)
    whole = sides[0]
    for s in sides[1:]:
        whole = whole.unionAll(s)
    base = expand(whole, h)
    by = Window.partitionBy("src", "dst").orderBy("at", "part")
    return base.select("src", "dst", (F.row_number().over(by) - 1).alias("pos"), "arc_id")


def stitched_trips(h: Hierarchy, pairs: DataFrame) -> DataFrame:
    """(trip_id, pos, arc_id) along shortest paths of pairs (trip_id, src, dst)."""
    return pairs.join(hierarchy_route(h, pairs), ["src", "dst"]).select("trip_id", "pos", "arc_id")


def count_optimal_pieces(steps: DataFrame, h: Hierarchy) -> DataFrame:
    """(trip_id, pieces): least number of shortest paths that a trip is made of, by longest prefixes. The upward search
    graph is held by each task, up to TASK_ARCS arcs."""
    import pyarrow as pa

    ship_package(h.spark)
    arcs = h.arcs.select("arc_id", "src", "dst", "cost", "lo_node", F.col("left_arc").isNull().alias("base"))
    if arcs.count() > TASK_ARCS:
        raise ValueError("the network is too large for one task; use hierarchy_distance on pairs")
    table = arcs.toArrow()
    held = h.spark.sparkContext.broadcast([table.column(c).to_pylist() for c in table.column_names])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import heapq

        arc, src, dst, cost, low, base = held.value
        ends = {a: (s, d, c) for a, s, d, c, b in zip(arc, src, dst, cost, base, strict=True) if b}
        up: list[dict[int, list[tuple[int, int]]]] = [{}, {}]
        for s, d, c, lo in zip(src, dst, cost, low, strict=True):
            side, near, far = (0, s, d) if lo == s else (1, d, s)
            up[side].setdefault(near, []).append((far, c))
        memory: list[dict[int, dict[int, int]]] = [{}, {}]

        def labels(side: int, v: int) -> dict[int, int]:
            if v not in memory[side]:
                dist, heap = {v: 0}, [(0, v)]
                while heap:
                    d, x = heapq.heappop(heap)
                    if d > dist[x]:
                        continue
                    for y, c in up[side].get(x, ()):
                        if d + c < dist.get(y, d + c + 1):
                            dist[y] = d + c
                            heapq.heappush(heap, (d + c, y))
                if len(memory[side]) > 20_000:
                    memory[side].clear()
                memory[side][v] = dist
            return memory[side][v]

        def shortest(u: int, v: int) -> int:
            a, b = labels(0, u), labels(1, v)
            return min((a[x] + b[x] for x in a.keys() & b.keys()), default=-1)

        for batch in batches:
            trips, paths = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            pieces = []
            for path in paths:
                nodes, sums = [ends[path[0]][0]], [0]
                for a in path:
                    nodes.append(ends[a][1])
                    sums.append(sums[-1] + ends[a][2])
                at, n = 0, 0
                while at < len(path):
                    # prefixes of shortest paths are shortest: grow, then halve
                    step = 1
                    while at + step < len(path) and shortest(nodes[at], nodes[min(at + 2 * step, len(path))]) == sums[min(at + 2 * step, len(path))] - sums[at]:
                        step *= 2
                    lo, hi = at + min(step, len(path) - at), min(at + 2 * step, len(path))
                    while lo < hi:
                        mid = (lo + hi + 1) // 2
                        if shortest(nodes[at], nodes[mid]) == sums[mid] - sums[at]:
                            lo = mid
                        else:
                            hi = mid - 1
                    at, n = max(lo, at + 1), n + 1
                pieces.append(n)
            yield pa.RecordBatch.from_arrays([pa.array(trips, pa.int64()), pa.array(pieces, pa.int64())], names=["trip_id", "pieces"])

    paths = steps.groupBy("trip_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "arc_id"))), lambda s: s["arc_id"]).alias("path"))
    return paths.mapInArrow(run, "trip_id long, pieces long")
