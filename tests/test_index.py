"""Hierarchy, compression, search and measures on small data, against plain Python and SQL."""

import heapq
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from conftest import SF
from trailcube.functions import geometry, temporal
from trailcube.operators import baselines, compress, hierarchy, index, routing, search
from trailcube.plans import registry


def network(spark, points, arcs):
    nodes = spark.createDataFrame([(k, *p) for k, p in enumerate(points)], "node_id long, x long, y long")
    return nodes, spark.createDataFrame([(i, *a) for i, a in enumerate(arcs)], "arc_id long, src long, dst long, cost long")


def both_ways(pairs):
    return [x for u, v, c in pairs for x in ((u, v, c), (v, u, c))]


def dijkstra(arcs, src):
    out = defaultdict(list)
    for u, v, c in arcs:
        out[u].append((v, c))
    dist, heap = {src: 0}, [(0, src)]
    while heap:
        d, u = heapq.heappop(heap)
        if d > dist[u]:
            continue
        for v, c in out[u]:
            if d + c < dist.get(v, 1 << 60):
                dist[v] = d + c
                heapq.heappush(heap, (d + c, v))
    return dist


@pytest.mark.parametrize("options", [{}, {"cells": [250]}, {"order": "degree"}, {"order": "hash"}, {"witness": "hops"}])
def test_distances_and_lemma(spark, options):
    # a diamond (two equal routes), a grid, and an island
    pts = [(100 * (k % 5), 100 * (k // 5)) for k in range(25)] + [(2000, 2000), (2100, 2000), (2000, 2100), (2100, 2100)]
    grid = [(k, k + 1, 10 + k) for k in range(25) if k % 5 < 4] + [(k, k + 5, 12 + k % 3) for k in range(20)]
    arcs = both_ways(grid + [(25, 26, 5), (25, 27, 5), (26, 28, 5), (27, 28, 5)])
    nodes, base = network(spark, pts, arcs)
    h = hierarchy.build_hierarchy(spark, nodes, base, **options)
    assert all(r.n == 0 for r in hierarchy.lemma_violations(h).collect())
    assert h.nodes.count() == len(pts)
    pairs = spark.createDataFrame([(u, v) for u in (0, 7, 25) for v in range(29)], "src long, dst long")
    got = {(r.src, r.dst): r.dist for r in routing.hierarchy_distance(h, pairs).collect()}
    want = {(u, v): d for u in (0, 7, 25) for v, d in dijkstra(arcs, u).items()}
    assert got == want
    assert hierarchy.top_nodes(h).count() >= 2


def test_parallel_shortcut_beside_a_dear_arc(spark):
    nodes, base = network(spark, [(0, 0), (100, 0), (200, 0)], both_ways([(0, 1, 1), (1, 2, 1), (0, 2, 9)]))
    h = hierarchy.build_hierarchy(spark, nodes, base)
    path = spark.createDataFrame([(1, 0, 0), (1, 1, 2), (2, 0, 4)], "trip_id long, pos int, arc_id long").withColumns({"t_in": F.timestamp_seconds("pos"), "t_out": F.timestamp_seconds(F.col("pos") + 1)})
    packed = compress.compress_trips(path, h)
    back = {(r.trip_id, r.pos, r.arc_id) for r in compress.expand_trips(packed, h).collect()}
    assert back == {(1, 0, 0), (1, 1, 2), (2, 0, 4)}


def test_segment_and_box(spark):
    rows = [((0, 0, 10, 10), (-5, 5, 15, 5), True), ((0, 0, 10, 10), (-5, 8, 2, 16), False), ((0, 0, 10, 10), (-5, 5, 0, 5), True), ((0, 0, 10, 10), (12, 0, 12, 10), False)]
    df = spark.createDataFrame([(*q, *s, w) for q, s, w in rows], "qx0 long, qy0 long, qx1 long, qy1 long, ax long, ay long, bx long, by long, want boolean")
    assert df.filter(geometry.segment_hits("ax", "ay", "bx", "by") != F.col("want")).count() == 0


@pytest.mark.parametrize("k", [7, 56, 63, 64])
def test_slot_masks(spark, k):
    rng = np.random.default_rng(k)
    week = temporal.WEEK_US
    starts = [*rng.integers(0, 3 * week, 60).tolist(), week - 1, week, 0]
    spans = [*(rng.integers(0, week + week // 3, 60)).tolist(), 1, week, week - 1]
    df = spark.createDataFrame([(a, a + b) for a, b in zip(starts, spans, strict=True)], "a long, b long")
    got = df.select("a", "b", temporal.slots_of(F.timestamp_micros("a"), F.timestamp_micros("b"), k).alias("m")).collect()
    slot = lambda t: ((t + temporal.MONDAY_SHIFT_US) % week) * k // week
    for r in got:
        if r.b - r.a >= week:
            want = set(range(k))
        else:
            a, b = slot(r.a), slot(r.b)
            want = set(range(k)) if a == b and (r.b - r.a) * k > week else set(range(a, b + 1)) if a <= b else set(range(a, k)) | set(range(b + 1))
        assert {i for i in range(k) if (r.m >> i) & 1} == want


def test_interval_tree_is_a_filter():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 1000, 300)
    b = a + rng.integers(0, 100, 300)
    tree = temporal.IntervalTree(a, b)
    for t0 in range(0, 1100, 37):
        assert tree.query(t0, t0 + 20).tolist() == np.flatnonzero((a <= t0 + 20) & (b >= t0)).tolist()


def test_capped_and_piecewise_codings_restore(spark):
    b = registry.built(spark, SF)
    base = b.steps.select("trip_id", "pos", "arc_id")
    capped = compress.compress_trips(b.steps, b.h, depth_cap=1)
    assert capped.count() >= b.compressed.count()
    x = compress.expand_trips(capped, b.h)
    assert x.exceptAll(base).count() == 0 and base.exceptAll(x).count() == 0


@pytest.mark.parametrize("name", ["network_arcs", "event_steps", "roundtrip_steps", "compressed_rounds", "window_flat", "window_tree", "window_slots_exact", "window_both_exact", "insert_then_query", "insert_load_query", "delete_compact_query", "window_unpacked", "window_one", "window_neighbour_flat", "window_neighbour_tree", "answered_lengths", "compressed_region", "meetings", "asof_positions"])
def test_queries_match_sql(spark, duck, name):
    got = registry.queries()[name](spark, SF)
    want = duck.sql(registry.oracle_sql()[name])
    cols = sorted(got.columns)
    rows = sorted(tuple(r[c] for c in cols) for r in got.collect())
    assert rows == sorted(want.select(", ".join(cols)).fetchall())


def test_time_answers_are_supersets(spark):
    b = registry.built(spark, SF)
    w = b.windows([2], interval=True, slots=True)
    exact = baselines.linear_scan(b.steps, b.net[0], b.net[1], w)
    said = search.window_query(b.ix, w)
    assert exact.exceptAll(said).count() == 0
    assert search.window_query(b.ix, w, verify=b.steps).exceptAll(exact).count() == 0


def test_plans_push_and_avoid_products(spark):
    b = registry.built(spark, SF)
    found = search.find_candidates(b.ix, b.windows([3]))
    plan = found._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    assert "obsolete" in plan  # the obsolete part of the arc table is pruned by its path
    assert "LessThanOrEqual(x0," in plan and "GreaterThanOrEqual(y1," in plan  # the hull of the windows reaches the scan


def test_points_are_the_paths(spark):
    b = registry.built(spark, SF)
    from trailcube.operators.hierarchy import PATH_ARCS, expand

    stored = b.ix.arcs.filter("xs is not null")
    base = expand(stored.select("arc_id", F.col("arc_id").alias("part_arc")), b.h, "part_arc")
    ends = b.h.arcs.select(F.col("arc_id").alias("part_arc"), "ax", "ay", "bx", "by")
    want = defaultdict(list)
    for r in base.join(ends, "part_arc").orderBy("arc_id", "part").collect():
        if r.arc_id not in want:
            want[r.arc_id].append((r.ax, r.ay))
        want[r.arc_id].append((r.bx, r.by))
    got = {r.arc_id: list(zip(r.xs, r.ys, strict=True)) for r in stored.collect()}
    assert got == want and max(map(len, got.values())) <= PATH_ARCS + 1
    assert b.ix.arcs.filter("xs is null and depth = 1").count() == 0


@pytest.mark.parametrize("one_cell", [20, 60, 10_000])
def test_cells_give_the_answers_of_one_cell(spark, one_cell):
    b = registry.built(spark, SF)
    h = hierarchy.build_hierarchy(spark, b.net[0], b.net[1], one_cell=one_cell)
    assert all(r.n == 0 for r in hierarchy.lemma_violations(h).collect())
    ix = index.TripIndex.build(h, compress.compress_trips(b.steps, h))
    w = b.windows([2])
    want = search.window_query(b.ix, w)
    for strategy in ("flat", "tree"):
        got = search.window_query(ix, w, strategy=strategy, prune=search.FAITHFUL)
        assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_window_sizes_far_from_the_arcs(spark):
    """Windows of a point, of thin strips and of everything, in one batch."""
    b = registry.built(spark, SF)
    boxes = [(3000, 3000, 3000, 3000), (0, 2000, 10**9, 2050), (5000, -(10**9), 5010, 10**9), (-(10**12), -(10**12), 10**12, 10**12), (7, 7, 900, 40_000)]
    w = spark.createDataFrame([(k, 0, *box, None, None, None) for k, box in enumerate(boxes)], "qid int, r int, x0 long, y0 long, x1 long, y1 long, t0 timestamp, t1 timestamp, slots long")
    got, want = search.window_query(b.ix, w), baselines.linear_scan(b.steps, b.net[0], b.net[1], w)
    assert want.count() and got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_generations_and_batches(spark):
    b = registry.built(spark, SF)
    half = lambda k: b.compressed.filter(F.col("trip_id") % 2 == k)
    w, ids = b.windows([3]), b.compressed.filter("trip_id % 5 = 0").select("trip_id")
    ix = index.TripIndex.build(b.h, half(0)).insert(half(1), 7)
    assert ix.insert(half(1), 7) is ix
    back = ix.delete(ids).insert(b.compressed.join(ids.distinct(), "trip_id", "left_semi"), 8)
    again = index.TripIndex.load(spark, back.store.root, b.h.store.root)
    assert again.batches == {7, 8} and again.generation == 3
    want = search.window_query(b.ix, w)
    for x in (back, again, again.compact()):
        got = search.window_query(x, w)
        assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
    narrow = again.compact().arcs.select("arc_id", "n_postings", "obsolete")
    assert narrow.exceptAll(b.ix.arcs.select("arc_id", "n_postings", "obsolete")).count() == 0


def test_index_is_stored_and_read(spark):
    b = registry.built(spark, SF)
    again = index.TripIndex.load(spark, b.ix.store.root, b.h.store.root)
    assert search.window_query(again, b.windows([3])).count() == search.window_query(b.ix, b.windows([3])).count()


def test_empty_windows_and_trips(spark):
    b = registry.built(spark, SF)
    assert search.window_query(b.ix, b.windows([3]).limit(0)).count() == 0
    assert compress.compress_trips(b.steps.limit(0), b.h).count() == 0


def test_shadows_by_level_equal_those_in_a_task(spark):
    b = registry.built(spark, SF)
    from trailcube.operators.index import _shadows_by_level, _shadows_in_task
    from trailcube.store import Store

    a, c = _shadows_in_task(b.ix.arcs, b.h.nodes), _shadows_by_level(b.ix.arcs, b.h.nodes, Store(spark, "t"))
    assert a.count() == c.count() > 0 and a.exceptAll(c.select(*a.columns)).count() == 0


def test_stream_equals_batch(spark, tmp_path):
    """Events fed in file by file give the answers of the whole table."""
    from trailcube.sources.tables import load_table
    from trailcube.streaming import ingest

    b = registry.built(spark, SF)
    events = load_table(spark, SF, "events").orderBy("ts")
    days = events.withColumn("part", F.floor(F.dayofmonth("ts") / 11)).persist()
    for k in range(3):
        days.filter(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(str(tmp_path / "feed"))
    blank = index.TripIndex.build(b.h, b.compressed.limit(0))
    query, sink = ingest.start_ingest(ingest.event_stream(spark, str(tmp_path / "feed"), files=1), blank, b.net[2], str(tmp_path / "cp"), gap="9 days")
    query.awaitTermination()
    assert query.exception() is None
    w = b.windows([3])
    got, want = search.window_query(sink.index, w), search.window_query(b.ix, w)
    assert want.exceptAll(got).count() == 0 and got.exceptAll(want).count() == 0
    before = sink.index
    sink(spark.createDataFrame([], ingest.LEGS), 0)
    assert sink.index is before


def test_sql_functions(spark):
    from trailcube.functions import sql

    b = registry.built(spark, SF)
    sql.register(spark, b.ix)
    w = b.windows([3]).filter("qid = 5").first()
    got = spark.sql(f"SELECT * FROM window_trips({w.x0}, {w.y0}, {w.x1}, {w.y1}, NULL, NULL, NULL)")
    want = search.window_query(b.ix, b.windows([3])).filter("qid = 5")
    assert {r.trip_id for r in got.collect()} == {r.trip_id for r in want.collect()}
    assert spark.sql("SELECT box_overlaps(0, 0, 2, 2, 2, 2, 3, 3) AND slot_of(TIMESTAMP'2024-01-01 00:00:00', 7) = 0 AS ok").first().ok
    deep = b.h.arcs.orderBy(F.desc("depth")).first().arc_id
    want = {r.part_arc for r in hierarchy.expand(spark.createDataFrame([(deep,)], "part_arc long"), b.h, "part_arc").collect()}
    assert {r.arc_id for r in spark.sql(f"SELECT * FROM expand_arc({deep})").collect()} == want
    assert [tuple(r) for r in spark.sql("SELECT * FROM walk_leg(1, 1, 3, 0, 10)").collect()] == [(0, 44), (1, 48), (2, 55)]


def test_unknown_compression_modes_are_refused():
    from trailcube.operators import compress

    with pytest.raises(ValueError):
        compress.compress_trips(None, None, mode="cells")


def test_pauses_inside_a_shortcut_are_no_answers(spark):
    """A trip that rests for two days between two arcs of one shortcut is nowhere in that time (answers_by_constraint)."""
    from trailcube.schemas import WINDOWS

    b = registry.built(spark, SF)
    arc = b.h.arcs.filter("depth = 1").orderBy("arc_id").first()
    steps = spark.sql(f"""SELECT * FROM VALUES
        (1L, 0, {arc.left_arc}L, TIMESTAMP'2024-01-01 12:00:00', TIMESTAMP'2024-01-01 12:01:00'),
        (1L, 1, {arc.right_arc}L, TIMESTAMP'2024-01-03 12:00:00', TIMESTAMP'2024-01-03 12:01:00') t(trip_id, pos, arc_id, t_in, t_out)""")
    packed = compress.compress_trips(steps, b.h)
    assert packed.count() == 1
    ix = index.TripIndex.build(b.h, packed)
    tuesday, wednesday = temporal.weekday_mask(1), temporal.weekday_mask(2)
    rest = ("2024-01-02 00:00:00", "2024-01-02 10:00:00")
    end = ("2024-01-03 12:00:30", "2024-01-03 13:00:00")
    asks = [(rest, None), (None, tuesday), (rest, tuesday), (end, tuesday), (end, None), (None, wednesday), (end, wednesday)]
    box = b.h.nodes.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    w = spark.createDataFrame([(k, 0, *box, None, None, slots) for k, (_, slots) in enumerate(asks)], WINDOWS)
    times = F.array(*(F.array(*(F.lit(x).cast("timestamp") for x in when or (None, None))) for when, _ in asks))
    w = w.withColumns({c: F.element_at(F.element_at(times, F.col("qid") + 1), k + 1) for k, c in enumerate(("t0", "t1"))})
    exact = {r.qid for r in baselines.inverted_base(steps, b.net[0], b.net[1], w).collect()}
    assert exact == {4, 5, 6}
    assert {r.qid for r in search.window_query(ix, w, verify=steps).collect()} == exact


def test_steps_and_windows_need_no_hierarchy(spark):
    """event_steps, flow_by_slot, asof_positions, inverted_base and arcs_in_windows read the tables alone."""
    b = registry.Built(spark, SF)
    b.windows([3], True)
    assert b.steps.limit(1).count() and b.order_steps.limit(1).count()
    assert "h" not in b.parts


def test_order_steps_are_neither_dealt_nor_sorted(spark):
    """Orders meet the legs; behind the expansion into steps there is no join, sort or exchange (order_steps)."""
    from trailcube.sources import trips

    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = trips.order_trips(spark, SF)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
    above = plan.split("Generate explode")[0]
    assert not any(x in above for x in ("Join", "Sort", "Exchange"))


def test_tiers_of_cells_leave_no_dense_borders(spark):
    """Cells stop at a share of their nodes, so a network in tiers has about as many arcs as in one cell; contracted up to their
    borders, these cells made them dense. The witness search finds the shortcuts of a plain one."""
    side = 24
    pts = [(100 * (k % side), 100 * (k // side)) for k in range(side * side)]
    cost = lambda u, v: 10 + (7 * u + 13 * v) % 23
    arcs = both_ways([(k, k + 1, cost(k, k + 1)) for k in range(side * side) if k % side < side - 1] + [(k, k + side, cost(k, k + side)) for k in range(side * (side - 1))])
    nodes, base = network(spark, pts, arcs)
    h = hierarchy.build_hierarchy(spark, nodes, base, cells=[600, 1200])
    assert all(r.n == 0 for r in hierarchy.lemma_violations(h).collect())
    pairs = spark.createDataFrame([(301, v) for v in range(0, len(pts), 5)], "src long, dst long")
    got, want = {r.dst: r.dist for r in routing.hierarchy_distance(h, pairs).collect()}, dijkstra(arcs, 301)
    assert got == {v: want[v] for v in range(0, len(pts), 5)}

    class Plain(hierarchy._Cell):
        def _unmet(self, src, without, costs):
            dist = dijkstra([(u, v, self.cost[a]) for u in list(self.out) if u not in without for v, a in self.out[u].items() if v not in without], src)
            return {w for w, most in costs.items() if dist.get(w, most + 1) > most}

    def whole(kind, n):
        cell = kind("edge_difference", "exact", 2)
        for k in range(n):
            cell.cone[k] = [*pts[k], *pts[k]]
        for a, (u, v, c) in enumerate(arcs):
            if u < n and v < n:
                cell.add(a, u, v, c, 0, (*pts[min(u, v)], *pts[max(u, v)]))
        return cell.contract(set(range(n)), 1 << 56)

    assert whole(hierarchy._Cell, 96) == whole(Plain, 96)
    one = len(arcs) + len(whole(hierarchy._Cell, len(pts))[1])
    assert h.arcs.count() <= 1.15 * one


def test_priorities_search_a_pair_of_arcs_once(spark):
    """A node's priority is computed often, but what was found for an arc into it and one out of it is kept."""
    side = 20

    class Counting(hierarchy._Cell):
        asked, pairs = 0, set()

        def _unmet(self, src, without, costs):
            self.asked += len(costs)
            return super()._unmet(src, without, costs)

        def priority(self, v):
            self.pairs |= {(a, b) for a in self.into[v].values() for b in self.out[v].values()}
            return super().priority(v)

    cell, k = Counting("edge_difference", "exact", 2), 0
    for v in range(side * side):
        cell.cone[v] = [v % side, v // side] * 2
        for w in ([v + 1] if v % side < side - 1 else []) + ([v + side] if v < side * side - side else []):
            for a, b in ((v, w), (w, v)):
                cell.add(k, a, b, 10 + (7 * v + 13 * w) % 23, 0, (0, 0, 0, 0))
                k += 1
    cell.contract(set(range(side * side)), 1 << 56)
    # once for a priority, and those that need no shortcut once more when the node goes; 1.70 a pair before
    assert cell.asked <= 1.25 * len(cell.pairs)


def test_unpacking_in_tasks_equals_that_by_joins(spark, monkeypatch):
    """Steps and points from arrays held by tasks and from rounds of joins, which larger networks take (compressed_*, delete_compact_query,
    insert_load_query); no round is written where the arrays fit."""
    from dataclasses import replace

    from trailcube.store import Store

    b = registry.built(spark, SF)
    assert b.compressed.count()
    written, put = [], Store.put
    monkeypatch.setattr(Store, "put", lambda self, df, name, *a: written.append(name) or put(self, df, name, *a))
    steps, points = compress.expand_trips(b.compressed, b.h), hierarchy.path_points(b.h, Store(spark, "t"))
    assert not written
    monkeypatch.setattr(hierarchy, "UNPACK_BYTES", 0)
    far = replace(b.h, held={})
    for got, want in ((steps, compress.expand_trips(b.compressed, far)), (points, hierarchy.path_points(far, Store(spark, "t")))):
        assert got.count() == want.count() > 0 and got.exceptAll(want).count() == 0
    assert written
    assert steps.exceptAll(b.steps.select("trip_id", "pos", "arc_id")).count() == 0


def test_queries_that_delete_leave_the_shared_index(spark):
    """delete_then_query and delete_compact_query change a branch; the stored index is loaded with all trips."""
    b = registry.built(spark, SF)
    ix, w = index.TripIndex.build(b.h, b.compressed), b.windows([3])
    left = ix.branch().delete(b.compressed.filter("trip_id % 3 = 0").select("trip_id"))
    want = search.window_query(ix, w)
    kept = want.filter("trip_id % 3 <> 0")
    assert 0 < kept.count() < want.count()
    for x in (left, left.compact(), index.TripIndex.load(spark, left.store.root, ix.hierarchy.store.root)):
        got = search.window_query(x, w)
        assert got.exceptAll(kept).count() == 0 and kept.exceptAll(got).count() == 0
    again = index.TripIndex.load(spark, ix.store.root, ix.hierarchy.store.root)
    assert again.generation == 0 and search.window_query(again, w).exceptAll(want).count() == 0
    assert search.window_query(again, w).count() == want.count()
    held = b.ix
    for name in ("delete_then_query", "delete_compact_query"):
        registry.queries()[name](spark, SF)
    assert index.TripIndex.load(spark, held.store.root, b.h.store.root).generation == 0


def test_sizes_of_a_kind_are_one_batch(spark, monkeypatch):
    """answers_by_constraint asks once for each kind, not once for each kind and size, and counts what single sizes give."""
    from trailcube.operators import measures

    b, asked = registry.built(spark, SF), []
    sizes = {"interval": {r: b.windows([r], True) for r in (1, 3, 5)}}
    want = {r: search.window_query(b.ix, w, verify=b.steps).count() for r, w in sizes["interval"].items()}
    query = measures.window_query
    monkeypatch.setattr(measures, "window_query", lambda *a, **k: asked.append(1) or query(*a, **k))
    got = {r.r: r.n for r in measures.answers_by_kind(b.ix, b.steps, sizes).collect()}
    assert len(asked) == 1 and got == {r: n for r, n in want.items() if n}


def test_merge_map_is_counted_as_arrays(spark, monkeypatch):
    b = registry.built(spark, SF)
    want = {tuple(r) for r in compress.compress_trips(b.steps, b.h, mode="rounds").collect()}

    def refused(*_):
        raise AssertionError("24 bytes a pair fit, so no rounds of joins")

    monkeypatch.setattr(compress, "_rounds", refused)
    monkeypatch.setattr(compress, "MAP_BYTES", 24 * b.h.merge_pairs().count())
    monkeypatch.setattr(compress, "TASK_STEPS", 7)
    b.h.held.clear()
    assert {tuple(r) for r in compress.compress_trips(b.steps, b.h).collect()} == want


def test_steps_merge_inside_their_trip_and_piece():
    table = {"left_arc": np.array([1, 1, 9]), "right_arc": np.array([2, 3, 4]), "arc_id": np.array([8, 9, 10])}
    arcs, first, last = compress.merge_steps(table, np.array([5, 5, 5, 6, 6, 7, 7]), np.array([0, 0, 0, 0, 0, 0, 1]), np.array([1, 3, 4, 1, 2, 1, 2]))
    assert (arcs.tolist(), first.tolist(), last.tolist()) == ([10, 8, 1, 2], [0, 3, 5, 6], [2, 4, 5, 6])
    none = {c: np.array([], np.int64) for c in table}
    assert compress.merge_steps(none, np.array([5, 5]), np.array([0, 0]), np.array([1, 3]))[0].tolist() == [1, 3]


def _built_by_hand(spark):
    """A row of 5 nodes with steps of two trips along it, and its index."""
    nodes, base = network(spark, [(100 * k, 0) for k in range(5)], both_ways([(k, k + 1, 1) for k in range(4)]))
    h = hierarchy.build_hierarchy(spark, nodes, base)
    steps = spark.createDataFrame([(1, 0, 0), (1, 1, 2), (1, 2, 4), (2, 0, 6)], "trip_id long, pos int, arc_id long").withColumns({"t_in": F.timestamp_seconds(F.col("pos") * 10), "t_out": F.timestamp_seconds(F.col("pos") * 10 + 10)})
    steps = h.store.put(steps, "steps")
    return index.TripIndex.build(h, compress.compress_trips(steps, h)), steps


def _row_windows(spark, boxes, times=None):
    from trailcube.schemas import WINDOWS

    rows = [(k, 0, *box, None, None, None) for k, box in enumerate(boxes)]
    w = spark.createDataFrame(rows, WINDOWS)
    return w if times is None else w.withColumns({c: F.timestamp_seconds(F.lit(t)) for c, t in zip(("t0", "t1"), times, strict=True)})


def test_windows_of_all_sizes_are_one_batch(spark, monkeypatch):
    ix, steps = _built_by_hand(spark)
    sizes = {1: _row_windows(spark, [(0, -5, 400, 5), (0, -5, 50, 5)]), 2: _row_windows(spark, [(390, -5, 400, 5)]), 3: _row_windows(spark, [(900, 900, 950, 950)])}
    from trailcube.operators import measures

    asked = []
    real = measures.window_query
    monkeypatch.setattr(measures, "window_query", lambda *a, **k: asked.append(1) or real(*a, **k))
    for most in (0, search.BROADCAST_ROWS):
        monkeypatch.setattr(search, "BROADCAST_ROWS", most)
        asked.clear()
        assert sorted(map(tuple, measures.answer_sizes(ix, sizes).collect())) == [(1, 3), (2, 1), (3, 0)]
        assert len(asked) == 1
        assert {r.r: r.mean_arcs for r in measures.answered_lengths(ix, steps, sizes).collect()} == {1: round(7 / 3, 4), 2: 1.0, 3: None}
        assert len(asked) == 2


@pytest.mark.parametrize("times", [None, (0, 5)])
def test_many_rows_are_never_broadcast(spark, monkeypatch, times):
    """Files of confirmed arcs are small in bytes for their rows, which must not send them to the driver."""
    ix, steps = _built_by_hand(spark)
    w = ix.store.put(_row_windows(spark, [(0, -5, 400, 5), (0, -5, 50, 5)], times), "windows")
    monkeypatch.setattr(search, "BROADCAST_ROWS", 0)
    got = search.window_query(ix, w, verify=None if times is None else steps)
    want = baselines.linear_scan(steps, ix.hierarchy.nodes, ix.hierarchy.base_arcs(), w)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    from pyspark.sql import DataFrame

    hits = search._with_postings(ix, search.flat_confirmed(ix, w))
    assert isinstance(hits, DataFrame)
    plan = hits._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and "SortMergeJoin" in plan
