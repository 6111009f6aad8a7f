"""All queries of the trip index, by name, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.functions.temporal import slot_of
from trailcube.operators import apps, baselines, compress, hierarchy, index, measures, routing, search, synthetic
from trailcube.plans import oracle, workload
from trailcube.sources import network, tables, trips
from trailcube.store import Store

Query = Callable[[SparkSession, str], DataFrame]


@dataclass
class Built:
    """What the queries of one data set share: made once a session and folder, on first use."""

    spark: SparkSession
    sf_dir: str
    parts: dict[str, object] = field(default_factory=dict)

    def of(self, name: str, make: Callable[[], object]):
        if name not in self.parts:
            self.parts[name] = make()
        return self.parts[name]

    @property
    def store(self) -> Store:
        """For what needs no hierarchy, so that queries of it do not wait for one."""
        return self.of("store", lambda: Store(self.spark, "built"))

    @property
    def net(self) -> tuple[DataFrame, DataFrame, int]:
        return self.of("net", lambda: network.lattice_network(self.spark, self.sf_dir))

    @property
    def h(self) -> hierarchy.Hierarchy:
        return self.of("h", lambda: hierarchy.build_hierarchy(self.spark, self.net[0], self.net[1]))

    @property
    def steps(self) -> DataFrame:
        return self.of("steps", lambda: self.store.put(trips.event_trips(self.spark, self.sf_dir), "event-steps"))

    @property
    def compressed(self) -> DataFrame:
        return self.of("compressed", lambda: self.h.store.put(compress.compress_trips(self.steps, self.h), "event-compressed"))

    @property
    def ix(self) -> index.TripIndex:
        return self.of("ix", lambda: index.TripIndex.build(self.h, self.compressed))

    @property
    def order_steps(self) -> DataFrame:
        return self.of("order_steps", lambda: self.store.put(trips.order_trips(self.spark, self.sf_dir), "order-steps"))

    @property
    def order_ix(self) -> index.TripIndex:
        """The index of the large set of trips."""
        return self.of("order_ix", lambda: index.TripIndex.build(self.h, self.h.store.put(compress.compress_trips(self.order_steps, self.h), "order-compressed")))

    @property
    def neighbours(self) -> tuple[index.TripIndex, DataFrame]:
        """Index and steps of the walks on the network of nearest neighbours, which has several parts and so several tops."""

        def make() -> tuple[index.TripIndex, DataFrame]:
            nodes, arcs = network.neighbour_network(self.spark, self.sf_dir)
            arcs = self.store.put(arcs, "neighbour-arcs")
            h = hierarchy.build_hierarchy(self.spark, nodes, arcs)
            steps = h.store.put(trips.neighbour_walks(nodes, arcs), "walks")
            return index.TripIndex.build(h, compress.compress_trips(steps, h)), steps

        return self.of("neighbours", make)

    def windows(self, rs: list[int], interval: bool = False, slots: bool = False, n: int = 100, orders: bool = False) -> DataFrame:
        def make() -> DataFrame:
            w = workload.windows_grid(self.spark, self.net[0], rs, n)
            if interval:
                table, key, ts = oracle.ORDER_TIMES if orders else oracle.EVENT_TIMES
                w = workload.with_week_interval(w, tables.load_table(self.spark, self.sf_dir, table), key, ts)
            w = workload.with_weekday_slots(w) if slots else w
            return self.store.put(w, f"windows-{'-'.join(map(str, rs))}-{interval}-{slots}-{n}-{orders}")

        return self.of(f"windows {rs} {interval} {slots} {n} {orders}", make)

    def window_kinds(self, orders: bool = False) -> dict[str, dict[int, DataFrame]]:
        kinds = (("space", False, False), ("interval", True, False), ("slots", False, True), ("both", True, True))
        return {kind: {r: self.windows([r], i, s, orders=orders) for r in range(1, 6)} for kind, i, s in kinds}


_BUILT: dict[tuple[str, str], Built] = {}


def built(spark: SparkSession, sf_dir: str) -> Built:
    return _BUILT.setdefault((spark.sparkContext.applicationId, sf_dir), Built(spark, sf_dir))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    return search.window_query(b.ix, b.windows([3]))


def _micros(steps: DataFrame) -> DataFrame:
    return steps.select("trip_id", "pos", "arc_id", F.unix_micros("t_in").alias("u0"), F.unix_micros("t_out").alias("u1"))


def _window(interval: bool = False, slots: bool = False, exact: bool = False, **how) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        b = built(spark, sf_dir)
        return search.window_query(b.ix, b.windows([3], interval, slots), verify=b.steps if exact else None, **how)

    return run


def _missed(interval: bool, slots: bool) -> Query:
    """(missed): answers of the exact scan that the conservative answer lacks; never any."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        b = built(spark, sf_dir)
        w = b.windows([3], interval, slots)
        exact = baselines.inverted_base(b.steps, b.net[0], b.net[1], w)
        return exact.join(search.window_query(b.ix, w), ["qid", "trip_id"], "left_anti").agg(F.count("*").alias("missed"))

    return run


def _scan(r: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        b = built(spark, sf_dir)
        return baselines.linear_scan(b.steps, b.net[0], b.net[1], b.windows([r]))

    return run


def _insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Build on the even trips, insert the odd ones, then query."""
    b = built(spark, sf_dir)
    half = lambda k: b.compressed.filter(F.col("trip_id") % 2 == k)
    return search.window_query(index.TripIndex.build(b.h, half(0)).insert(half(1)), b.windows([3]))


def _delete(compacted: bool) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        b = built(spark, sf_dir)
        left = b.ix.branch().delete(b.compressed.filter(F.col("trip_id") % 3 == 0).select("trip_id"))
        return search.window_query(left.compact() if compacted else left, b.windows([3]))

    return run


def _arcset(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    sets = search.exact_hits(b.h.base_arcs(), b.h.nodes, search.asked(b.windows([3])))
    return search.arcset_query(b.ix, sets)


def _distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances from node 0 to every node on row 0."""
    b = built(spark, sf_dir)
    pairs = b.net[0].filter(F.col("node_id") < b.net[2]).select(F.lit(0).cast("long").alias("src"), F.col("node_id").alias("dst"))
    return routing.hierarchy_distance(b.h, pairs).select("dst", "dist")


def _route_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unpacked routes of the same pairs: their costs by base arcs are the distances."""
    b = built(spark, sf_dir)
    pairs = b.net[0].filter(F.col("node_id") < b.net[2]).select(F.lit(0).cast("long").alias("src"), F.col("node_id").alias("dst")).filter("dst > 0")
    route = routing.hierarchy_route(b.h, pairs)
    return route.join(b.net[1].select("arc_id", "cost"), "arc_id").groupBy("dst").agg(F.sum("cost").alias("dist"))


def _moments(spark: SparkSession) -> DataFrame:
    days = spark.range(10).select(F.col("id").cast("int").alias("qid"), F.timestamp_micros(1_704_067_200_000_000 + F.col("id") * 3 * 86_400_000_000 + 43_200_000_000).alias("at"))
    return days


def _trips_by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    load = lambda t: tables.load_table(spark, sf_dir, t)
    users = b.steps.groupBy("trip_id").agg(F.count("*").alias("arcs")).withColumn("c_custkey", F.expr("trip_id div 10"))
    named = users.join(load("customer").select("c_custkey", "c_nationkey"), "c_custkey").join(F.broadcast(load("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    rolled = named.rollup("r_name", "n_name").agg(F.count("*").alias("n_trips"), F.sum("arcs").alias("n_arcs"))
    return rolled.select(F.coalesce("r_name", F.lit("all")).alias("region"), F.coalesce("n_name", F.lit("all")).alias("nation"), "n_trips", "n_arcs")


def _compressed_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    spans = b.h.arcs.select("arc_id", "x0", "y0", "x1", "y1")
    return b.compressed.join(spans, "arc_id").groupBy("trip_id").agg(F.min("x0").alias("x0"), F.min("y0").alias("y0"), F.max("x1").alias("x1"), F.max("y1").alias("y1"))


def _event_slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = tables.load_table(spark, sf_dir, "events")
    return ev.select("event_id", *(slot_of(F.col("ts"), k).alias(f"s{k}") for k in (7, 56, 63, 64)))


def _order_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order trips as sums: steps, arcs and times of each trip."""
    s = _micros(trips.order_trips(spark, sf_dir))
    return s.groupBy("trip_id").agg(F.count("*").alias("n"), F.sum("arc_id").alias("arcs"), F.min("u0").alias("u0"), F.max("u1").alias("u1"))


def _anomalies(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    return apps.travel_time_anomalies(b.steps, search.window_query(b.ix, b.windows([3])))


def _popular(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    return apps.popular_paths(b.steps, search.window_query(b.ix, b.windows([3])), 3, 50)


def _pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = built(spark, sf_dir)
    return routing.count_optimal_pieces(b.steps, b.h)


def _synthetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shortest-path trips between the ends of all orders, by bounds of 1/16, 1/4, 1 network widths and none."""
    b = built(spark, sf_dir)
    ends = b.of("ends", lambda: b.h.store.put(synthetic.order_ends(spark, sf_dir, b.net[0]), "order-ends"))
    steps = b.of("routes", lambda: b.h.store.put(synthetic.route_trips(b.h, ends), "order-routes"))
    w = b.net[2]
    return synthetic.by_distance(b.h, ends, steps, {"1/16": w / 16, "1/4": w / 4, "1": float(w), "all": 1e9}, b.windows([3]))


def _route_excess(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shortest-path trips are one optimal piece each: how many have more."""
    b = built(spark, sf_dir)
    ends = b.of("ends", lambda: b.h.store.put(synthetic.order_ends(spark, sf_dir, b.net[0]), "order-ends"))
    steps = b.of("routes", lambda: b.h.store.put(synthetic.route_trips(b.h, ends), "order-routes"))
    return routing.count_optimal_pieces(steps, b.h).filter("pieces <> 1").agg(F.count("*").alias("n"))


def _precision(interval: bool, slots: bool, orders: bool = False) -> Callable[[Built], DataFrame]:
    """2000 windows of each size."""

    def make(b: Built) -> DataFrame:
        ix, steps = (b.order_ix, b.order_steps) if orders else (b.ix, b.steps)
        return measures.precision(ix, steps, b.net, {r: b.windows([r], interval, slots, 2000, orders) for r in range(1, 6)})

    return lambda b: b.of(f"precision {interval} {slots} {orders}", lambda: b.h.store.put(make(b), f"precision-{interval}-{slots}-{orders}"))


def _set_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(share, method, n): the three methods on one trip in 100, one in 10 and all, windows of size 1/8."""
    b, out = built(spark, sf_dir), None
    w = b.windows([3])
    for share in (100, 10, 1):
        mine = b.compressed.filter(F.col("trip_id") % share == 0)
        ix = b.of(f"ix {share}", lambda mine=mine: index.TripIndex.build(b.h, mine))
        steps = b.steps.filter(F.col("trip_id") % share == 0)
        ways = {"index": search.window_query(ix, w), "inverted": baselines.inverted_hierarchy(ix, w), "scan": baselines.linear_scan(steps, b.net[0], b.net[1], w)}
        for name, found in ways.items():
            row = found.agg(F.count("*").alias("n")).select(F.lit(share).alias("share"), F.lit(name).alias("method"), "n")
            out = row if out is None else out.unionAll(row)
    return out


def _insert_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Build on the even trips, insert the odd ones, delete a third, and query the index as loaded from its files."""
    b = built(spark, sf_dir)
    half = lambda k: b.compressed.filter(F.col("trip_id") % 2 == k)
    ix = index.TripIndex.build(b.h, half(0)).insert(half(1), 0).delete(b.compressed.filter(F.col("trip_id") % 3 == 0).select("trip_id"))
    return search.window_query(index.TripIndex.load(spark, ix.store.root, b.h.store.root), b.windows([3]))


def _one_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first window of size 1/8, by its numbers."""
    b = built(spark, sf_dir)
    w = b.windows([3]).filter("qid = 0").first()
    return search.window_query_one(b.ix, w.x0, w.y0, w.x1, w.y1)


def _region(b: Built) -> tuple[int, int, int, int]:
    """The lower left quarter of the network."""
    half = b.net[2] * 500
    return 0, 0, half, half


def _region_precision(b: Built) -> DataFrame:
    """Precision where shortcuts of one region are left out of the coding, beside the plain coding."""
    w = {3: b.windows([3], True)}
    ix = index.TripIndex.build(b.h, compress.compress_trips(b.steps, b.h, depth_cap=0, region=_region(b)))
    plain, local = (measures.precision(i, b.steps, b.net, w).withColumn("coding", F.lit(n)) for n, i in (("plain", b.ix), ("region", ix)))
    return plain.unionAll(local)


def _on(f: Callable[[Built], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(built(spark, sf_dir))


def queries() -> dict[str, Query]:
    faithful = search.FAITHFUL
    out: dict[str, Query] = {
        "network_nodes": _on(lambda b: b.net[0]),
        "network_arcs": _on(lambda b: b.net[1]),
        "network_faults": _on(lambda b: network.network_faults(b.net[0], b.net[1])),
        "neighbour_arcs": lambda s, d: network.neighbour_network(s, d)[1],
        "event_steps": _on(lambda b: _micros(b.steps)),
        "order_steps": _order_sums,
        "trip_stats": _on(lambda b: trips.trip_stats(b.steps, b.net[0], b.net[1])),
        "roundtrip_steps": _on(lambda b: compress.expand_trips(b.compressed, b.h)),
        "compressed_rounds": _on(lambda b: compress.expand_trips(compress.compress_trips(b.steps, b.h, mode="rounds"), b.h)),
        "compressed_capped": _on(lambda b: compress.expand_trips(compress.compress_trips(b.steps, b.h, depth_cap=2), b.h)),
        "compressed_pieces": _on(lambda b: compress.expand_trips(compress.compress_trips(trips.cut_pieces(b.steps), b.h, piece=True), b.h)),
        "compressed_trip_boxes": _compressed_boxes,
        "inverted_base": _on(lambda b: baselines.inverted_base(b.steps, b.net[0], b.net[1], b.windows([3]))),
        "inverted_hierarchy": _on(lambda b: baselines.inverted_hierarchy(b.ix, b.windows([3]))),
        "window_flat": _window(),
        "window_descend": _window(strategy="descend", prune=faithful),
        "window_tree": _window(strategy="tree", prune=faithful),
        "window_loose": _window(strategy="tree", candidates="loose", prune=faithful),
        "window_no_contained": _window(prune=search.SCALE - {"contained"}),
        "window_no_obsolete": _window(prune=search.SCALE - {"obsolete"}),
        "window_no_rtree": _window(strategy="tree", prune=faithful - {"top_rtree"}),
        "window_empty_shadow": _window(strategy="tree", prune=faithful | {"empty_shadow"}),
        "window_no_crossing": _window(accept={"endpoint"}),
        "window_arcset": _arcset,
        "window_interval_exact": _window(interval=True, exact=True),
        "window_interval_trees_exact": _window(interval=True, exact=True, postings="interval_tree"),
        "window_interval_bins_exact": _window(interval=True, exact=True, postings="bins"),
        "window_slots_exact": _window(slots=True, exact=True),
        "window_both_exact": _window(interval=True, slots=True, exact=True),
        "window_interval_missed": _missed(True, False),
        "window_slots_missed": _missed(False, True),
        "window_both_missed": _missed(True, True),
        "precision_interval": _on(_precision(True, False)),
        "precision_slots": _on(_precision(False, True)),
        "precision_interval_exact": _on(lambda b: _precision(True, False)(b).select("r", "exact", "missed")),
        "precision_slots_exact": _on(lambda b: _precision(False, True)(b).select("r", "exact", "missed")),
        "precision_region": _on(_region_precision),
        "answers_by_constraint": _on(lambda b: measures.answers_by_kind(b.ix, b.steps, b.window_kinds())),
        "order_answers_by_constraint": _on(lambda b: measures.answers_by_kind(b.order_ix, b.order_steps, b.window_kinds(True))),
        "order_window_flat": _on(lambda b: search.window_query(b.order_ix, b.windows([3]))),
        "set_sizes": _set_sizes,
        "answered_lengths": _on(lambda b: measures.answered_lengths(b.ix, b.steps, {r: b.windows([r]) for r in range(1, 6)})),
        "window_unpacked": _window(accept={"endpoint", "crossing"}),
        "window_one": _one_window,
        "window_neighbour_flat": _on(lambda b: search.window_query(b.neighbours[0], workload.windows_grid(b.spark, b.neighbours[0].hierarchy.nodes, [3]))),
        "window_neighbour_tree": _on(lambda b: search.window_query(b.neighbours[0], workload.windows_grid(b.spark, b.neighbours[0].hierarchy.nodes, [3]), strategy="tree", prune=faithful)),
        "neighbour_tops": _on(lambda b: b.neighbours[0].tops.filter("is_leaf").agg((F.count("*") > 1).alias("several"))),
        "insert_load_query": _insert_load,
        "compressed_region": _on(lambda b: compress.expand_trips(compress.compress_trips(b.steps, b.h, depth_cap=1, region=_region(b)), b.h)),
        "compressed_span": _on(lambda b: compress.expand_trips(compress.compress_trips(b.steps, b.h, span_cap=4000), b.h)),
        "network_size": _on(lambda b: measures.network_report(b.h).select("nodes", "base_arcs")),
        "answer_sizes": _on(lambda b: measures.answer_sizes(b.ix, {r: b.windows([r]) for r in range(1, 6)})),
        "arcs_in_windows": _on(lambda b: measures.arcs_inside(b.net[1], b.net[0], {r: b.windows([r]) for r in range(1, 6)})),
        "slots_of_events": _event_slots,
        "posting_histogram_base": _on(lambda b: index.posting_histogram(b.steps)),
        "posting_histogram": _on(lambda b: index.posting_histogram(b.ix.postings)),
        "index_report": _on(lambda b: b.ix.report()),
        "network_report": _on(lambda b: measures.network_report(b.h)),
        "compression_report": _on(lambda b: measures.compression_report(b.steps, {"stack": b.compressed, "pieces": compress.compress_trips(trips.cut_pieces(b.steps), b.h, piece=True), "depth 2": compress.compress_trips(b.steps, b.h, depth_cap=2)})),
        "distance_single_source": _distances,
        "route_costs": _route_costs,
        "optimal_pieces": _pieces,
        "synthetic_by_distance": _synthetic,
        "synthetic_not_shortest": _route_excess,
        "travel_time_anomalies": _anomalies,
        "popular_paths": _popular,
        "flow_by_slot": _on(lambda b: apps.flow_by_slot(b.steps)),
        "trips_by_nation_rollup": _trips_by_nation,
        "asof_positions": _on(lambda b: apps.positions_at(b.steps, _moments(b.spark))),
        "meetings": _on(lambda b: apps.meetings(b.steps)),
        "insert_then_query": _insert,
        "delete_then_query": _delete(False),
        "delete_compact_query": _delete(True),
        "lemma_violations": _on(lambda b: hierarchy.lemma_violations(b.h)),
        "search_counters": _on(lambda b: measures.counters(b.ix, b.windows([3]))),
    }
    return out | {f"scan_spatial_r{r}": _scan(r) for r in range(1, 6)}


def oracle_sql() -> dict[str, str]:
    o = oracle
    walk = o.net(*o.event_steps())
    same = o.answers([3])
    exact = {"interval": o.answers([3], interval=True), "slots": o.answers([3], slots=True), "both": o.answers([3], interval=True, slots=True)}
    length = "JOIN arcs USING (arc_id) JOIN nodes a ON a.node_id = src JOIN nodes b ON b.node_id = dst"
    zero = "SELECT * FROM (VALUES ('span', 0::BIGINT), ('level', 0::BIGINT)) t(fault, n)"
    out = {
        "network_nodes": f"WITH {o.W}, {o.NODES} SELECT * FROM nodes",
        "network_arcs": o.net() + " SELECT arc_id, src, dst, cost FROM arcs",
        "network_faults": "SELECT * FROM (VALUES ('dangling', 0::BIGINT), ('loop', 0), ('repeated', 0), ('cost', 0)) t(fault, n)",
        "neighbour_arcs": """
WITH p AS (SELECT vec_id AS id, round(embedding[1]::DOUBLE * 1000000)::BIGINT AS x, round(embedding[2]::DOUBLE * 1000000)::BIGINT AS y FROM embeddings),
near AS (SELECT a.id AS src, b.id AS dst, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2 FROM p a JOIN p b ON a.id <> b.id
         QUALIFY row_number() OVER (PARTITION BY a.id ORDER BY d2, b.id) <= 3),
pairs AS (SELECT src, dst, d2 FROM near UNION SELECT dst, src, d2 FROM near)
SELECT row_number() OVER (ORDER BY src, dst) - 1 AS arc_id, src, dst, floor(sqrt(d2::DOUBLE))::BIGINT * 1000 + (7919 * src + 104729 * dst) % 997 AS cost FROM pairs""",
        "event_steps": walk + " SELECT trip_id, pos, arc_id, u0, u1 FROM steps",
        "order_steps": o.net(o.ORDER_STOPS, o.WALK, o.ORDER_STEPS) + " SELECT trip_id, count(*) AS n, sum(arc_id)::BIGINT AS arcs, min(u0) AS u0, max(u1) AS u1 FROM steps GROUP BY trip_id",
        "trip_stats": walk + f""", per AS (SELECT trip_id, count(*)::DOUBLE AS arcs, sum(sqrt(((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y))::DOUBLE)) AS metres FROM steps {length} GROUP BY trip_id)
SELECT 'arcs' AS measure, round(avg(arcs), 3) AS mean, round(stddev(arcs), 3) AS sigma, round(max(arcs), 3) AS most FROM per
UNION ALL SELECT 'metres', round(avg(metres), 3), round(stddev(metres), 3), round(max(metres), 3) FROM per""",
        "compressed_trip_boxes": walk + f" SELECT trip_id, min(least(a.x, b.x)) AS x0, min(least(a.y, b.y)) AS y0, max(greatest(a.x, b.x)) AS x1, max(greatest(a.y, b.y)) AS y1 FROM steps {length} GROUP BY trip_id",
        "answer_sizes": o.answers([1, 2, 3, 4, 5], "SELECT r, count(*) AS n FROM answers GROUP BY r"),
        "arcs_in_windows": o.net(o.GEO, *o.windows([1, 2, 3, 4, 5]), o.HIT) + " SELECT r, count(*) AS n FROM hit GROUP BY r",
        "slots_of_events": "SELECT event_id, " + ", ".join(f"((((epoch_us(ts) + 259200000000) % 604800000000) * {k}) // 604800000000)::INT AS s{k}" for k in (7, 56, 63, 64)) + " FROM events",
        "posting_histogram_base": walk + " SELECT n_trips, count(*) AS n_arcs FROM (SELECT arc_id, count(*) AS n_trips FROM steps GROUP BY arc_id) GROUP BY n_trips",
        "distance_single_source": _distance_sql(),
        "route_costs": _distance_sql() + " AND dst > 0",
        "flow_by_slot": walk + " SELECT arc_id, ((((u0 + 259200000000) % 604800000000) * 7) // 604800000000)::INT AS slot, count(*) AS n FROM steps GROUP BY ALL",
        "trips_by_nation_rollup": walk + """, t AS (SELECT trip_id, count(*) AS arcs FROM steps GROUP BY trip_id)
SELECT coalesce(r_name, 'all') AS region, coalesce(n_name, 'all') AS nation, count(*) AS n_trips, sum(arcs)::BIGINT AS n_arcs
FROM t JOIN customer ON c_custkey = trip_id // 10 JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey
GROUP BY ROLLUP (r_name, n_name)""",
        "asof_positions": walk + """, m AS (SELECT k::INT AS qid, 1704067200000000 + k * 3 * 86400000000 + 43200000000 AS tm FROM (SELECT unnest(range(10)) AS k))
SELECT trip_id, qid, pos, arc_id FROM steps JOIN m ON u0 <= tm QUALIFY row_number() OVER (PARTITION BY trip_id, qid ORDER BY u0 DESC, pos DESC) = 1""",
        "meetings": walk + " SELECT s.trip_id AS a, t.trip_id AS b, count(*) AS n FROM steps s JOIN steps t ON s.arc_id = t.arc_id AND s.trip_id < t.trip_id AND s.u0 <= t.u1 AND s.u1 >= t.u0 GROUP BY ALL",
        "travel_time_anomalies": o.net(o.GEO, *o.event_steps(), *o.windows([3]), o.HIT, o.ANSWERS) + """,
usual AS (SELECT arc_id, count(*) AS n, avg((u1 - u0) / 1e6) AS m, stddev_samp((u1 - u0) / 1e6) AS sd FROM steps GROUP BY arc_id)
SELECT trip_id, pos, arc_id FROM steps JOIN usual USING (arc_id)
WHERE n > 2 AND sd > 0 AND (u1 - u0) / 1e6 > m + 3 * sd AND trip_id IN (SELECT trip_id FROM answers)""",
        "popular_paths": o.net(o.GEO, *o.event_steps(), *o.windows([3]), o.HIT, o.ANSWERS) + """,
runs AS (SELECT arc_id AS a, lead(arc_id, 1) OVER v AS b, lead(arc_id, 2) OVER v AS c FROM steps WHERE trip_id IN (SELECT trip_id FROM answers) WINDOW v AS (PARTITION BY trip_id ORDER BY pos))
SELECT a || '-' || b || '-' || c AS path, count(*) AS n FROM runs WHERE c IS NOT NULL GROUP BY 1 ORDER BY n DESC, path LIMIT 50""",
        "precision_interval_exact": o.answers([1, 2, 3, 4, 5], "SELECT r, count(*) AS exact, 0::BIGINT AS missed FROM answers GROUP BY r", 2000, True),
        "precision_slots_exact": o.answers([1, 2, 3, 4, 5], "SELECT r, count(*) AS exact, 0::BIGINT AS missed FROM answers GROUP BY r", 2000, False, True),
        "answers_by_constraint": o.grid([1, 2, 3, 4, 5]),
        "order_answers_by_constraint": o.grid([1, 2, 3, 4, 5], True),
        "order_window_flat": o.answers([3], orders=True),
        "set_sizes": o.answers([3], """SELECT share, method, count(trip_id) AS n FROM (VALUES (100), (10), (1)) a(share)
CROSS JOIN (VALUES ('index'), ('inverted'), ('scan')) m(method) LEFT JOIN answers ON trip_id % share = 0 GROUP BY ALL"""),
        "answered_lengths": o.answers([1, 2, 3, 4, 5], "SELECT r, round(avg(arcs), 4) AS mean_arcs FROM answers JOIN (SELECT trip_id, count(*) AS arcs FROM steps GROUP BY trip_id) USING (trip_id) GROUP BY r"),
        "window_one": o.answers([3], "SELECT trip_id FROM answers WHERE qid = 0"),
        "window_neighbour_flat": o.neighbour_answers(3),
        "window_neighbour_tree": o.neighbour_answers(3),
        "neighbour_tops": "SELECT true AS several",
        "insert_load_query": o.answers([3], "SELECT qid, trip_id FROM answers WHERE trip_id % 3 <> 0"),
        "network_size": o.net() + " SELECT (SELECT count(*) FROM nodes) AS nodes, (SELECT count(*) FROM arcs) AS base_arcs",
        "lemma_violations": zero,
        "synthetic_not_shortest": "SELECT 0::BIGINT AS n",
        "delete_then_query": o.answers([3], "SELECT qid, trip_id FROM answers WHERE trip_id % 3 <> 0"),
        "delete_compact_query": o.answers([3], "SELECT qid, trip_id FROM answers WHERE trip_id % 3 <> 0"),
        "window_both_exact": exact["both"],
        "window_slots_exact": exact["slots"],
    }
    for q in ("roundtrip_steps", "compressed_rounds", "compressed_capped", "compressed_pieces", "compressed_region", "compressed_span"):
        out[q] = walk + " SELECT trip_id, pos, arc_id FROM steps"
    for q in ("inverted_base", "inverted_hierarchy", "window_flat", "window_descend", "window_tree", "window_loose", "window_no_contained", "window_no_obsolete", "window_no_rtree", "window_empty_shadow", "window_no_crossing", "window_arcset", "window_unpacked", "insert_then_query"):
        out[q] = same
    for q in ("window_interval_exact", "window_interval_trees_exact", "window_interval_bins_exact"):
        out[q] = exact["interval"]
    for q in ("window_interval_missed", "window_slots_missed", "window_both_missed"):
        out[q] = "SELECT 0::BIGINT AS missed"
    for r in range(1, 6):
        out[f"scan_spatial_r{r}"] = o.answers([r])
    return out


def _distance_sql() -> str:
    """All shortest distances from node 0 by rounds of relaxation; the keyed recursive table keeps the best of a node."""
    return oracle.net() .replace("WITH ", "WITH RECURSIVE ", 1) + """, reach(node, dist) USING KEY (node) AS (
  SELECT 0::BIGINT, 0::BIGINT
  UNION
  SELECT dst, min(dist + cost) FROM (
    SELECT arcs.dst, reach.dist, arcs.cost FROM reach JOIN arcs ON arcs.src = reach.node)
  GROUP BY dst
  HAVING min(dist + cost) < coalesce((SELECT r.dist FROM recurring.reach r WHERE r.node = dst), 9223372036854775807))
SELECT node AS dst, dist FROM reach, w WHERE node < w"""
