"""Window queries: candidate arcs, refinement, trips of the confirmed arcs, and exact verification.

Cones nest, and an arc's span lies in the cone of its higher end, so the arcs that a descent from the top finds are
those whose span meets the rectangle. ``flat`` reads them from the arc table with one grid join and decides most of them in
the same pass; ``descend`` walks the levels, a join each, and ``tree`` several levels a join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trailcube.functions.geometry import crosses, inside, overlaps, path_hits, point_in, segment_hits
from trailcube.functions.temporal import slots_of
from trailcube.operators.index import JUMP, TripIndex
from trailcube.store import Store, ship_package

FAITHFUL = {"contained", "obsolete", "top_rtree", "time", "slots"}
SCALE = {"contained", "obsolete", "time", "slots", "unused"}
#: Confirmed arcs of a batch that may be broadcast to the postings, in rows of 16 bytes.
BROADCAST_ROWS = 500_000


def asked(windows: DataFrame) -> DataFrame:
    """Windows with the columns of their box and constraints prefixed by q."""
    return windows.select("qid", *(F.col(c).alias(f"q{c}") for c in ("x0", "y0", "x1", "y1", "t0", "t1", "slots")))


def time_open(t0: str, t1: str) -> Column:
    """The range meets the query's interval; an empty range (null) meets none, a query without interval takes all."""
    return F.col("qt0").isNull() | F.coalesce((F.col(t0) <= F.col("qt1")) & (F.col(t1) >= F.col("qt0")), F.lit(False))


def slots_open(slots: Column | str) -> Column:
    s = F.col(slots) if isinstance(slots, str) else slots
    return F.col("qslots").isNull() | F.coalesce(s.bitwiseAND(F.col("qslots")) != 0, F.lit(False))


def _active(prune: set[str]) -> Column:
    test = F.lit(True)
    if "obsolete" in prune:
        test = test & ~F.col("obsolete")
    if "unused" in prune:
        test = test & F.col("n_postings").isNotNull()
    if "time" in prune:
        test = test & time_open("a_t0", "a_t1")
    if "slots" in prune:
        test = test & slots_open("a_slots")
    return test


#: A window's longer side is one to GRID_CELLS cells; cell levels are multiples of LEVEL_STEP.
GRID_CELLS, LEVEL_STEP = 8, 3


def grid_join(boxes: DataFrame, q: DataFrame, tiers: list[int]) -> DataFrame:
    """Boxes (with ``tier``) joined with the queries that they overlap, by an equi-join on two-dimensional cells. A window has a
    level of its own size, at which it covers a bounded number of cells. Boxes of that size class or below are found under
    the cell of their lower corner at this level, larger ones at the level of their class, where the window covers fewer
    cells still; so a window has a bounded number of cells whatever the network's finest arcs are. Boxes are dealt once for
    each level that the windows have."""
    if not tiers:
        return boxes.crossJoin(q).limit(0)
    side = F.greatest(F.col("qx1") - F.col("qx0"), F.col("qy1") - F.col("qy0"), F.lit(1)).cast("double")
    own = (F.ceil(F.greatest(F.log2(side / GRID_CELLS), F.lit(0.0)) / LEVEL_STEP) * LEVEL_STEP).cast("int")
    windows = q.withColumn("base", own)
    bases = sorted(r.base for r in windows.select("base").distinct().collect())  # 22 levels at most
    shift = lambda x, n: F.call_function("shiftright", x.cast("long"), n)
    wide = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("level"))
    levels = F.filter(F.array(F.col("base"), *map(F.lit, tiers)), lambda t: t >= F.col("base"))
    right = windows.withColumn("level", F.explode(F.array_distinct(levels)))
    right = right.withColumn("cx", F.explode(F.sequence(shift(F.col("qx0") - wide, F.col("level")), shift(F.col("qx1"), F.col("level")))))
    right = right.withColumn("cy", F.explode(F.sequence(shift(F.col("qy0") - wide, F.col("level")), shift(F.col("qy1"), F.col("level")))))
    left = boxes.withColumn("base", F.explode(F.array(*map(F.lit, bases)))).withColumn("level", F.greatest("base", "tier"))
    left = left.withColumns({"cx": shift(F.col("x0"), F.col("level")), "cy": shift(F.col("y0"), F.col("level"))})
    return left.join(right, ["base", "level", "cx", "cy"]).filter(overlaps()).drop("base", "level", "cx", "cy")


def index_tiers(index: TripIndex) -> list[int]:
    """The size classes in use: as many as a coordinate has bits, at most."""
    if "tiers" not in index.counters:
        index.counters["tiers"] = sorted(r.tier for r in index.arcs.select("tier").distinct().collect())
    return index.counters["tiers"]


def hull_filter(windows: DataFrame) -> Column:
    """Boxes that meet the hull of all windows: plain bounds on the flat box columns, which reach the Parquet scan and skip
    files and row groups (arcs lie in Z-order)."""
    r = windows.agg(F.min("x0").alias("x0"), F.min("y0").alias("y0"), F.max("x1").alias("x1"), F.max("y1").alias("y1")).first()
    if r.x0 is None:
        return F.lit(False)
    return (F.col("x0") <= r.x1) & (F.col("x1") >= r.x0) & (F.col("y0") <= r.y1) & (F.col("y1") >= r.y0)


ACCEPT = frozenset({"endpoint", "crossing", "points"})


def verdict(accept: set[str]) -> Column:
    """What is known of an arc and a window without unpacking: yes, no or open. endpoint: an end lies in the window. crossing: the
    span lies within the window on one axis. points: the path is stored and is looked at. Base arcs are always decided."""
    out = F.when(~overlaps(), "no")
    if "endpoint" in accept:
        out = out.when(point_in("ax", "ay") | point_in("bx", "by"), "yes")
    if "crossing" in accept:
        out = out.when(crosses(), "yes")
    out = out.when(F.col("left_arc").isNull(), F.when(segment_hits("ax", "ay", "bx", "by"), "yes").otherwise("no"))
    if "points" in accept:
        out = out.when(F.col("xs").isNotNull(), F.when(path_hits("xs", "ys"), "yes").otherwise("no"))
    return out.otherwise("open")


def _flat_candidates(index: TripIndex, windows: DataFrame, prune: set[str]) -> DataFrame:
    """Arc columns and query columns of every pair whose boxes overlap."""
    return grid_join(index.arcs.filter(hull_filter(windows)), asked(windows), index_tiers(index)).filter(_active(prune))


def flat_confirmed(index: TripIndex, windows: DataFrame, prune: set[str] = SCALE, accept: set[str] = ACCEPT) -> DataFrame:
    """(qid, arc_id, inside): candidates and their refinement from one pass over the arcs; only long paths that neither their
    ends, nor their span, nor stored points decide are unpacked."""
    store = Store(index.spark, "flat")
    told = F.when(inside(), "yes") if "contained" in prune else None
    told = verdict(set(accept)) if told is None else told.otherwise(verdict(set(accept)))
    met = _flat_candidates(index, windows, prune).select("qid", "arc_id", inside().alias("inside"), told.alias("verdict"))
    first = store.put(met.filter("verdict <> 'no'"), "first")
    sure = first.filter("verdict = 'yes'").select("qid", "arc_id", "inside")
    left = first.filter("verdict = 'open'")
    if not left.limit(1).count():
        return sure
    return sure.unionAll(refine_candidates(index, windows, left.select("qid", "arc_id", F.lit(False).alias("sure")), accept))


def find_candidates(index: TripIndex, windows: DataFrame, strategy: str = "flat", candidates: str = "boxed", prune: set[str] = SCALE) -> DataFrame:
    """(qid, arc_id, sure): arcs that may meet the window; sure ones do. loose: all arcs at visited nodes."""
    q = asked(windows)
    if strategy == "flat":
        return _flat_candidates(index, windows, prune).select("qid", "arc_id", (inside() if "contained" in prune else F.lit(False)).alias("sure"))
    store = Store(index.spark, "descent")
    q = store.put(q, "q")
    boxes = [f"c{c}" for c in ("x0", "y0", "x1", "y1")]
    cones = index.nodes.select(F.col("node_id").alias("node"), *(F.col(c[1:]).alias(c) for c in boxes), "s_t0", "s_t1", "s_slots")
    open_cone = overlaps("c")
    if "time" in prune:
        open_cone = open_cone & time_open("s_t0", "s_t1")
    if "slots" in prune:
        open_cone = open_cone & slots_open("s_slots")
    if "empty_shadow" in prune:
        open_cone = open_cone & F.col("s_slots").isNotNull()
    sure = inside("c") if "contained" in prune else F.lit(False)
    tops = fetch_tops(index, q, "top_rtree" in prune).join(cones, "node").filter(open_cone)
    frontier = store.put(tops.select("qid", "node", sure.alias("sure")), "frontier-0")
    seen, k = frontier, 0
    down = index.arcs.filter(~F.col("obsolete")) if "obsolete" in prune else index.arcs
    if strategy == "tree":
        return _arcs_at(_walk_tree(index, q, frontier, cones, open_cone, sure, store), down, q, prune, candidates)
    via = down.select(F.col("hi_node"), F.col("lo_node").alias("node")).distinct()
    while frontier.limit(1).count():
        k += 1
        step = frontier.select("qid", F.col("node").alias("hi_node")).join(via, "hi_node").select("qid", "node").distinct()
        step = step.join(cones, "node").join(F.broadcast(q), "qid").filter(open_cone).select("qid", "node", sure.alias("sure"))
        frontier = store.put(step.join(seen.select("qid", "node"), ["qid", "node"], "left_anti"), f"frontier-{k}")
        seen = seen.unionAll(frontier)
    return _arcs_at(seen, down, q, prune, candidates)


def _walk_tree(index: TripIndex, q: DataFrame, tops: DataFrame, cones: DataFrame, open_cone: Column, sure: Column, store: Store) -> DataFrame:
    """(qid, node, sure): all nodes of the search tree that are open. Cones and shadows nest, so an open node has open
    ancestors: a round looks at all nodes up to JUMP levels below the frontier, and those exactly so deep are the next one."""
    seen, frontier, k = tops, tops, 0
    while frontier.limit(1).count():
        k += 1
        below = frontier.select("qid", F.col("node").alias("above")).join(index.jumps, "above").select("qid", "node", "down")
        step = below.join(cones, "node").join(F.broadcast(q), "qid").filter(open_cone).select("qid", "node", sure.alias("sure"), "down")
        found = store.put(step, f"jump-{k}")
        seen = seen.unionAll(found.select("qid", "node", "sure"))
        frontier = found.filter(F.col("down") == JUMP).select("qid", "node", "sure")
    return seen


def _arcs_at(seen: DataFrame, down: DataFrame, q: DataFrame, prune: set[str], candidates: str) -> DataFrame:
    rows = seen.select("qid", F.col("node").alias("hi_node"), F.col("sure").alias("all_in")).join(down, "hi_node").join(F.broadcast(q), "qid").filter(_active(prune))
    if candidates == "boxed":
        rows = rows.filter(F.col("all_in") | overlaps())
    return rows.select("qid", "arc_id", F.col("all_in").alias("sure"))


def fetch_tops(index: TripIndex, q: DataFrame, by_tree: bool) -> DataFrame:
    """(all query columns, node): top nodes whose cone meets the window, by the packed tree or by a look at all."""
    tops = index.tops
    if not by_tree:
        return q.join(F.broadcast(tops.filter("is_leaf").select(F.col("id").alias("node"), "x0", "y0", "x1", "y1")), overlaps()).drop("x0", "y0", "x1", "y1")
    depth = tops.agg(F.max("depth")).first()[0]
    at = lambda d: tops.filter(F.col("depth") == d).select("parent", "id", "x0", "y0", "x1", "y1")
    now = q.withColumn("parent", F.lit(-1).cast("long"))
    for d in range(depth, -1, -1):
        now = now.join(at(d), "parent").filter(overlaps()).drop("parent", "x0", "y0", "x1", "y1").withColumnRenamed("id", "parent")
    return now.withColumnRenamed("parent", "node")


def refine_candidates(index: TripIndex, windows: DataFrame, found: DataFrame, accept: set[str] = ACCEPT) -> DataFrame:
    """(qid, arc_id, inside): candidates whose path meets the window. A round decides arcs by their span, ends, stored points or
    (base arcs) segment, and replaces the undecided by their two children; a candidate stops at its first hit."""
    store = Store(index.spark, "refine")
    q = F.broadcast(asked(windows).select("qid", "qx0", "qy0", "qx1", "qy1"))  # a stated query set
    geo = index.arcs.select("arc_id", "left_arc", "right_arc", "x0", "y0", "x1", "y1", "ax", "ay", "bx", "by", *(["xs", "ys"] if "points" in accept else []))
    yes = found.filter("sure").select("qid", F.col("arc_id").alias("root"))
    now, k = found.filter("not sure").select("qid", F.col("arc_id").alias("root"), "arc_id"), 0
    while True:
        told = store.put(now.join(geo, "arc_id").join(q, "qid").select("qid", "root", "left_arc", "right_arc", verdict(set(accept)).alias("verdict")).filter("verdict <> 'no'"), f"round-{k}")
        hits = told.filter("verdict = 'yes'").select("qid", "root")
        yes = yes.unionAll(hits)
        left = told.filter("verdict = 'open'")
        if k >= index.hierarchy.max_depth or not left.limit(1).count():
            break
        left = left.join(hits, ["qid", "root"], "left_anti")
        now = left.select("qid", "root", F.explode(F.array("left_arc", "right_arc")).alias("arc_id"))
        k += 1
    out = yes.distinct().withColumnRenamed("root", "arc_id")
    spans = geo.select("arc_id", "x0", "y0", "x1", "y1")
    return store.put(out.join(spans, "arc_id").join(q, "qid").select("qid", "arc_id", inside().alias("inside")), "confirmed")


def sized(rows: DataFrame, many: int | None = None) -> DataFrame:
    """One side of a join: broadcast where its checked number of rows allows it, dealt by key beyond. Never left to Spark's estimate, which
    goes by the size of files: arcs and window numbers in runs take less than a byte a row there and sixty in the driver."""
    return F.broadcast(rows) if (rows.count() if many is None else many) <= BROADCAST_ROWS else rows.hint("merge")


def _with_postings(index: TripIndex, confirmed: DataFrame) -> DataFrame:
    """Confirmed arcs are sent to the postings where their checked number allows it; beyond it both sides are dealt by
    arc, and skewed arcs are left to the adaptive join."""
    return index.postings.join(sized(confirmed), "arc_id")


def trips_by_sets(index: TripIndex, confirmed: DataFrame) -> DataFrame:
    """(qid, trip_id) of windows without time constraints. Arcs that lie in the same windows are one set, and a trip is looked at once
    for each set it meets, not for each posting and window."""
    store = Store(index.spark, "sets")
    per = store.put(confirmed.groupBy("arc_id").agg(F.sort_array(F.collect_set("qid")).alias("qids")), "arcs")
    sets = store.put(per.select("qids").distinct().withColumn("set_id", F.monotonically_increasing_id()), "sets")
    named = store.put(per.join(sets.hint("merge"), "qids").select("arc_id", "set_id"), "named")
    met = index.postings.select("arc_id", "trip_id").join(sized(named), "arc_id").select("set_id", "trip_id")
    members = sets.agg(F.sum(F.size("qids"))).first()[0] or 0
    # dealt by trip first: the sets of a trip and its windows are then told apart without another exchange
    met = met.repartition("trip_id").distinct().join(sized(sets, members), "set_id")
    return met.select(F.explode("qids").alias("qid"), "trip_id").distinct()


def posting_hits(index: TripIndex, windows: DataFrame, confirmed: DataFrame, postings: str = "flat") -> DataFrame:
    """(qid, arc_id, trip_id, t_in, t_out, slots, inside, qt0, qt1, qslots) under the time constraints."""
    q = asked(windows).select("qid", "qt0", "qt1", "qslots")
    if postings == "interval_tree":
        return _by_interval_trees(index, q, confirmed)
    if postings == "bins":
        return _by_bins(index, q, confirmed)
    rows = _with_postings(index, confirmed).join(F.broadcast(q), "qid")
    return rows.filter(time_open("t_in", "t_out") & slots_open("slots"))


def _by_interval_trees(index: TripIndex, q: DataFrame, confirmed: DataFrame) -> DataFrame:
    """Per arc an interval tree over its postings, asked once for each window; windows without an interval take all."""
    ship_package(index.spark)
    asks = confirmed.join(F.broadcast(q), "qid").select("arc_id", "qid", "inside", F.unix_micros("qt0").alias("q0"), F.unix_micros("qt1").alias("q1"))
    mine = index.postings.join(confirmed.select("arc_id").distinct(), "arc_id", "left_semi")
    posts = mine.select("arc_id", "trip_id", F.unix_micros("t_in").alias("a"), F.unix_micros("t_out").alias("b"), "slots")

    def run(asked_, posted):
        import pandas as pd

        from trailcube.functions.temporal import IntervalTree

        if not len(posted) or not len(asked_):
            return pd.DataFrame({c: [] for c in ("qid", "arc_id", "trip_id", "a", "b", "slots", "inside")})
        tree, parts = IntervalTree(posted["a"].to_numpy(), posted["b"].to_numpy()), []
        for r in asked_.itertuples():
            hit = posted if pd.isna(r.q0) else posted.iloc[tree.query(int(r.q0), int(r.q1))]
            parts.append(hit.assign(qid=r.qid, inside=r.inside))
        return pd.concat(parts)[["qid", "arc_id", "trip_id", "a", "b", "slots", "inside"]]

    got = asks.groupBy("arc_id").cogroup(posts.groupBy("arc_id")).applyInPandas(run, "qid int, arc_id long, trip_id long, a long, b long, slots long, inside boolean")
    rows = got.select("qid", "arc_id", "trip_id", F.timestamp_micros("a").alias("t_in"), F.timestamp_micros("b").alias("t_out"), "slots", "inside")
    return rows.join(F.broadcast(q), "qid").filter(slots_open("slots"))


def _by_bins(index: TripIndex, q: DataFrame, confirmed: DataFrame, width_s: int = 86400) -> DataFrame:
    """Equi-join by (arc, time bin) on a ladder of bin widths: a posting sits in the narrowest bins of which it needs
    32 at most; a window visits its bins on each step of the ladder; pairs meet again in the first common bin."""
    steps = [width_s * 32**k for k in range(4)]
    length = F.col("t_out").cast("long") - F.col("t_in").cast("long")
    rung = F.lit(len(steps) - 1)
    for k in range(len(steps) - 2, -1, -1):
        rung = F.when(length <= steps[k] * 31, F.lit(k)).otherwise(rung)
    width = F.element_at(F.array(*(F.lit(s).cast("long") for s in steps)), F.col("rung") + 1)
    bin_of = lambda c: F.floor(F.col(c).cast("long") / width)
    posts = index.postings.withColumn("rung", rung).withColumn("bin", F.explode(F.sequence(bin_of("t_in"), bin_of("t_out"))))
    timed = confirmed.join(F.broadcast(q.filter("qt0 is not null")), "qid").withColumn("rung", F.explode(F.array(*map(F.lit, range(len(steps))))))
    timed = timed.withColumn("bin", F.explode(F.sequence(bin_of("qt0"), bin_of("qt1"))))
    met = posts.join(timed, ["arc_id", "rung", "bin"]).filter(F.col("bin") == F.greatest(bin_of("t_in"), bin_of("qt0")))
    free = _with_postings(index, confirmed.join(F.broadcast(q.filter("qt0 is null").select("qid")), "qid", "left_semi")).join(F.broadcast(q), "qid")
    cols = ["qid", "arc_id", "trip_id", "t_in", "t_out", "slots", "inside", "qt0", "qt1", "qslots"]
    return met.select(*cols).unionAll(free.select(*cols)).filter(time_open("t_in", "t_out") & slots_open("slots"))


def window_query(index: TripIndex, windows: DataFrame, strategy: str = "flat", candidates: str = "boxed", prune: set[str] = SCALE, accept: set[str] = ACCEPT, postings: str = "flat", verify: DataFrame | None = None) -> DataFrame:
    """(qid, trip_id): trips that meet each window. Space is exact. Under time constraints the answer is a superset
    (shortcuts keep their end times only) unless ``verify`` gives the base steps of the trips."""
    if strategy == "flat":
        confirmed = flat_confirmed(index, windows, set(prune), set(accept))
    else:
        confirmed = refine_candidates(index, windows, find_candidates(index, windows, strategy, candidates, set(prune)), set(accept))
    if verify is None and postings == "flat" and windows.agg(F.count("t0") + F.count("slots")).first()[0] == 0:
        return trips_by_sets(index, confirmed)
    hits = posting_hits(index, windows, confirmed, postings)
    if verify is None:
        return hits.select("qid", "trip_id").distinct()
    return _verified(index, windows, hits, verify)


def window_query_one(index: TripIndex, x0: int, y0: int, x1: int, y1: int, t0: str | None = None, t1: str | None = None, slots: int | None = None, **how) -> DataFrame:
    """(trip_id) of one window given by its numbers; its box reaches the scan of the arcs as plain bounds."""
    from trailcube.schemas import WINDOWS

    one = index.spark.createDataFrame([(0, 0, x0, y0, x1, y1, None, None, slots)], WINDOWS)
    if t0 is not None:
        one = one.withColumns({"t0": F.lit(t0).cast("timestamp"), "t1": F.lit(t1).cast("timestamp")})
    return window_query(index, one, **how).select("trip_id")


def clipped_slots(t_in: str = "t_in", t_out: str = "t_out", k: int = 64) -> Column:
    lo, hi = F.greatest(t_in, "qt0"), F.least(t_out, "qt1")
    return F.when(F.col("qt0").isNull(), slots_of(F.col(t_in), F.col(t_out), k)).otherwise(slots_of(lo, hi, k))


def _verified(index: TripIndex, windows: DataFrame, hits: DataFrame, steps: DataFrame) -> DataFrame:
    """A hit is certain where it is one base arc and its own range passes, where the whole traversal lies in the rectangle and
    one of its end times passes, or where its whole range passes wherever it is; trips without a certain hit are checked on
    their base steps. Only the ends of a shortcut's range are known to be on an arc: between them the trip may have paused."""
    base = index.hierarchy.arcs.select("arc_id", F.col("left_arc").isNull().alias("base"))
    range_in = F.col("qt0").isNull() | ((F.col("t_in") >= F.col("qt0")) & (F.col("t_out") <= F.col("qt1")))
    slots_in = F.col("qslots").isNull() | (F.col("slots").bitwiseAND(F.bitwise_not("qslots")) == 0)
    at = lambda t: time_open(t, t) & slots_open(slots_of(F.col(t), F.col(t), index.k))
    in_place = (F.col("base") & slots_open(clipped_slots(k=index.k))) | (F.col("inside") & (at("t_in") | at("t_out")))
    rows = hits.join(base, "arc_id").select("qid", "trip_id", (in_place | (range_in & slots_in)).alias("certain"))
    told = Store(index.spark, "verify").put(rows.groupBy("qid", "trip_id").agg(F.max("certain").alias("certain")), "told")
    doubt = sized(told.filter("not certain").select("qid", "trip_id"))
    # the ends come to the steps, so that a step is held against the windows of its trip only, and time is looked at before place
    ends = with_ends(index.hierarchy.base_arcs(), index.hierarchy.nodes).hint("merge")
    again = steps.join(ends, "arc_id").join(doubt, "trip_id").join(F.broadcast(asked(windows)), "qid")
    again = again.filter(time_open("t_in", "t_out") & slots_open(clipped_slots(k=index.k))).filter(segment_hits("ax", "ay", "bx", "by"))
    return told.filter("certain").select("qid", "trip_id").unionAll(again.select("qid", "trip_id").distinct())


def with_ends(arcs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(arc_id, ax, ay, bx, by): the ends of arcs, stored or from the nodes."""
    if "ax" in arcs.columns:
        return arcs.select("arc_id", "ax", "ay", "bx", "by")
    a, b = (nodes.select(F.col("node_id").alias(k), F.col("x").alias(f"{p}x"), F.col("y").alias(f"{p}y")) for k, p in (("src", "a"), ("dst", "b")))
    return arcs.select("arc_id", "src", "dst").join(a, "src").join(b, "dst").select("arc_id", "ax", "ay", "bx", "by")


def exact_hits(base_arcs: DataFrame, nodes: DataFrame, q: DataFrame) -> DataFrame:
    """(qid, arc_id): base arcs whose segment meets the window."""
    from trailcube.functions.geometry import size_class

    geo = with_ends(base_arcs, nodes)
    geo = geo.select("arc_id", "ax", "ay", "bx", "by", F.least("ax", "bx").alias("x0"), F.least("ay", "by").alias("y0"), F.greatest("ax", "bx").alias("x1"), F.greatest("ay", "by").alias("y1")).withColumn("tier", size_class())
    tiers = sorted(r.tier for r in geo.select("tier").distinct().collect())  # one for each bit of a coordinate at most
    return grid_join(geo, q, tiers).filter(segment_hits("ax", "ay", "bx", "by")).select("qid", "arc_id")


def arcset_query(index: TripIndex, arcsets: DataFrame) -> DataFrame:
    """(qid, trip_id) for sets of base arcs (qid, arc_id): the shortcuts above the arcs, by reverse child joins."""
    parents = index.hierarchy.arcs.filter("left_arc is not null").select(F.explode(F.array("left_arc", "right_arc")).alias("child"), F.col("arc_id").alias("parent"))
    store, k = Store(index.spark, "arcset"), 0
    now = every = store.put(arcsets.select("qid", "arc_id").distinct(), "round-0")
    while now.limit(1).count():
        k += 1
        above = now.join(parents, F.col("arc_id") == F.col("child")).select("qid", F.col("parent").alias("arc_id")).distinct()
        now = store.put(above.join(every, ["qid", "arc_id"], "left_anti"), f"round-{k}")
        every = every.unionAll(now)
    return index.postings.join(every, "arc_id").select("qid", "trip_id").distinct()
