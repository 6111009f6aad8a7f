"""The trip index: postings of arcs with times and slots, activity of arcs and nodes, pruning marks, storage."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trailcube.functions.geometry import size_class, z_key
from trailcube.functions.temporal import SLOTS, slots_of
from trailcube.operators.hierarchy import Hierarchy, path_points, top_nodes, top_tree
from trailcube.store import Store, ship_package

VERSION = 2
#: Levels of the search tree that one round of a search passes.
JUMP = 8


def build_postings(steps: DataFrame, k: int = SLOTS) -> DataFrame:
    return steps.select("arc_id", "trip_id", "pos", "t_in", "t_out", slots_of(F.col("t_in"), F.col("t_out"), k).alias("slots"))


def _laid_postings(rows: DataFrame, store: Store, name: str) -> DataFrame:
    """Postings of one arc are sorted together; hot arcs are split over ranges by their entry times."""
    return store.put(rows.repartitionByRange("arc_id", "t_in").sortWithinPartitions("arc_id", "t_in"), name)


def arc_activity(postings: DataFrame) -> DataFrame:
    """Earliest entry, latest exit, slots and number of postings of each used arc."""
    return postings.groupBy("arc_id").agg(F.min("t_in").alias("a_t0"), F.max("t_out").alias("a_t1"), F.bit_or("slots").alias("a_slots"), F.count("*").alias("n_postings"))


def mark_keepers(arcs: DataFrame, activity: DataFrame, levels: DataFrame) -> DataFrame:
    """Arcs with activity and marks. tree: the one arc of each node to a higher node that the descent uses (arcs with
    postings first, then the lowest higher end, then the smallest id). obsolete: neither used nor a tree arc."""
    high = levels.select(F.col("node_id").alias("hi_node"), F.col("level").alias("hi_level"))
    rows = arcs.join(activity, "arc_id", "left").join(high, "hi_node")
    used = F.col("n_postings").isNotNull()
    by = Window.partitionBy("lo_node").orderBy(F.when(used, 0).otherwise(1), "hi_level", "arc_id")
    rows = rows.withColumn("tree", F.row_number().over(by) == 1)
    return rows.withColumn("obsolete", ~used & ~F.col("tree"))


#: Networks up to so many nodes get their shadows from one task; larger ones from a join and a grouping a level.
SHADOW_NODES = 2_000_000


def node_shadows(marked: DataFrame, nodes: DataFrame, store: Store) -> DataFrame:
    """Nodes with the union of times and slots over all arcs on paths downwards; null where nothing below is used."""
    shadow = _shadows_in_task(marked, nodes) if nodes.count() <= SHADOW_NODES else _shadows_by_level(marked, nodes, store)
    return nodes.join(shadow, "node_id", "left")


def _shadows_in_task(marked: DataFrame, nodes: DataFrame) -> DataFrame:
    ship_package(marked.sparkSession)
    rank = nodes.select(F.col("node_id").alias("hi_node"), "level")
    rows = marked.join(rank, "hi_node").select("level", "hi_node", "lo_node", F.unix_micros("a_t0").alias("t0"), F.unix_micros("a_t1").alias("t1"), "a_slots")

    def run(table):
        import numpy as np
        import pyarrow as pa

        hi, lo, level = (table.column(c).to_numpy() for c in ("hi_node", "lo_node", "level"))
        names, place = np.unique(np.concatenate((hi, lo)), return_inverse=True)
        hi, lo = place[: len(hi)], place[len(hi) :]
        used = table.column("t0").is_valid().to_numpy()
        t0, t1, mask = (table.column(c).fill_null(0).to_numpy() for c in ("t0", "t1", "a_slots"))
        top, low = np.iinfo(np.int64).max, np.iinfo(np.int64).min
        s0, s1, sm = np.full(len(names), top), np.full(len(names), low), np.zeros(len(names), np.int64)
        order = np.argsort(level, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(level[order])) + 1):  # from the bottom up
            h, d, u = hi[part], lo[part], used[part]
            np.minimum.at(s0, h, np.minimum(np.where(u, t0[part], top), s0[d]))
            np.maximum.at(s1, h, np.maximum(np.where(u, t1[part], low), s1[d]))
            np.bitwise_or.at(sm, h, np.where(u, mask[part], 0) | sm[d])
        some = s1 >= s0
        when = pa.timestamp("us", tz="UTC")
        return pa.table({"node_id": names[some], "s_t0": pa.array(s0[some]).cast(when), "s_t1": pa.array(s1[some]).cast(when), "s_slots": sm[some]})

    return rows.groupBy().applyInArrow(run, "node_id long, s_t0 timestamp, s_t1 timestamp, s_slots long")


def _shadows_by_level(marked: DataFrame, nodes: DataFrame, store: Store) -> DataFrame:
    levels = [r.level for r in nodes.select("level").distinct().orderBy("level").collect()]  # at most a few hundred
    own = marked.select("arc_id", "lo_node", "hi_node", "a_t0", "a_t1", "a_slots")
    rank = nodes.select(F.col("node_id").alias("hi_node"), "level")
    down = store.put(own.join(rank, "hi_node"), "down", ["level"])
    shadow = marked.sparkSession.createDataFrame([], "node_id long, s_t0 timestamp, s_t1 timestamp, s_slots long")
    for level in levels:
        here = down.filter(F.col("level") == level)
        below = here.join(shadow.withColumnRenamed("node_id", "lo_node"), "lo_node", "left")
        both = below.select("hi_node", F.least("a_t0", "s_t0").alias("t0"), F.greatest("a_t1", "s_t1").alias("t1"), F.coalesce("a_slots", F.lit(0)).bitwiseOR(F.coalesce("s_slots", F.lit(0))).alias("m"))
        found = both.groupBy("hi_node").agg(F.min("t0").alias("s_t0"), F.max("t1").alias("s_t1"), F.bit_or("m").alias("s_slots")).filter("s_t0 is not null").select(F.col("hi_node").alias("node_id"), "s_t0", "s_t1", "s_slots")
        store.put(found, f"shadow/level={level}")
        shadow = store.spark.read.schema(shadow.schema).parquet(store.path("shadow"))
    return shadow


def tree_jumps(marked: DataFrame, store: Store) -> DataFrame:
    """(above, node, down): nodes of the search tree with their ancestors one to JUMP levels above, JUMP rows a node at most."""
    one = store.put(marked.filter("tree").select(F.col("hi_node").alias("above"), F.col("lo_node").alias("node")), "tree")
    steps = {1: one}
    for n in range(2, JUMP + 1):
        far = 1 << (n - 1).bit_length() - 1  # the largest power of two below n
        lower = steps[n - far].select(F.col("above").alias("mid"), "node")
        steps[n] = store.put(steps[far].withColumnRenamed("node", "mid").join(lower, "mid").select("above", "node"), f"tree-{n}")
    out = None
    for n, rows in steps.items():
        rows = rows.withColumn("down", F.lit(n))
        out = rows if out is None else out.unionAll(rows)
    return store.put(out, "jumps")


@dataclass
class TripIndex:
    """hierarchy; arcs (spans, ends, activity, marks, size class, Z-key, points of short paths); nodes (cones, shadows);
    postings; tops tree. Everything is under the root of ``store``: each change writes a generation of its own and a manifest
    that names the tables it consists of, so an index is loaded again as its last change left it."""

    spark: SparkSession
    store: Store
    hierarchy: Hierarchy
    arcs: DataFrame
    nodes: DataFrame
    postings: DataFrame
    tops: DataFrame
    k: int = SLOTS
    generation: int = 0
    #: (part, path under the root, generation) of every table in use.
    parts: list[tuple[str, str, int]] = field(default_factory=list)
    #: Micro-batches that were inserted.
    batches: frozenset[int] = frozenset()
    counters: dict[str, object] = field(default_factory=dict)

    @classmethod
    def build(cls, h: Hierarchy, steps: DataFrame, k: int = SLOTS, store: Store | None = None, shadows: bool = True) -> TripIndex:
        """steps: compressed trips. Arcs are laid out by obsolescence and size class, and by Z-key inside; postings by
        arc and entry time. The search's bounds on box columns then skip files and row groups of arcs."""
        spark = h.spark
        store = store or Store(spark, "index")
        postings = _laid_postings(build_postings(steps, k), store, "g0/postings")
        marked = mark_keepers(h.arcs, arc_activity(postings), h.nodes)
        tier = size_class()
        origin = h.nodes.agg(F.min("x0"), F.min("y0")).first()
        z = z_key(((F.col("x0") + F.col("x1")) / 2 - (origin[0] or 0)).cast("int"), ((F.col("y0") + F.col("y1")) / 2 - (origin[1] or 0)).cast("int"), 20)
        marked = marked.join(path_points(h, store), "arc_id", "left")
        laid = marked.withColumns({"tier": tier, "z": z}).repartitionByRange("tier", "z").sortWithinPartitions("tier", "z")
        arcs = store.put(laid, "g0/arcs", ["obsolete"])
        store.put(node_shadows(arcs, h.nodes, store) if shadows else h.nodes, "g0/nodes")
        store.put(top_tree(top_nodes(h)), "g0/tops")
        parts = [(part, f"g0/{part}", 0) for part in ("arcs", "nodes", "tops", "postings")]
        return cls._opened(spark, store, h, k, 0, parts, frozenset())._saved()

    @classmethod
    def _opened(cls, spark: SparkSession, store: Store, h: Hierarchy, k: int, generation: int, parts: list[tuple[str, str, int]], batches: frozenset[int]) -> TripIndex:
        at = {part: path for part, path, _ in parts}
        gone = sorted((g, path) for part, path, g in parts if part == "tombstones")
        postings = None
        for part, path, g in parts:
            if part == "postings":
                rows = store.get(path)
                for later, hidden in gone:
                    if later > g:  # trips that come back after a deletion are seen again
                        rows = rows.join(store.get(hidden), "trip_id", "left_anti")
                rows = rows.select("arc_id", "trip_id", "pos", "t_in", "t_out", "slots")
                postings = rows if postings is None else postings.unionAll(rows)
        return cls(spark, store, h, store.get(at["arcs"]), store.get(at["nodes"]), postings, store.get(at["tops"]), k, generation, parts, batches)

    def _saved(self) -> TripIndex:
        rows = [(VERSION, self.k, self.hierarchy.max_depth, sorted(self.batches), part, path, g) for part, path, g in self.parts]
        manifest = self.spark.createDataFrame(rows, "version int, k int, max_depth int, batches array<long>, part string, path string, made int")
        self.store.put(manifest.coalesce(1), f"manifest/generation={self.generation}")
        return self

    @classmethod
    def load(cls, spark: SparkSession, path: str, hierarchy_path: str) -> TripIndex:
        store, hs = Store(spark, root=path), Store(spark, root=hierarchy_path)
        manifest = store.get("manifest")
        last = manifest.agg(F.max("generation")).first()[0]
        rows = manifest.filter(F.col("generation") == last).collect()  # one row for each table
        if rows[0].version != VERSION:
            raise ValueError(f"index version {rows[0].version}, this code reads {VERSION}")
        h = Hierarchy(spark, hs, hs.get("nodes"), hs.get("arcs"), rows[0].max_depth)
        return cls._opened(spark, store, h, rows[0].k, last, [(r.part, r.path, r.made) for r in rows], frozenset(rows[0].batches))

    def branch(self) -> TripIndex:
        """The same index with a root of its own for what comes after: changes of it leave the stored generations of this one as
        they are. The tables so far are read where they lie."""
        parts = [(part, self.store.path(path), g) for part, path, g in self.parts]
        return self._opened(self.spark, Store(self.spark, "index"), self.hierarchy, self.k, self.generation, parts, self.batches)._saved()

    def _next(self, parts: list[tuple[str, str, int]], batches: frozenset[int]) -> TripIndex:
        return self._opened(self.spark, self.store, self.hierarchy, self.k, self.generation + 1, parts, batches)._saved()

    def insert(self, steps: DataFrame, batch: int | None = None) -> TripIndex:
        """Add compressed trips: their postings are a table more; times and slots of the arcs they use widen, from the new
        postings and the stored activity alone, and arcs that are now used leave the obsolete part. A batch that is in
        already changes nothing, also after a restart."""
        if batch is not None and batch in self.batches:
            return self
        g = self.generation + 1
        fresh = _laid_postings(build_postings(steps, self.k), self.store, f"g{g}/postings")
        held = self.arcs.filter("n_postings is not null").select("arc_id", "a_t0", "a_t1", "a_slots", "n_postings")
        both = held.unionAll(arc_activity(fresh)).groupBy("arc_id").agg(F.min("a_t0").alias("a_t0"), F.max("a_t1").alias("a_t1"), F.bit_or("a_slots").alias("a_slots"), F.sum("n_postings").alias("n_postings"))
        parts = [*self._remarked(both, g), ("postings", f"g{g}/postings", g)]
        return self._next(parts, self.batches | ({batch} if batch is not None else set()))

    def delete(self, trips: DataFrame) -> TripIndex:
        """Tombstones: postings of the trips (trip_id) are hidden; times, slots and marks stay as wide as they were,
        which keeps every answer right, until ``compact``."""
        g = self.generation + 1
        self.store.put(trips.select("trip_id").distinct(), f"g{g}/tombstones")
        return self._next([*self.parts, ("tombstones", f"g{g}/tombstones", g)], self.batches)

    def compact(self) -> TripIndex:
        """One table of postings without the deleted ones, and activity as narrow as they allow."""
        g = self.generation + 1
        postings = _laid_postings(self.postings, self.store, f"g{g}/postings")
        parts = [part for part in self._remarked(arc_activity(postings), g) if part[0] not in ("postings", "tombstones")]
        return self._next([*parts, ("postings", f"g{g}/postings", g)], self.batches)

    def _remarked(self, activity: DataFrame, g: int) -> list[tuple[str, str, int]]:
        laid = self.arcs.select("arc_id", "tier", "z", "xs", "ys")
        marked = mark_keepers(self.hierarchy.arcs, activity, self.hierarchy.nodes).join(laid, "arc_id")
        arcs = self.store.put(marked.repartitionByRange("tier", "z").sortWithinPartitions("tier", "z"), f"g{g}/arcs", ["obsolete"])
        self.store.put(node_shadows(arcs, self.hierarchy.nodes, self.store), f"g{g}/nodes")
        kept = [part for part in self.parts if part[0] not in ("arcs", "nodes")]
        return [("arcs", f"g{g}/arcs", g), ("nodes", f"g{g}/nodes", g), *kept]

    @property
    def jumps(self) -> DataFrame:
        """The search tree by jumps, made on first use."""
        if "jumps" not in self.counters:
            self.counters["jumps"] = tree_jumps(self.arcs, Store(self.spark, "jumps"))
        return self.counters["jumps"]

    def report(self) -> DataFrame:
        """(part, n_rows) of the index."""
        parts = [(n, d) for n, d in (("arcs", self.arcs), ("nodes", self.nodes), ("postings", self.postings), ("tops", self.tops))]
        out = None
        for name, df in parts:
            row = df.agg(F.count("*").alias("n_rows")).select(F.lit(name).alias("part"), "n_rows")
            out = row if out is None else out.unionAll(row)
        return out


def posting_histogram(postings: DataFrame) -> DataFrame:
    """(n_trips, n_arcs): how many arcs have so many postings."""
    per = postings.groupBy("arc_id").agg(F.count("*").alias("n_trips"))
    return per.groupBy("n_trips").agg(F.count("*").alias("n_arcs"))
