"""Contraction hierarchy of a network, with span boxes of arcs and cone boxes of nodes.

Contraction runs in tiers of spatial cells. Inside a cell, the nodes whose neighbours all lie in the cell are
contracted by one task (they are not adjacent to those of other cells, so cells run in parallel), until a share KEPT of
them is left: what would be contracted last in a cell is the important part of it, and to contract it beside a fixed border would
make that border dense. What is left of all cells, with the shortcuts made so far, is counted and goes to the next tier of
wider cells with other borders, until one cell holds it. A network of up to ``one_cell`` nodes is one cell from the start. A
driver round trip is needed for each tier only.

Short paths are stored with their arcs as points (``path_points``), so that a query decides most arcs without unpacking.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.schemas import ARCS
from trailcube.store import Store, ship_package

#: Levels of one tier stay below this.
TIER_LEVELS = 1 << 16
#: Networks up to so many nodes are one cell from the start.
ONE_CELL = 50_000
#: Nodes of a cell of the tiers of larger networks, and the share of its inner nodes that it leaves to the next tier.
CELL_NODES, KEPT = 10_000, 0.25
#: Nodes that the last cell of a larger network takes; it also takes what is left where wider cells stop helping.
LAST_NODES = 3000
#: Paths of up to so many base arcs are stored as points.
PATH_ARCS = 32
#: Bound of the arrays (children of shortcuts, ends of base arcs) that every task holds to unpack arcs, and their bytes an arc.
UNPACK_BYTES, CHILD_BYTES, END_BYTES = 64 << 20, 24, 40


@dataclass
class Hierarchy:
    """arcs (base arcs and shortcuts, each with its span box, lower and higher end), nodes (position, level, cone box)
    and the number of expansion rounds that reach base arcs from anywhere."""

    spark: SparkSession
    store: Store
    nodes: DataFrame
    arcs: DataFrame
    max_depth: int
    #: What tasks hold to unpack arcs, by kind.
    held: dict[str, object] = field(default_factory=dict)

    def base_arcs(self) -> DataFrame:
        return self.arcs.filter("left_arc is null")

    def merge_pairs(self) -> DataFrame:
        return self.arcs.filter("left_arc is not null").select("left_arc", "right_arc", "arc_id", "depth", "x0", "y0", "x1", "y1")


class _Cell:
    """The part of a network that one task contracts."""

    def __init__(self, order: str, witness: str, hops: int):
        self.order, self.witness, self.hops = order, witness, hops
        self.out: dict[int, dict[int, int]] = defaultdict(dict)  # src -> dst -> arc
        self.into: dict[int, dict[int, int]] = defaultdict(dict)
        self.cost: dict[int, int] = {}
        self.depth: dict[int, int] = {}
        self.span: dict[int, tuple[int, int, int, int]] = {}
        self.cone: dict[int, list[int]] = {}
        self.known: dict[int, dict[int, dict[int, bool]]] = {}  # node -> arc into it -> arc out of it -> needs a shortcut

    def add(self, arc: int, src: int, dst: int, cost: int, depth: int, span: tuple[int, int, int, int]) -> None:
        self.cost[arc], self.depth[arc], self.span[arc] = cost, depth, span
        held = self.out[src].get(dst)
        if held is None or cost < self.cost[held]:
            self.out[src][dst] = arc
            self.into[dst][src] = arc

    def _unmet(self, src: int, without: set[int], costs: dict[int, int]) -> set[int]:
        """Targets (with the cost they may have) that no path through what is left, past none of the nodes of the running
        batch, reaches as cheaply. A target is met as soon as a tentative path comes to it or to the start of an arc into
        it, so the search goes only as far as the dearest open target lies behind the cheapest arc into it."""
        out, into, cost, by_hops = self.out, self.into, self.cost, self.witness == "hops"
        last: dict[int, list[tuple[int, int]]] = {}  # node -> (target, cost that the node may have)
        far: dict[int, int] = {}
        for w, most in costs.items():
            far[w] = -1
            for x, arc in into[w].items():
                slack = most - cost[arc]
                if slack >= 0 and x not in without:
                    if by_hops:
                        slack = most
                        far[w] = most
                        break
                    last.setdefault(x, []).append((w, slack))
                    if slack > far[w]:
                        far[w] = slack
        dist, heap, open_ = {src: 0}, [(0, src, 0)], set(costs)
        for w, slack in last.get(src, ()):
            if slack >= 0:
                open_.discard(w)
        bound = max((far[w] for w in open_), default=-1)
        while heap and open_:
            d, v, hop = heapq.heappop(heap)
            if d > bound:
                break
            if d > dist[v] or (by_hops and hop >= self.hops):
                continue
            met = False
            for w, arc in out[v].items():
                nd = d + cost[arc]
                if nd <= bound and nd < dist.get(w, bound + 1) and w not in without:
                    dist[w] = nd
                    heapq.heappush(heap, (nd, w, hop + 1))
                    if w in open_ and nd <= costs[w]:
                        open_.discard(w)
                        met = True
                    if w in last:
                        for target, slack in last[w]:
                            if nd <= slack and target in open_:
                                open_.discard(target)
                                met = True
            if met:
                bound = max((far[w] for w in open_), default=-1)
        return open_

    def shortcuts(self, v: int, without: set[int]) -> list[tuple[int, int, int, int]]:
        """(left arc, right arc, src, dst) that keep the distances when v goes. Pairs that were found to need one still do:
        contraction makes nothing shorter."""
        made, cost, known = [], self.cost, self.known.get(v, {})
        exits = [(w, a) for w, a in self.out[v].items() if w not in without]
        for u, first in self.into[v].items():
            if u in without:
                continue
            pairs = [(w, second) for w, second in exits if w != u]
            if not pairs:
                continue
            base, had = cost[first], known.get(first, {})
            open_ = {w: base + cost[second] for w, second in pairs if not had.get(second)}
            unmet = self._unmet(u, without, open_) if open_ else ()
            made += [(first, second, u, w) for w, second in pairs if w in unmet or w not in open_]
        return made

    def priority(self, v: int) -> int:
        if self.order == "hash":
            return 0
        if self.order == "degree":
            return len(self.out[v]) + len(self.into[v])
        return self._needed(v) - len(self.out[v]) - len(self.into[v])

    def _needed(self, v: int) -> int:
        """About how many shortcuts v needs. Contraction keeps distances, so what was found for two arcs stays but for ties, and
        only pairs with a new arc are searched; the shortcuts themselves are always found anew."""
        before, now, n, cost = self.known.get(v, {}), {}, 0, self.cost
        exits = self.out[v].items()
        for u, first in self.into[v].items():
            had = before.get(first, {})
            fresh = {w: second for w, second in exits if second not in had and w != u}
            if fresh:
                base = cost[first]
                unmet = self._unmet(u, {v}, {w: base + cost[second] for w, second in fresh.items()})
                had = had | {second: w in unmet for w, second in fresh.items()}
            now[first] = had = {second: had[second] for w, second in exits if w != u}
            n += sum(had.values())
        self.known[v] = now
        return n

    def neighbours(self, v: int) -> set[int]:
        return set(self.out[v]) | set(self.into[v])

    def contract(self, allowed: set[int], first_id: int, kept: float = 0.0) -> tuple[dict[int, int], list[tuple]]:
        """(level of each contracted node, shortcuts as (arc, src, dst, cost, left, right, depth, span)); a share ``kept`` of
        the allowed nodes stays."""
        tie = lambda v: (v * 0x9E3779B97F4A7C15) & 0xFFFFFFFF
        prio = {v: (self.priority(v), tie(v), v) for v in allowed}
        level, made, now, stop = {}, [], 0, kept * len(prio)
        while len(prio) > stop:
            batch = [v for v, p in prio.items() if all(p < prio[u] for u in self.neighbours(v) if u in prio)]
            gone = set(batch)
            planned = [(v, self.shortcuts(v, gone)) for v in batch]
            touched: set[int] = set()
            for v, cuts in planned:
                level[v] = now
                box = self.cone[v]
                for u in self.neighbours(v):
                    c = self.cone[u]
                    self.cone[u] = [min(c[0], box[0]), min(c[1], box[1]), max(c[2], box[2]), max(c[3], box[3])]
                    touched.add(u)
                for left, right, u, w in cuts:
                    a, b = self.span[left], self.span[right]
                    span = (min(a[0], b[0]), min(a[1], b[1]), max(a[2], b[2]), max(a[3], b[3]))
                    arc, cost, depth = first_id + len(made), self.cost[left] + self.cost[right], max(self.depth[left], self.depth[right]) + 1
                    made.append((arc, u, w, cost, left, right, depth, *span))
                    self.add(arc, u, w, cost, depth, span)
                for u in self.neighbours(v):
                    self.out[u].pop(v, None)
                    self.into[u].pop(v, None)
                self.out.pop(v, None)
                self.into.pop(v, None)
                del prio[v]
                self.known.pop(v, None)
            for u in touched:
                if u in prio:
                    prio[u] = (self.priority(u), *prio[u][1:])
            now += 1
        return level, made


def _contract_tier(arcs: DataFrame, nodes: DataFrame, cell: F.Column, n_cells: int, tier: int, last: bool, order: str, witness: str, hops: int) -> DataFrame:
    """One tier: rows of kind 'node' (level, cone) and 'arc' (shortcuts). nodes: (node_id, x, y, box); arcs: the ones
    among what is left; n_cells: about how many cells there are."""
    placed = nodes.withColumn("cell", cell)
    ends = placed.select("node_id", "cell")
    named = arcs.join(ends.withColumnRenamed("node_id", "src").withColumnRenamed("cell", "c1"), "src").join(ends.withColumnRenamed("node_id", "dst").withColumnRenamed("cell", "c2"), "dst")
    border = named.filter("c1 <> c2").select(F.explode(F.array("src", "dst")).alias("node_id")).distinct().withColumn("at_border", F.lit(True))
    own = placed.join(border, "node_id", "left")
    none = F.lit(None)
    node_rows = own.select("cell", F.lit(True).alias("is_node"), F.col("node_id").alias("id"), (~F.coalesce("at_border", F.lit(False))).alias("inner"), none.cast("long").alias("src"), none.cast("long").alias("dst"), none.cast("long").alias("cost"), none.cast("int").alias("depth"), "x0", "y0", "x1", "y1")
    arc_rows = named.filter("c1 = c2").select(F.col("c1").alias("cell"), F.lit(False).alias("is_node"), F.col("arc_id").alias("id"), F.lit(False).alias("inner"), "src", "dst", "cost", "depth", "x0", "y0", "x1", "y1")

    def run(rows):
        import pandas as pd

        work, allowed = _Cell(order, witness, hops), set()
        number = int(rows["cell"].iloc[0])
        for r in rows[rows["is_node"]].itertuples():
            work.cone[r.id] = [r.x0, r.y0, r.x1, r.y1]
            if r.inner:
                allowed.add(r.id)
        for r in rows[~rows["is_node"]].sort_values("id").itertuples():
            work.add(r.id, int(r.src), int(r.dst), int(r.cost), int(r.depth), (r.x0, r.y0, r.x1, r.y1))
        level, made = work.contract(allowed, (tier + 1 << 56) + (number << 28), 0.0 if last else KEPT)
        out = [(True, v, level.get(v, -1), None, None, None, None, None, 0, *box) for v, box in work.cone.items()]
        out += [(False, arc, 0, u, w, cost, left, right, depth, *span) for arc, u, w, cost, left, right, depth, *span in made]
        names = ["is_node", "id", "level", "src", "dst", "cost", "left_arc", "right_arc", "depth", "x0", "y0", "x1", "y1"]
        # column by column: a frame made from rows would turn ids beside nulls into floats
        cols = dict(zip(names, zip(*out, strict=True), strict=True))
        return pd.DataFrame({c: pd.array(v, dtype="boolean" if c == "is_node" else "Int64") for c, v in cols.items()})

    schema = "is_node boolean, id long, level int, src long, dst long, cost long, left_arc long, right_arc long, depth int, x0 long, y0 long, x1 long, y1 long"
    # a stated number of partitions, so that the few small cells are not gathered in one task
    dealt = node_rows.unionAll(arc_rows).repartition(min(2000, 4 * n_cells), "cell")
    return dealt.groupBy("cell").applyInPandas(run, schema)


def build_hierarchy(spark: SparkSession, nodes: DataFrame, base_arcs: DataFrame, order: str = "edge_difference", witness: str = "exact", hops: int = 2, cells: list[int] | None = None, one_cell: int = ONE_CELL, store: Store | None = None) -> Hierarchy:
    """order: edge_difference, degree or hash. witness: exact, or hops (at most ``hops`` arcs; keeps more shortcuts).
    cells: side lengths of the cells of the tiers before the last one; chosen from the extent where it is None."""
    ship_package(spark)
    store = store or Store(spark, "hierarchy")
    a, b = (nodes.select(F.col("node_id").alias(k), F.col("x").alias(f"{k}x"), F.col("y").alias(f"{k}y")) for k in ("src", "dst"))
    spans = [F.least("srcx", "dstx").alias("x0"), F.least("srcy", "dsty").alias("y0"), F.greatest("srcx", "dstx").alias("x1"), F.greatest("srcy", "dsty").alias("y1")]
    null = F.lit(None).cast("long")
    left = store.put(base_arcs.join(a, "src").join(b, "dst").select("arc_id", "src", "dst", "cost", null.alias("left_arc"), null.alias("right_arc"), F.lit(0).alias("depth"), *spans), "arcs-base")
    todo = nodes.select("node_id", "x", "y", F.col("x").alias("x0"), F.col("y").alias("y0"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    n, lo, hi = nodes.agg(F.count("*"), F.least(F.min("x"), F.min("y")), F.greatest(F.max("x"), F.max("y"))).first()
    planned = None if cells is None else iter([*cells, None])
    all_arcs, done, tier, count, width, last = left, None, 0, n, (hi - lo + 1 if n else 1), False
    while not last:
        if planned is not None:
            side = next(planned)
        else:
            side = None if count <= one_cell else max(1, int(width / max(2.0, (count / CELL_NODES) ** 0.5)))
        last = side is None
        n_cells = 1 if last else min(int(width / side + 2) ** 2, count // 1000 + 1)
        off = 0 if last else int(side * (tier * 0.618 % 1))  # no border stays where one was
        cell = F.lit(0).cast("long") if last else (F.floor((F.col("x") + off) / side) * (1 << 13) + F.floor((F.col("y") + off) / side)).cast("long").bitwiseAND((1 << 27) - 1)
        told = store.put(_contract_tier(left, todo, cell, n_cells, tier, last, order, witness, hops), f"tier-{tier}")
        fresh = told.filter("not is_node").select(F.col("id").alias("arc_id"), "src", "dst", "cost", "left_arc", "right_arc", "depth", "x0", "y0", "x1", "y1")
        all_arcs = all_arcs.unionAll(fresh)
        ranked = told.filter("is_node and level >= 0").select(F.col("id").alias("node_id"), (F.col("level") + tier * TIER_LEVELS).alias("level"), "x0", "y0", "x1", "y1")
        done = ranked if done is None else done.unionAll(ranked)
        if not last:
            rest = told.filter("is_node and level < 0").select(F.col("id").alias("node_id"), "x0", "y0", "x1", "y1")
            todo = store.put(rest.join(nodes, "node_id").select("node_id", "x", "y", "x0", "y0", "x1", "y1"), f"todo-{tier}")
            keep = todo.select("node_id")
            left = all_arcs.join(keep.withColumnRenamed("node_id", "src"), "src", "left_semi").join(keep.withColumnRenamed("node_id", "dst"), "dst", "left_semi")
            left = store.put(left, f"left-{tier}")
            before, count = count, todo.count()
            # the next cells are wider as there are fewer nodes; where little was contracted the next one is the last
            one_cell = LAST_NODES if count < 0.7 * before else count
        tier += 1
    levels = store.put(done.join(nodes, "node_id").select("node_id", "level", "x", "y", "x0", "y0", "x1", "y1"), "nodes")
    rank = levels.select("node_id", "level", "x", "y")
    at = lambda key, n, p: rank.select(F.col("node_id").alias(key), F.col("level").alias(n), F.col("x").alias(f"{p}x"), F.col("y").alias(f"{p}y"))
    ends = all_arcs.join(at("src", "ls", "a"), "src").join(at("dst", "ld", "b"), "dst")
    up = F.col("ls") < F.col("ld")
    lower, upper = F.when(up, F.col("src")).otherwise(F.col("dst")), F.when(up, F.col("dst")).otherwise(F.col("src"))
    full = ends.withColumns({"lo_node": lower, "hi_node": upper})
    arcs = store.put(full.select(*(c.split()[0] for c in ARCS.split(", "))), "arcs")
    return Hierarchy(spark, store, levels, arcs, arcs.agg(F.max("depth")).first()[0] or 0)


def _held_arrays(h: Hierarchy, kind: str, rows: DataFrame, width: int):
    """The rows (arc_id first) as a broadcast dict of arrays in order of arc_id; None where they are beyond UNPACK_BYTES."""
    if kind not in h.held:
        ship_package(h.spark)
        h.held[kind] = None
        if rows.count() * width <= UNPACK_BYTES:
            table = rows.toArrow().sort_by("arc_id")
            h.held[kind] = h.spark.sparkContext.broadcast({c: table.column(c).to_numpy() for c in table.column_names})
    return h.held[kind]


def held_children(h: Hierarchy):
    return _held_arrays(h, "children", h.arcs.filter("left_arc is not null").select("arc_id", "left_arc", "right_arc"), CHILD_BYTES)


def _held_ends(h: Hierarchy):
    return _held_arrays(h, "ends", h.base_arcs().select("arc_id", "ax", "ay", "bx", "by"), END_BYTES)


def unpack(arcs, kids: dict, most: int | None = None):
    """(base arcs in path order, the place in ``arcs`` of each). Arcs of more than ``most`` base arcs are left out."""
    import numpy as np

    root, open_ = np.arange(len(arcs)), np.ones(len(arcs), bool)
    ids = kids["arc_id"]
    while len(ids) and open_.any():
        at = np.minimum(np.searchsorted(ids, arcs[open_]), len(ids) - 1)
        found = ids[at] == arcs[open_]
        at = at[found]
        open_[open_] = found
        count = open_ + 1
        first = (np.cumsum(count) - count)[open_]
        arcs, root, open_ = (np.repeat(x, count) for x in (arcs, root, open_))
        arcs[first], arcs[first + 1] = kids["left_arc"][at], kids["right_arc"][at]
        if most is not None and len(root):
            kept = np.bincount(root)[root] <= most
            arcs, root, open_ = arcs[kept], root[kept], open_[kept]
    return arcs, root


def path_points(h: Hierarchy, store: Store, most: int = PATH_ARCS) -> DataFrame:
    """(arc_id, xs, ys): the points of the path of every shortcut of up to ``most`` base arcs; unpacked inside tasks, or by
    joins where the network is too large for that."""
    kids, ends = held_children(h), _held_ends(h)
    return _points_by_depth(h, store, most) if kids is None or ends is None else _points_in_tasks(h, kids, ends, most)


def _points_in_tasks(h: Hierarchy, kids, ends, most: int) -> DataFrame:
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            ids = batch.column(0).to_numpy()
            parts, root = unpack(ids, kids.value, most)
            base = ends.value
            at = np.searchsorted(base["arc_id"], parts)
            count = np.bincount(root, minlength=len(ids))
            some = np.flatnonzero(count)
            cuts = np.concatenate(([0], np.cumsum(count[some] + 1)))
            start = np.ones(int(cuts[-1]), bool)
            start[cuts[1:] - 1] = False  # the last point of a path is the far end of its last arc
            cols = [pa.array(ids[some])]
            for a, b in (("ax", "bx"), ("ay", "by")):
                v = np.empty(len(start), np.int64)
                v[start] = base[a][at]
                v[~start] = base[b][at[np.cumsum(count[some]) - 1]]
                cols.append(pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(v)))
            yield pa.RecordBatch.from_arrays(cols, names=["arc_id", "xs", "ys"])

    return h.arcs.filter("left_arc is not null").select("arc_id").mapInArrow(run, "arc_id long, xs array<long>, ys array<long>")


def _points_by_depth(h: Hierarchy, store: Store, most: int) -> DataFrame:
    """One join of both children for each depth; a path is put together from those of its children, and where one of these is
    longer there is none."""
    base = h.base_arcs().select("arc_id", F.array("ax", "bx").alias("xs"), F.array("ay", "by").alias("ys"))
    known = store.put(base.withColumn("depth", F.lit(0)), "points", ["depth"])
    pairs = h.arcs.filter("left_arc is not null").select("arc_id", "left_arc", "right_arc", "depth")
    for depth in range(1, h.max_depth + 1):
        one = known.select(F.col("arc_id").alias("left_arc"), F.col("xs").alias("lx"), F.col("ys").alias("ly"))
        two = known.select(F.col("arc_id").alias("right_arc"), F.col("xs").alias("rx"), F.col("ys").alias("ry"))
        both = pairs.filter(F.col("depth") == depth).join(one, "left_arc").join(two, "right_arc").filter(F.size("lx") + F.size("rx") - 2 <= most)
        tail = lambda c: F.slice(c, 2, most)
        made = store.put(both.select("arc_id", F.concat("lx", tail("rx")).alias("xs"), F.concat("ly", tail("ry")).alias("ys")), f"points/depth={depth}")
        if not made.limit(1).count():
            break
        known = store.get("points")
    return known.filter("depth > 0").select("arc_id", "xs", "ys")


def top_nodes(h: Hierarchy) -> DataFrame:
    """Nodes without a higher neighbour."""
    return h.nodes.join(h.arcs.select(F.col("lo_node").alias("node_id")).distinct(), "node_id", "left_anti")


def top_tree(tops: DataFrame, fanout: int = 16) -> DataFrame:
    """Packed R-tree over the cones of the top nodes, sort-tile-recursive: (depth, parent, id, is_leaf, box). Roots have
    parent -1; the number of levels follows the logarithm of the number of tops."""
    from pyspark.sql import Window

    level = tops.select(F.col("node_id").alias("id"), F.lit(True).alias("is_leaf"), "x0", "y0", "x1", "y1")
    out, depth, n = None, 0, level.count()
    while True:
        if n <= fanout:
            rows = level.select(F.lit(depth).alias("depth"), F.lit(-1).cast("long").alias("parent"), "id", "is_leaf", "x0", "y0", "x1", "y1")
            return rows if out is None else out.unionAll(rows)
        groups = -(-n // fanout)
        strips = max(1, int(groups**0.5))
        packed = level.withColumn("strip", F.ntile(strips).over(Window.orderBy(F.col("x0") + F.col("x1"), "id")))
        packed = packed.withColumn("tile", F.ntile(-(-groups // strips)).over(Window.partitionBy("strip").orderBy(F.col("y0") + F.col("y1"), "id")))
        packed = packed.withColumn("parent", (F.col("strip") * 100_000 + F.col("tile") + F.lit(depth + 1) * 10_000_000_000).cast("long"))
        rows = packed.select(F.lit(depth).alias("depth"), "parent", "id", "is_leaf", "x0", "y0", "x1", "y1")
        out = rows if out is None else out.unionAll(rows)
        level = packed.groupBy(F.col("parent").alias("id")).agg(F.min("x0").alias("x0"), F.min("y0").alias("y0"), F.max("x1").alias("x1"), F.max("y1").alias("y1")).withColumn("is_leaf", F.lit(False)).select("id", "is_leaf", "x0", "y0", "x1", "y1")
        depth, n = depth + 1, groups


def expand(rows: DataFrame, h: Hierarchy, arc: str = "arc_id") -> DataFrame:
    """Rows with each arc replaced by its base arcs, in path order: column ``part`` (array of 0/1 turns) orders them. A round
    is one written table, so no plan grows with the depth."""
    kids = h.arcs.filter("left_arc is not null").select(F.col("arc_id").alias("k_arc"), "left_arc", "right_arc")
    store, k = Store(h.spark, "expand"), 0
    own = [c for c in rows.columns if c != arc]
    now, done = rows.withColumn("part", F.array().cast("array<int>")), None
    while True:
        met = store.put(now.join(kids, F.col(arc) == F.col("k_arc"), "left"), f"round-{k}")
        base = met.filter("k_arc is null").select(*own, arc, "part")
        done = base if done is None else done.unionAll(base)
        left = met.filter("k_arc is not null")
        if not left.limit(1).count():
            return done.select(*rows.columns, "part")
        pieces = F.explode(F.array(F.struct(F.col("left_arc").alias("a"), F.lit(0).alias("s")), F.struct(F.col("right_arc").alias("a"), F.lit(1).alias("s"))))
        now = left.select(*own, "part", pieces.alias("p")).select(*own, F.col("p.a").alias(arc), F.concat("part", F.array("p.s")).alias("part"))
        k += 1


def lemma_violations(h: Hierarchy) -> DataFrame:
    """Arcs whose span box leaves the cone box of their higher end, and arcs inside one level: (fault, n)."""
    high = h.nodes.select(F.col("node_id").alias("hi_node"), F.col("level").alias("hl"), *(F.col(c).alias(f"c{c}") for c in ("x0", "y0", "x1", "y1")))
    low = h.nodes.select(F.col("node_id").alias("lo_node"), F.col("level").alias("ll"))
    both = h.arcs.join(high, "hi_node").join(low, "lo_node")
    leaves = both.filter("x0 < cx0 or y0 < cy0 or x1 > cx1 or y1 > cy1").agg(F.count("*").alias("n")).select(F.lit("span").alias("fault"), "n")
    flat = both.filter("hl = ll").agg(F.count("*").alias("n")).select(F.lit("level").alias("fault"), "n")
    return leaves.unionAll(flat)


