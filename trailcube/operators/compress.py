"""Rewriting of trips over shortcuts, and back.

Two neighbouring steps whose arcs a shortcut replaces become one step on the shortcut, until none are left. Mergeable
pairs never overlap (the middle arc would have to be below and above its neighbour), so any order gives one result.
``stack`` runs over whole trips inside a task with the merge map in memory as sorted arrays, which is allowed up to MAP_BYTES;
``rounds`` is one equi-join a round and has no such bound. ``auto`` chooses by the checked size of the map.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trailcube.operators.hierarchy import Hierarchy, expand, held_children, unpack
from trailcube.schemas import STEPS
from trailcube.store import Store, ship_package

#: Bound of a merge map that the driver and every task hold in memory, and what an entry takes there in arrays.
MAP_BYTES, ENTRY_BYTES = 128 << 20, 24
#: Steps that a task merges at once, at least; trips are never cut.
TASK_STEPS = 50_000


def allowed_pairs(h: Hierarchy, depth_cap: int | None = None, span_cap: int | None = None, region: tuple[int, int, int, int] | None = None) -> DataFrame:
    """Merge pairs under caps: shortcuts deeper than depth_cap or wider than span_cap stay out (everywhere, or where
    their span meets the region). Children are never deeper or wider, so the result stays unique."""
    pairs, over = h.merge_pairs(), F.lit(False)
    if depth_cap is not None:
        over = over | (F.col("depth") > depth_cap)
    if span_cap is not None:
        over = over | (F.greatest(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")) > span_cap)
    if region is not None:
        x0, y0, x1, y1 = region
        over = over & (F.col("x0") <= x1) & (F.col("x1") >= x0) & (F.col("y0") <= y1) & (F.col("y1") >= y0)
    return pairs.filter(~over).select("left_arc", "right_arc", "arc_id")


def compress_trips(steps: DataFrame, h: Hierarchy, mode: str = "auto", piece: bool = False, **caps) -> DataFrame:
    """Steps over base arcs and shortcuts; of a merged run the first entry and the last exit time stay. piece: never
    merge across the piece numbers of the steps (column ``piece``)."""
    if mode not in ("none", "auto", "stack", "rounds"):
        raise ValueError(f"unknown mode {mode!r}")
    if mode == "none":
        return steps.select("trip_id", "pos", "arc_id", "t_in", "t_out")
    pairs = allowed_pairs(h, **caps)
    if mode == "auto":
        mode = "stack" if pairs.count() * ENTRY_BYTES <= MAP_BYTES else "rounds"
    if mode == "rounds":
        return _rounds(steps, pairs, h, piece)
    return _stack(steps, pairs, h, piece, f"pairs {sorted(caps.items())}")


def _merge_map(h: Hierarchy, pairs: DataFrame, key: str):
    """The merge pairs as a broadcast dict of arrays in order of left and right arc; made once for the same caps."""
    if key not in h.held:
        import numpy as np

        ship_package(h.spark)
        table = pairs.toArrow()  # at most MAP_BYTES
        cols = {c: table.column(c).to_numpy() for c in table.column_names}
        del table
        order = np.lexsort((cols["right_arc"], cols["left_arc"]))
        for c in list(cols):
            cols[c] = cols[c][order]
        h.held[key] = h.spark.sparkContext.broadcast(cols)
    return h.held[key]


def find_pairs(table: dict, left, right):
    """(which of the pairs the map has, their whole arcs)."""
    import numpy as np

    lefts, rights = table["left_arc"], table["right_arc"]
    at, open_ = np.searchsorted(lefts, left), np.arange(len(left))
    found = np.zeros(len(left), bool)
    while len(open_) and len(lefts):
        p = at[open_]
        here = np.minimum(p, len(lefts) - 1)
        more = (p < len(lefts)) & (lefts[here] == left[open_]) & (rights[here] <= right[open_])
        hit = more & (rights[here] == right[open_])
        found[open_[hit]] = True
        open_ = open_[more & ~hit]  # the next arc behind the same left one
        at[open_] += 1
    return found, table["arc_id"][at[found]]


def merge_steps(table: dict, trips, parts, arcs):
    """(arcs, first, last): what is left of the steps of whole trips, and the places of the first and the last step of each. A round
    merges all pairs of the map and looks again only where an arc is new."""
    import numpy as np

    first = last = np.arange(len(arcs))
    fresh = np.ones(len(arcs), bool)
    joint = (trips[1:] == trips[:-1]) & (parts[1:] == parts[:-1]) if len(arcs) else fresh
    while True:
        at = np.flatnonzero(joint & (fresh[1:] | fresh[:-1]))
        found, whole = find_pairs(table, arcs[at], arcs[at + 1])
        at = at[found]
        if not len(at):
            return arcs, first, last
        kept, fresh = np.ones(len(arcs), bool), np.zeros(len(arcs), bool)
        kept[at + 1], fresh[at] = False, True
        arcs, last = arcs.copy(), last.copy()
        arcs[at], last[at] = whole, last[at + 1]
        # a step is joint to the next one left as its last step was
        joint = np.append(joint, False)
        joint[at] = joint[at + 1]
        arcs, first, last, fresh, joint = arcs[kept], first[kept], last[kept], fresh[kept], joint[kept][:-1]


def _stack(steps: DataFrame, pairs: DataFrame, h: Hierarchy, piece: bool, key: str) -> DataFrame:
    import pyarrow as pa

    held = _merge_map(h, pairs, key)
    names = [c.split()[0] for c in STEPS.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        waiting, rows, least = [], 0, TASK_STEPS
        for batch in batches:
            waiting.append(batch)
            rows += len(batch)
            if rows < least:
                continue
            table = pa.Table.from_batches(waiting).combine_chunks()
            trips = table.column(0).to_numpy()
            cut = int(np.searchsorted(trips, trips[-1]))  # the last trip may go on
            if cut:
                yield merged(table.slice(0, cut))
            waiting, rows = table.slice(cut).to_batches(), len(table) - cut
            least = max(TASK_STEPS, 2 * rows)
        if rows:
            yield merged(pa.Table.from_batches(waiting).combine_chunks())

    def merged(table: pa.Table) -> pa.RecordBatch:
        import numpy as np

        trips, arcs = table.column(0).to_numpy(), table.column(2).to_numpy()
        parts = table.column(5).to_numpy() if piece else np.zeros(len(trips), np.int8)
        arcs, first, last = merge_steps(held.value, trips, parts, arcs)
        trips = trips[first]
        opens = np.concatenate(([True], trips[1:] != trips[:-1]))
        pos = np.arange(len(trips)) - np.flatnonzero(opens)[np.cumsum(opens) - 1]
        ends = [table.column(3).combine_chunks().take(pa.array(first)), table.column(4).combine_chunks().take(pa.array(last))]
        ends = [e.combine_chunks() if isinstance(e, pa.ChunkedArray) else e for e in ends]
        return pa.RecordBatch.from_arrays([pa.array(trips), pa.array(pos.astype(np.int32)), pa.array(arcs), *ends], names=names)

    dealt = steps.select(*names, *(["piece"] if piece else [])).repartition("trip_id").sortWithinPartitions("trip_id", "pos")
    return dealt.mapInArrow(run, STEPS)


def _rounds(steps: DataFrame, pairs: DataFrame, h: Hierarchy, piece: bool) -> DataFrame:
    store = Store(steps.sparkSession, "rounds")
    own = ["piece"] if piece else []
    by = Window.partitionBy("trip_id", *own).orderBy("pos")
    now = store.put(steps.select("trip_id", "pos", "arc_id", "t_in", "t_out", *own), "round-0")
    size = now.count()
    merge = pairs.select("left_arc", "right_arc", F.col("arc_id").alias("whole"))
    for k in range(1, h.max_depth + 2):
        ahead = now.withColumns({"next": F.lead("arc_id").over(by), "t_end": F.lead("t_out").over(by)})
        met = ahead.join(merge, (F.col("arc_id") == F.col("left_arc")) & (F.col("next") == F.col("right_arc")), "left")
        gone = F.lag(F.col("whole").isNotNull()).over(by)
        kept = met.withColumn("gone", F.coalesce(gone, F.lit(False))).filter("not gone")
        merged = kept.select("trip_id", "pos", F.coalesce("whole", "arc_id").alias("arc_id"), "t_in", F.when(F.col("whole").isNotNull(), F.col("t_end")).otherwise(F.col("t_out")).alias("t_out"), *own)
        now = store.put(merged, f"round-{k}")
        store.drop(f"round-{k - 1}")
        after = now.count()
        if after == size:
            break
        size = after
    return now.select("trip_id", (F.row_number().over(Window.partitionBy("trip_id").orderBy("pos")) - 1).alias("pos"), "arc_id", "t_in", "t_out")


def expand_trips(steps: DataFrame, h: Hierarchy) -> DataFrame:
    """The base arcs of compressed trips, in order: (trip_id, pos, arc_id). Times inside a shortcut are not kept. Shortcuts are
    unpacked inside tasks where their children fit there, else by rounds of joins."""
    kids = held_children(h)
    if kids is not None:
        return _expand_in_tasks(steps, kids)
    base = expand(steps.select("trip_id", "pos", "arc_id"), h)
    by = Window.partitionBy("trip_id").orderBy("pos", "part")
    return base.select("trip_id", (F.row_number().over(by) - 1).alias("pos"), "arc_id")


def _expand_in_tasks(steps: DataFrame, kids) -> DataFrame:
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        last, behind = None, 0  # the trip that the batch before ended with, and how many arcs of it came
        for batch in batches:
            if not len(batch):
                continue
            arcs, root = unpack(batch.column(1).to_numpy(), kids.value)
            trips = batch.column(0).to_numpy()[root]
            opens = np.concatenate(([True], trips[1:] != trips[:-1]))
            first = np.flatnonzero(opens)
            pos = np.arange(len(trips)) - first[np.cumsum(opens) - 1]
            if last == trips[0]:
                pos[: first[1] if len(first) > 1 else len(pos)] += behind
            last, behind = trips[-1], int(pos[-1]) + 1
            yield pa.RecordBatch.from_arrays([pa.array(trips), pa.array(pos.astype(np.int32)), pa.array(arcs)], names=["trip_id", "pos", "arc_id"])

    dealt = steps.select("trip_id", "arc_id", "pos").repartition("trip_id").sortWithinPartitions("trip_id", "pos")
    return dealt.select("trip_id", "arc_id").mapInArrow(run, "trip_id long, pos int, arc_id long")
