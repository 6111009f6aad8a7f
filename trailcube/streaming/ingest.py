"""Continuous ingestion: a feed of located events becomes legs, steps and index updates."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from trailcube.operators.compress import compress_trips
from trailcube.operators.index import TripIndex
from trailcube.operators.search import asked, exact_hits, slots_open, time_open
from trailcube.store import Store, ship_package

EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
LEGS = "trip_id long, ox long, oy long, hx long, hy long, a long, b long"


def event_stream(spark: SparkSession, path: str, watermark: str = "1 day", files: int = 1) -> DataFrame:
    """Parquet files of events as a stream with a watermark on ts."""
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files).parquet(path).withWatermark("ts", watermark)


def stops_of(events: DataFrame, w: int) -> DataFrame:
    """(trip_id, user_id, gx, gy, ts) of events, by the fixed stop rule of the lattice."""
    us = F.unix_micros("ts")
    trip = F.col("user_id") * 10 + F.floor((us - 1_704_067_200_000_000) / (7 * 86400 * 1_000_000))
    gx = F.col("user_id") * 7919 % (w - 9) + F.get_json_object("props", "$.k").cast("long") % 10
    gy = F.col("user_id") * 104729 % (w - 9) + F.floor(F.col("value") * 100 + 0.5).cast("long") % 10
    return events.select(trip.cast("long").alias("trip_id"), "user_id", gx.alias("gx"), gy.alias("gy"), "ts")


def legs_of(stops: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Legs between successive stops of a trip. The state of a trip is its last stop alone; events of one micro-batch
    are ordered, and a trip without events for ``gap`` beyond the watermark is forgotten."""
    wait_ms = int(float(gap.split()[0]) * {"hour": 3_600_000, "day": 86_400_000, "minute": 60_000}[gap.split()[1].rstrip("s")])

    def step(key: tuple, batches: Iterator, state: GroupState) -> Iterator:
        import pandas as pd

        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches)).sort_values("ts")
        last = state.get if state.exists else None
        out = []
        for r in rows.itertuples():
            at = int(r.ts.value // 1000)
            if last is not None and (last[0], last[1]) != (r.gx, r.gy):
                out.append((key[0], last[0], last[1], r.gx, r.gy, last[2], at))
            last = (int(r.gx), int(r.gy), at)
        state.update(last)
        state.setTimeoutTimestamp(max(last[2] // 1000, state.getCurrentWatermarkMs()) + wait_ms)
        yield pd.DataFrame(out, columns=[c.split()[0] for c in LEGS.split(", ")])

    return stops.groupBy("trip_id").applyInPandasWithState(step, LEGS, "gx long, gy long, at long", "append", GroupStateTimeout.EventTimeTimeout)


def leg_steps(legs: DataFrame, w: int) -> DataFrame:
    """(trip_id, pos, arc_id, t_in, t_out) of legs; pos is the entry time, which orders a trip across batches."""
    n = F.abs(F.col("hx") - F.col("ox")) + F.abs(F.col("hy") - F.col("oy"))
    rows = legs.withColumns({"n": n, "dx": F.col("hx") - F.col("ox"), "dy": F.col("hy") - F.col("oy")}).filter("n > 0")
    rows = rows.withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)))
    along = F.col("i") < F.abs("dx")
    x = F.when(along, F.col("ox") + F.signum("dx").cast("long") * F.col("i")).otherwise(F.col("hx"))
    y = F.when(along, F.col("oy")).otherwise(F.col("oy") + F.signum("dy").cast("long") * (F.col("i") - F.abs("dx")))
    way = F.when(along, F.when(F.col("dx") > 0, 0).otherwise(1)).otherwise(F.when(F.col("dy") > 0, 2).otherwise(3))
    at = lambda k: F.timestamp_micros(F.col("a") + F.expr(f"(b - a) * (i + {k}) div n"))
    return rows.select("trip_id", "i", "a", ((y * w + x) * 4 + way).cast("long").alias("arc_id"), at(0).alias("t_in"), at(1).alias("t_out"))


def numbered(steps: DataFrame) -> DataFrame:
    from pyspark.sql import Window

    by = Window.partitionBy("trip_id").orderBy("a", "i")
    return steps.select("trip_id", (F.row_number().over(by) - 1).cast("int").alias("pos"), "arc_id", "t_in", "t_out")


class Ingest:
    """Appends each micro-batch of legs to the index. The index remembers the batches it holds in its manifest, so a replayed
    batch changes nothing, also in a new process that loads the index. Legs that end before the watermark of an earlier
    batch are kept aside (``late``) for a batch job."""

    def __init__(self, index: TripIndex, w: int, late: str | None = None):
        self.index, self.w, self.late, self.newest = index, w, late, 0

    def __call__(self, legs: DataFrame, batch_id: int) -> None:
        if batch_id in self.index.batches:
            return
        now = legs
        if self.late:
            now, late = split_late(legs, self.newest)
            late.write.mode("overwrite").parquet(f"{self.late}/batch={batch_id}")
            self.newest = max(self.newest, legs.agg(F.max("a")).first()[0] or 0)
        steps = numbered(leg_steps(now, self.w))
        if steps.limit(1).count():
            self.index = self.index.insert(compress_trips(steps, self.index.hierarchy), batch_id)


def start_ingest(events: DataFrame, index: TripIndex, w: int, checkpoint: str, gap: str = "12 hours") -> tuple[StreamingQuery, Ingest]:
    ship_package(index.spark)
    sink = Ingest(index, w)
    query = legs_of(stops_of(events, w), gap).writeStream.foreachBatch(sink).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return query, sink


def flows(stops: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(window, gx, gy, n): stops of each place in tumbling or sliding windows of event time."""
    return stops.groupBy(F.window("ts", width, slide or width), "gx", "gy").agg(F.count("*").alias("n"))


def sessions(stops: DataFrame, gap: str = "12 hours") -> DataFrame:
    """(user_id, session_window, n): a user's events without a pause longer than the gap."""
    return stops.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def standing_queries(steps: DataFrame, index: TripIndex, windows: DataFrame) -> DataFrame:
    """(qid, trip_id, t_in): stream-static join of incoming base steps with standing windows."""
    q = asked(windows)
    hits = Store(index.spark, "standing").put(exact_hits(index.hierarchy.base_arcs(), index.hierarchy.nodes, q), "hits")
    met = steps.join(F.broadcast(hits) if hits.count() < 500_000 else hits, "arc_id").join(F.broadcast(q.select("qid", "qt0", "qt1", "qslots")), "qid")
    from trailcube.functions.temporal import slots_of

    return met.filter(time_open("t_in", "t_out") & slots_open(slots_of(F.col("t_in"), F.col("t_out")))).select("qid", "trip_id", "t_in")


def split_late(legs: DataFrame, watermark_us: int) -> tuple[DataFrame, DataFrame]:
    """(in time, late): rows beyond the last committed watermark go to a side table that a batch replays."""
    return legs.filter(F.col("b") >= watermark_us), legs.filter(F.col("b") < watermark_us)
