"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Batches of 100 windows: value is the sum of the seconds of all entries; per-window times are these over 100.
"""

from __future__ import annotations

import json
import os
import sys
import time


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("trailcube-bench")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus) if cpus.isdigit() else 16))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from trailcube.operators import baselines, measures, search
    from trailcube.plans.registry import built

    b = built(spark, sf_dir)
    seconds: dict[str, float] = {}
    rows: dict[str, int] = {}

    def clock(name: str, make) -> None:
        begin = time.perf_counter()
        out = make()
        rows[name] = out if isinstance(out, int) else out.count()
        seconds[name] = round(time.perf_counter() - begin, 3)
        print(name, seconds[name], rows[name], file=sys.stderr, flush=True)

    clock("build_hierarchy", lambda: b.h.arcs)
    clock("event_steps", lambda: b.steps)
    clock("compress", lambda: b.compressed)
    clock("build_index", lambda: b.ix.postings)
    sizes = {r: b.windows([r]) for r in range(1, 6)}
    search.window_query(b.ix, sizes[5]).count()  # compiles the plans once
    for r in range(1, 6):
        clock(f"flat_r{r}", lambda r=r: search.window_query(b.ix, sizes[r]))
    for r in (1, 5):
        clock(f"inverted_hierarchy_r{r}", lambda r=r: baselines.inverted_hierarchy(b.ix, sizes[r]))
        clock(f"scan_r{r}", lambda r=r: baselines.linear_scan(b.steps, b.net[0], b.net[1], sizes[r]))
    clock("tree_jumps", lambda: b.ix.jumps)
    clock("tree_r3", lambda: search.window_query(b.ix, sizes[3], strategy="tree", prune=search.FAITHFUL))
    for kind, interval, slots in (("interval", True, False), ("slots", False, True), ("both", True, True)):
        for r in (1, 3, 5):
            w = b.windows([r], interval, slots)
            clock(f"flat_{kind}_r{r}", lambda w=w: search.window_query(b.ix, w))
    w = b.windows([3], True)
    clock("flat_interval_exact_r3", lambda: search.window_query(b.ix, w, verify=b.steps))
    many = b.windows([5], n=2000)
    clock("flat_2000_windows_r5", lambda: search.window_query(b.ix, many))
    steps = {r: measures.step_times(b.ix, sizes[r]) for r in (1, 5)}
    placed = {1: measures.disk_or_memory(b.ix, sizes[1])}
    out = {
        "metric": "seconds of all entries (batches of 100 windows)", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1],
        "rows": rows, "ms_per_window": {k: round(1000 * v / (2000 if "2000" in k else 100), 2) for k, v in seconds.items() if "_r" in k},
        "ms_per_answer": {k: round(1000 * v / max(1, rows[k]), 4) for k, v in seconds.items() if k.startswith("flat_r")},
        "steps": {r: {k: round(v, 3) for k, v in x.items()} for r, x in steps.items()}, "collect_from": {r: {k: round(v, 3) for k, v in x.items()} for r, x in placed.items()},
        "compression_arcs": round(rows["event_steps"] / max(1, rows["compress"]), 4), "index_bytes": measures.bytes_of(b.ix, ""),
    }
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
