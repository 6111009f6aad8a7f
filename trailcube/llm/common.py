"""Shared plumbing of the corpus operators: tables, shared scratch folders, components, hot-key joins."""

from __future__ import annotations

import atexit
import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Keys that hold more than 1/HOT_SLOTS of all rows; there are fewer than HOT_SLOTS of them, whatever the input.
HOT_SLOTS = 4096
#: Rows in one Arrow batch; documents may be long, so batches are kept short.
ARROW_ROWS = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def arrow_rows(spark: SparkSession, rows: int = ARROW_ROWS) -> None:
    """Short Arrow batches for functions that see whole texts (a runtime setting), and the place of this package for
    Python workers that share the driver's disk; elsewhere the package is shipped with --py-files."""
    env, here = spark.sparkContext.environment, str(Path(__file__).resolve().parents[2])
    if here not in env.get("PYTHONPATH", "").split(":"):
        env["PYTHONPATH"] = ":".join(filter(None, [here, env.get("PYTHONPATH", "")]))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def give_back() -> None:
    """Return freed memory of this worker process to the system."""
    gc.collect()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(run: Callable[[Iterator], Iterator], forget: Callable[[], None] | None = None) -> Callable[[Iterator], Iterator]:
    """A function of batches that leaves its worker process small: workers are reused by later stages, whose memory
    must not come on top of what this one remembers. forget: drops what outlives the task."""

    def whole(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            if forget:
                forget()
            give_back()

    return whole


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or, in a local session without it, a temporary
    one. On a cluster a folder of the driver alone is refused."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        jdir = spark.sparkContext._jsc.sc().getCheckpointDir()
        if jdir.isDefined():
            return jdir.get()
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        import tempfile

        found = tempfile.mkdtemp(prefix="trailcube-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def _quietly_delete(spark: SparkSession, path: str) -> None:
    try:
        if spark.sparkContext._jsc is not None:
            delete_path(spark, path)
    except Exception:  # the session may be gone already when the interpreter ends
        pass


class Scratch:
    """Intermediate tables as Parquet under the shared folder; lineage is cut at each of them, and a lost executor
    costs at most the tasks that follow the last written table."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        atexit.register(_quietly_delete, spark, self.root)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def put(self, df: DataFrame, name: str, rebalance: bool = False) -> DataFrame:
        """Write and read back. rebalance: gather what many scan tasks make into few files of advisory size."""
        out = df.hint("rebalance") if rebalance else df
        out.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, name: str) -> None:
        delete_path(self.spark, self.path(name))


def free_shuffles(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of finished queries now. It does so once the driver's JVM has collected the objects
    that stand for them; in a long run these grow old, and the files of all queries stay on disk together."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def hot_split(counts: DataFrame, weight: str, total: int, slots: int = HOT_SLOTS) -> tuple[DataFrame, DataFrame]:
    """Split a table of (key, weight) with sum(weight) = total into its hot keys, of which there are fewer than
    ``slots`` (weight > total / slots), and the rest. The hot part may be broadcast: its bound does not grow."""
    bar = total / slots
    return counts.filter(F.col(weight) > bar), counts.filter(F.col(weight) <= bar)


def text_bytes(text: Column) -> Column:
    return F.octet_length(F.coalesce(text, F.lit("")))


def components(spark: SparkSession, edges: DataFrame, scratch: Scratch, name: str, max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected graph (a, b: long): rows (node, root), root the smallest node of the
    component. Alternating star contraction: every round hangs neighbours on local minima; a round is one written
    table, so the lineage never grows and nothing but a row count reaches the driver."""
    both = edges.select(F.col("a").cast("long"), F.col("b").cast("long")).filter("a <> b")
    now = scratch.put(both.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), f"{name}-0")
    last = None
    for k in range(1, max_rounds):
        # large star: for each node, neighbours above it go to the least neighbour (or itself)
        around = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = around.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = around.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        # small star: the node and its lower neighbours go to the least of them
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct(F.col("a").alias("a"), F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").filter("a <> b").distinct()
        after = scratch.put(small, f"{name}-{k}")
        size = after.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        scratch.drop(f"{name}-{k - 1}")
        now = after
        if size == last:
            break
        last = size
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def with_text(docs: DataFrame, change, forget: Callable[[], None] | None = None) -> DataFrame:
    """All columns of the documents, batch by batch: change(text column) gives (rows to keep or None, new text column
    or None). Only the text column is looked at; n_chars, where there is one, follows a new text. forget: see tidy."""
    import pyarrow as pa
    import pyarrow.compute as pc

    names = docs.columns
    at, chars = names.index("text"), names.index("n_chars") if "n_chars" in names else -1

    def run(batches):
        for batch in batches:
            keep, text = change(batch.column(at))
            cols = list(batch.columns)
            if text is not None:
                cols[at] = text
                if chars >= 0:
                    cols[chars] = pc.utf8_length(text).cast(cols[chars].type)
            out = pa.RecordBatch.from_arrays(cols, names=names)
            yield out.filter(pa.array(keep)) if keep is not None else out

    arrow_rows(docs.sparkSession)
    return docs.mapInArrow(tidy(run, forget), docs.schema)
