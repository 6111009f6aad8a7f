"""Line dedup over levelled sorted runs of line hashes (native: DataFrame functions only).

A run is a table of (h1, h2, n_docs), bucketed and sorted by hash: for every line key of one batch, the number of documents of
the batch that hold it. All runs have the same buckets, so they are merged and joined bucket by bucket without a shuffle.
Two runs of one level are merged into one run of the next level as soon as they exist, so n batches leave
O(log n) runs. Keys that reach min_docs in a merge are settled: they move to runs of their own. A new batch is held
against the settled runs by a merge anti-join: what these know needs no more counting, the rest is added as the batch's
own run. ``admit`` does the same against all runs and gives the lines that no earlier batch had.

Cases. Null or empty text: one empty line, which has no key, is never counted and never dropped. A line of white
space only: likewise. Every row is a document of its own, also where rows repeat a doc_id or are equal. A key that a third of
all documents hold: counts are combined before the shuffle; such keys are fewer than ``HOT_SLOTS`` by counting, so they are
matched by broadcast and the rest by the merge join. An empty table gives an empty result. Other columns of the input,
whatever their names, pass through untouched.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import Scratch, delete_path, hot_split, table

STRIP = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
MIN_DOCS, N_BATCHES, FANOUT = 10, 3, 2
RUN = "h1 long, h2 long, n_docs long"


def split_lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    """The stripped line with A-Z in lower case. Where all of it is ASCII, that is the plain lower case, which is faster."""
    bare = F.trim(line, F.lit(STRIP))
    return F.when(F.octet_length(bare) == F.length(bare), F.lower(bare)).otherwise(F.translate(bare, UPPER, LOWER))


def hashes(key: Column) -> list[Column]:
    """The 128 hash bits of a key."""
    return [F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(7), key).alias("h2")]


def batch_of(n_batches: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(1), "doc_id"), F.lit(n_batches)).cast("int").alias("batch")


def document_keys(docs: DataFrame, n_batches: int = 1) -> DataFrame:
    """(batch, h1, h2): the keys of every row, each once a row."""
    keys = F.array_distinct(F.filter(F.transform(split_lines(F.col("text")), line_key), lambda k: F.length(k) >= 1))
    return docs.select(batch_of(n_batches), F.explode(keys).alias("key")).select("batch", *hashes(F.col("key")))


def keyed_lines(docs: DataFrame) -> DataFrame:
    """One row for each line that has a key: (doc_id, mark, pos, h1, h2). mark is a hash of the whole text, so (doc_id, mark)
    tells rows of one doc_id with different texts apart."""
    lines = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("mark"), F.posexplode(split_lines(F.col("text"))).alias("pos", "line"))
    keyed = lines.select("doc_id", "mark", "pos", line_key(F.col("line")).alias("key")).filter(F.length("key") >= 1)
    return keyed.select("doc_id", "mark", "pos", *hashes(F.col("key")))


class LineRuns:
    """The levelled runs. State is a list of (level, table) in the driver; rows are in the shared folder only."""

    def __init__(self, spark: SparkSession, scratch: Scratch, min_docs: int = MIN_DOCS):
        self.spark, self.scratch, self.min_docs = spark, scratch, min_docs
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.runs: list[tuple[int, str]] = []
        self.settled: list[str] = []
        self.paths: dict[str, str] = {}
        self._name, self._made = f"line_run_{uuid.uuid4().hex}", 0

    def _write(self, counts: DataFrame, where: str) -> str:
        name = f"{self._name}_{self._made}"
        self._made += 1
        rows = counts.select("h1", "h2", F.col("n_docs").cast("long").alias("n_docs"))
        self.paths[name] = self.scratch.path(f"{where}-{name}")
        rows.write.mode("overwrite").bucketBy(self.buckets, "h1", "h2").sortBy("h1", "h2").option("path", self.paths[name]).saveAsTable(name)
        return name

    def _drop(self, names: list[str]) -> None:
        for name in names:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
            delete_path(self.spark, self.paths[name])

    def _pair(self, one: str, other: str) -> DataFrame:
        """Two runs as one; they share their buckets, so nothing is shuffled."""
        a, b = (self.spark.table(name).withColumnRenamed("n_docs", n) for name, n in ((one, "n"), (other, "m")))
        both = a.join(b.hint("merge"), ["h1", "h2"], "full")
        return both.select("h1", "h2", (F.coalesce("n", F.lit(0)) + F.coalesce("m", F.lit(0))).alias("n_docs"))

    def _without(self, rows: DataFrame, names: list[str]) -> DataFrame:
        """The rows whose key no run has: one merge anti-join a run, for all of which the rows are dealt to buckets once."""
        for name in names:
            rows = rows.join(self.spark.table(name).select("h1", "h2").hint("merge"), ["h1", "h2"], "left_anti")
        return rows

    def add(self, counts: DataFrame) -> None:
        """Add one batch (h1, h2, n_docs; keys once) but for its settled keys, then compact levels that are full."""
        self.runs.append((0, self._write(self._without(counts, self.settled), "l0")))
        level = 0
        while len(full := [name for at, name in self.runs if at == level]) == FANOUT:
            merged = self._pair(*full)
            self.settled.append(self._write(merged.filter(F.col("n_docs") >= self.min_docs), "settled"))
            rest = self._write(merged.filter(F.col("n_docs") < self.min_docs), f"l{level + 1}")
            self.runs = [*(r for r in self.runs if r[1] not in full), (level + 1, rest)]
            self._drop(full)
            level += 1

    def common(self) -> DataFrame:
        """(h1, h2, n_docs): the keys of min_docs documents or more. Where a key was settled, n_docs is the count by then. Runs of
        all levels are counted together, in one grouping of their files."""
        out = self.spark.createDataFrame([], RUN)
        for name in [*(name for _, name in self.runs), *self.settled]:
            out = out.unionAll(self.spark.read.schema(RUN).parquet(self.paths[name]))
        return out.groupBy("h1", "h2").agg(F.sum("n_docs").alias("n_docs")).filter(F.col("n_docs") >= self.min_docs)

    def admit(self, keys: DataFrame) -> DataFrame:
        """The keys (h1, h2) of the batch that no earlier batch had; the batch's own run is added. keys: once a row."""
        counts = self.scratch.put(keys.groupBy("h1", "h2").agg(F.count("*").alias("n_docs")), f"batch-{self._made}")
        fresh = self._without(counts, [*(name for _, name in self.runs), *self.settled]).select("h1", "h2")
        fresh = self.scratch.put(fresh, f"admitted-{self._made}")
        self.add(counts)
        return fresh

    def close(self) -> None:
        self._drop([*(name for _, name in self.runs), *self.settled])
        self.runs, self.settled = [], []


def common_positions(spark: SparkSession, docs: DataFrame, scratch: Scratch, min_docs: int, n_batches: int) -> DataFrame:
    """(doc_id, mark, drops): positions of the lines whose key at least min_docs documents hold."""
    batches = scratch.put(document_keys(docs, n_batches).groupBy("batch", "h1", "h2").agg(F.count("*").alias("n_docs")), "batches")
    runs = LineRuns(spark, scratch, min_docs)
    for b in range(n_batches):
        runs.add(batches.filter(F.col("batch") == b).select("h1", "h2", "n_docs"))
    common = scratch.put(runs.common(), "common")
    runs.close()
    total = common.agg(F.sum("n_docs")).first()[0] or 0
    hot, rest = hot_split(common, "n_docs", total)
    # lines of hot keys are known by the broadcast and go through the merge join under keys of their own, so each line is
    # keyed once and no key gathers in one task
    told = keyed_lines(docs).join(F.broadcast(hot.select("h1", "h2", F.lit(True).alias("is_hot"))), ["h1", "h2"], "left")
    told = told.withColumn("h1", F.when(F.col("is_hot"), F.xxhash64("doc_id", "mark", "pos")).otherwise(F.col("h1")))
    told = told.join(rest.select("h1", "h2", F.lit(True).alias("is_common")).hint("merge"), ["h1", "h2"], "left").filter("is_hot or is_common")
    return scratch.put(told.groupBy("doc_id", "mark").agg(F.collect_set("pos").alias("drops")), "drops")


def stripped(docs: DataFrame, min_docs: int = MIN_DOCS, n_batches: int = N_BATCHES) -> DataFrame:
    """(row, text, n_lines, n_dropped): the whole row of each document, and its text without the lines that min_docs documents
    or more hold (null texts stay null)."""
    spark = docs.sparkSession
    drops = common_positions(spark, docs.select("doc_id", "text"), Scratch(spark, "line-dedup"), min_docs, n_batches)
    drops = drops.select(F.col("doc_id").alias("id"), F.col("mark").alias("of"), "drops")
    rows = docs.select(F.struct(*(quoted(c) for c in docs.columns)).alias("row"), F.col("doc_id"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("mark"))
    found = rows.join(drops, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("mark") == F.col("of")), "left")
    found = found.select("row", split_lines(F.col("row.text")).alias("lines"), "drops")
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "drops"), lambda p: F.element_at("lines", p + 1))
    text = F.when(F.col("drops").isNull(), F.col("row.text")).otherwise(F.array_join(kept, "\n"))
    return found.select("row", text.alias("text"), F.size("lines").cast("long").alias("n_lines"), F.coalesce(F.size("drops"), F.lit(0)).cast("long").alias("n_dropped"))


def quoted(name: str) -> Column:
    return F.col("`" + name.replace("`", "``") + "`")


def strip_common(docs: DataFrame, min_docs: int = MIN_DOCS, n_batches: int = N_BATCHES) -> DataFrame:
    """The documents with all their columns, text without the lines that min_docs documents or more hold."""
    out = stripped(docs, min_docs, n_batches)
    return out.select(*(F.col("text").alias("text") if c == "text" else F.col("row").getField(c).alias(c) for c in docs.columns))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = stripped(table(spark, sf_dir, "documents").select("doc_id", "text"))
    kept = F.sha2(F.encode(F.coalesce("text", F.lit("")), "UTF-8"), 256)
    return out.select(F.col("row.doc_id").alias("doc_id"), "n_lines", "n_dropped", kept.alias("kept_sha256"))


#: Line-dedup rows in SQL: the same rule by plain counting.
OP6_SQL = r"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS pos
  FROM documents),
keyed AS (
  SELECT doc_id, pos, line,
         translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM lines),
common AS (
  SELECT k FROM (SELECT DISTINCT doc_id, k FROM keyed WHERE length(k) >= 1) GROUP BY k HAVING count(*) >= 10),
marked AS (
  SELECT doc_id, pos, line, (k IN (SELECT k FROM common)) AS gone FROM keyed)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (WHERE gone))::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
