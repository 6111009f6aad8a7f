"""Embedding near-duplicates by E8 lattice hashing.

Unit vectors are projected by TABLES random orthonormal maps to BLOCKS times eight dimensions and scaled; each eight
are decoded to their nearest E8 lattice point, and the points of a table together are a cell. A vector also visits the
PROBES next cells of each table. Vectors of one label that meet in a cell are compared in double precision. A pair
that meets in several cells is counted in the first of them only, so counts need no list of pairs; components need one
edge from each member of a cell's linked group to its root.

Exact copies (equal label and components) collapse to one class with a size. Cells of more than CHUNK classes are cut
in chunks, and pairs of chunks are tasks of their own, so that no group is gathered in one task; their work is that of
the links to be counted. At the scaling used, a pair at cosine 0.98 meets with probability 0.89 in one table and is
missed by all six with probability 2e-6; closer pairs are missed less.

Cases. Null vectors, zero vectors, null, NaN or infinite components, null labels: linked with nothing. Vectors of
different lengths are never linked. Ties and repeated rows: rows with equal vec_id get equal results. Empty table:
empty result. Only vec_id, embedding and label are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import Scratch, arrow_rows, components, table, tidy
from trailcube.llm.lattice import near_cells
from trailcube.llm.textscan import U, mix

THRESHOLD = 0.98
TABLES, BLOCKS, PROBES, SCALE = 6, 2, 2, 0.8
CHUNK = 1024
SEED = 8


def usable(vector: Column) -> Column:
    sound = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return vector.isNotNull() & F.coalesce(sound, F.lit(False)) & F.exists(vector, lambda x: x != 0)


class LatticeHash:
    """The tables for one vector length."""

    def __init__(self, dim: int, tables: int = TABLES, blocks: int = BLOCKS, probes: int = PROBES, scale: float = SCALE):
        rng = np.random.default_rng([SEED, dim])
        wide = max(dim, 8 * blocks)
        self.maps = [np.linalg.qr(rng.normal(size=(wide, wide)))[0][:dim, : 8 * blocks] * np.sqrt(wide / 8) / scale for _ in range(tables)]
        self.blocks, self.probes = blocks, probes

    def cells(self, unit: np.ndarray, salt: np.ndarray) -> np.ndarray:
        """(rows, tables * (1 + probes)) cell hashes: of each table its own cell, then the probed ones; salt keeps
        labels apart."""
        out = []
        for t, m in enumerate(self.maps):
            y = unit @ m
            found = [near_cells(y[:, 8 * k : 8 * k + 8], self.probes + 1) for k in range(self.blocks)]
            hashes = [mix(mix((p.astype(np.uint64) * mix(np.arange(1, 9, dtype=np.uint64) + U(64 * k))).sum(axis=-1))) for k, (p, _) in enumerate(found)]
            base = sum(h[0] for h in hashes)
            other, cost = [], []
            for h, (_, d) in zip(hashes, found, strict=True):
                for j in range(1, self.probes + 1):
                    other.append(base - h[0] + h[j])
                    cost.append(d[j] - d[0])
            order = np.argsort(np.stack(cost), axis=0, kind="stable")[: self.probes]
            near = np.stack(other)[order, np.arange(len(unit))]
            out += [mix(c + mix(salt + U(t))) for c in (base, *near)]
        return np.stack(out, axis=1)


def hashed(classes: DataFrame) -> DataFrame:
    """(vid, size, unit, cells) as packed doubles and hashes; classes: (vid, size, label, vector: array<double>)."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables: dict[int, LatticeHash] = {}
        for batch in batches:
            vectors = batch.column(3)
            dims = np.diff(vectors.offsets.to_numpy())
            for dim in np.unique(dims).tolist():
                rows = np.flatnonzero(dims == dim)
                x = np.stack([vectors[k].values.to_numpy() for k in rows.tolist()])
                x = x / np.abs(x).max(axis=1, keepdims=True)
                x = x / np.sqrt(np.square(x).sum(axis=1, keepdims=True))
                salt = mix(batch.column(2).to_numpy()[rows].astype(np.int64).view(np.uint64) * U(2654435761) + U(dim))
                cells = tables.setdefault(dim, LatticeHash(dim)).cells(x, salt)
                take = pa.array(rows)
                cols = [batch.column(0).take(take), batch.column(1).take(take), pa.array([r.tobytes() for r in x], pa.binary()), pa.array([r.tobytes() for r in cells], pa.binary()), pa.array(list(np.unique(r).view(np.int64) for r in cells), pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays(cols, names=["vid", "size", "unit", "cells", "buckets"])

    return classes.mapInArrow(tidy(run), "vid long, size long, unit binary, cells binary, buckets array<long>")


def first_meeting(a: np.ndarray, b: np.ndarray, here: np.ndarray) -> np.ndarray:
    """Whether ``here`` is the first common cell of the rows a and b, in the order of a's and then b's cells."""
    out = np.zeros(len(a), bool)
    open_ = np.ones(len(a), bool)
    step = PROBES + 1
    for t in range(TABLES):
        least = np.full(len(a), np.iinfo(np.uint64).max, np.uint64)
        for i in range(step):
            for j in range(step):
                same = open_ & (a[:, t * step + i] == b[:, t * step + j])
                least[same] = np.minimum(least[same], a[same, t * step + i])
        met = open_ & (least != np.iinfo(np.uint64).max)
        out[met] = least[met] == here[met]
        open_ &= ~met
    return out


def links_in_cells(rows: DataFrame, threshold: float) -> DataFrame:
    """(vid, other, n): n > 0 counts links of vid (other null), n = 0 is an edge. rows: (bucket, i, j, chunk, vid, size,
    unit, cells), whole groups (bucket, i, j) together and in order."""
    import pyarrow as pa

    def compare(bucket: int, i: int, j: int, chunk: np.ndarray, vid: np.ndarray, size: np.ndarray, unit: np.ndarray, cells: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        left = np.flatnonzero(chunk == i)
        right = left if i == j else np.flatnonzero(chunk == j)
        a, b = np.nonzero(unit[left] @ unit[right].T >= threshold)
        if i == j:
            on = a < b
            a, b = a[on], b[on]
        a, b = left[a], right[b]
        keep = np.zeros(len(a), bool)
        for lo in range(0, len(a), 50_000):
            part = slice(lo, lo + 50_000)
            keep[part] = first_meeting(cells[a[part]], cells[b[part]], np.full(len(a[part]), np.int64(bucket)).view(np.uint64))
        return a[keep], b[keep]

    def forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Root of each of n members, by propagating minima."""
        root = np.arange(n)
        while True:
            new = root.copy()
            np.minimum.at(new, a, root[b])
            np.minimum.at(new, b, root[a])
            new = new[new]
            if (new == root).all():
                return root
            root = new

    def emit(held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        bucket, i, j, chunk, vid, size, unit, cells = held
        opens = np.ones(len(bucket), bool)
        opens[1:] = (bucket[1:] != bucket[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])
        cuts = [*np.flatnonzero(opens).tolist(), len(bucket)]
        who, other, n = [], [], []
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            if hi - lo < 2:
                continue
            a, b = compare(bucket[lo], i[lo], j[lo], chunk[lo:hi], vid[lo:hi], size[lo:hi], unit[lo:hi], cells[lo:hi])
            if not len(a):
                continue
            count = np.bincount(a, size[lo + b], minlength=hi - lo) + np.bincount(b, size[lo + a], minlength=hi - lo)
            root = forest(hi - lo, a, b)
            linked = np.flatnonzero(count)
            moved = linked[root[linked] != linked]
            who += [vid[lo + linked], vid[lo + moved]]
            other += [np.full(len(linked), -1), vid[lo + root[moved]]]
            n += [count[linked].astype(np.int64), np.zeros(len(moved), np.int64)]
        if who:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(who)), pa.array(np.concatenate(other)), pa.array(np.concatenate(n))], names=["vid", "other", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        width = 0
        for batch in batches:
            now = [batch.column(c).to_numpy() for c in range(6)]
            packed = [batch.column(c).to_pylist() for c in (6, 7)]
            # vectors of other lengths never share a cell (their salt differs); pad to the widest
            wide = max(width, max(map(len, packed[0])) // 8)
            unit = np.zeros((len(packed[0]), wide))
            for k, raw in enumerate(packed[0]):
                unit[k, : len(raw) // 8] = np.frombuffer(raw)
            if held is not None and wide > width:
                held[6] = np.pad(held[6], ((0, 0), (0, wide - width)))
            width = wide
            now += [unit, np.frombuffer(b"".join(packed[1]), np.uint64).reshape(len(unit), -1)]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
            last = (held[0] == held[0][-1]) & (held[1] == held[1][-1]) & (held[2] == held[2][-1])
            whole = len(last) - int(last.sum())
            yield from emit([x[:whole] for x in held])
            held = [x[whole:] for x in held]
        if held is not None:
            yield from emit(held)

    return rows.mapInArrow(tidy(run), "vid long, other long, n long")


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Rows (vec_id, n_links, component_id, kept) of vectors (vec_id, embedding, label)."""
    spark = vectors.sparkSession
    arrow_rows(spark, 2000)
    scratch = Scratch(spark, "lattice-dedup")
    rows = vectors.select("vec_id", "label", F.col("embedding").cast("array<double>").alias("vector"))
    good = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & F.coalesce(usable(F.col("vector")), F.lit(False))
    mark = [F.xxhash64("label", "vector").alias("m1"), F.xxhash64(F.lit(3), "label", "vector").alias("m2")]
    named = rows.filter(good).select("vec_id", "label", "vector", *mark)
    ids = scratch.put(named.select("vec_id", "m1", "m2"), "ids", rebalance=True)
    classes = named.groupBy("m1", "m2").agg(F.min("vec_id").alias("vid"), F.count("*").alias("size"), F.first("label").alias("label"), F.first("vector").alias("vector"))
    classes = scratch.put(classes, "classes")
    cells = scratch.put(hashed(classes.select("vid", "size", F.col("label").cast("long"), "vector")), "cells")
    met = cells.select(F.explode("buckets").alias("bucket"), "vid")
    busy = met.groupBy("bucket").agg(F.count("*").alias("m")).filter("m > 1").select("bucket", F.ceil(F.col("m") / CHUNK).alias("chunks"))
    dealt = met.join(busy, "bucket").select("bucket", "vid", "chunks", F.pmod(F.xxhash64("vid"), F.col("chunks")).alias("chunk"))
    dealt = dealt.select("bucket", "vid", "chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)).alias("k"))
    dealt = dealt.select("bucket", F.least("chunk", "k").alias("i"), F.greatest("chunk", "k").alias("j"), "chunk", "vid")
    full = dealt.join(cells.select("vid", "size", "unit", "cells"), "vid").select("bucket", "i", "j", "chunk", "vid", "size", "unit", "cells")
    found = scratch.put(links_in_cells(full.repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j"), threshold), "found", rebalance=True)
    counts = found.filter("n > 0").groupBy("vid").agg(F.sum("n").alias("n"))
    roots = components(spark, found.filter("n = 0").select(F.col("vid").alias("a"), F.col("other").alias("b")), scratch, "roots")
    told = classes.select("m1", "m2", "vid", "size").join(counts, "vid", "left").join(roots, F.col("vid") == F.col("node"), "left")
    told = told.select("m1", "m2", (F.coalesce("n", F.lit(0)) + F.col("size") - 1).alias("n_links"), F.coalesce("root", "vid").alias("component_id"))
    linked = ids.join(told, ["m1", "m2"]).select("vec_id", "n_links", "component_id")
    alone = rows.filter(~good).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionAll(alone).select("vec_id", "n_links", "component_id", F.col("vec_id").eqNullSafe(F.col("component_id")).alias("kept"))


def op1_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


#: Rows of op1 in SQL: all pairs of a label.
OP1_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, e, sqrt(list_inner_product(e, e)) AS size
  FROM (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE embedding IS NOT NULL AND label IS NOT NULL)
  WHERE len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0),
links AS (
  SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_inner_product(a.e, b.e) >= 0.98 * a.size * b.size),
reach(vec_id, root) AS (
  SELECT vec_id, vec_id FROM embeddings
  UNION
  SELECT y, root FROM reach JOIN links ON x = reach.vec_id)
SELECT e.vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, e.vec_id = component_id AS kept
FROM embeddings e LEFT JOIN (SELECT x AS vec_id, count(*) AS n FROM links GROUP BY x) USING (vec_id)
JOIN (SELECT vec_id, min(root) AS component_id FROM reach GROUP BY vec_id) USING (vec_id)
"""
