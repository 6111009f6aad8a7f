"""Approximate nearest neighbours by additive quantisation.

A vector is coded as a sum of one full-dimensional codeword from each of M codebooks. Codebooks start as residual
k-means and are refitted jointly by least squares on a bounded sample; encoding is a beam search over the codebooks on
the residual. The index holds, for every row, its codes and the norm of its reconstruction. A query builds one table of
inner products with all codewords; a row's score is the sum of M table entries over its norm (an estimate of the
cosine). The best CANDIDATES rows of each query are then ranked exactly, in double precision.

Queries are packed in blocks and index rows in chunks; a task holds one block against one group of chunks, so memory
is bounded on either side, and every query meets every row. Each vector is coded once.

Cases. Null or zero vectors, null, NaN or infinite components: neither queries nor candidates. Ties: the smaller
vec_id. Fewer candidates than asked for: all of them. Vectors of another length than the most common one (ties: the
larger) cannot be compared and take no part. A query row never finds rows of its own vec_id. Empty table: empty
result. Only vec_id and embedding are read.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trailcube.llm.common import Scratch, arrow_rows, table, tidy
from trailcube.llm.embedding_dedup import usable

BOOKS, WORDS, BEAM = 16, 256, 4
#: Rows that the codebooks are fitted on.
SAMPLE = 20_000
#: Rows ranked exactly for each query, rows of a packed chunk, queries of a block, index rows of one task.
CANDIDATES, CHUNK, BLOCK, TASK_ROWS = 512, 4096, 256, 500_000


@dataclass
class Codebooks:
    words: np.ndarray  # (books, words, dim), float32

    def encode(self, x: np.ndarray, beam: int = BEAM) -> np.ndarray:
        """(rows, books) codes by beam search on residuals."""
        books, k, _ = self.words.shape
        rest = x[:, None, :].astype(np.float32)  # (rows, beams, dim)
        codes = np.zeros((len(x), 1, 0), np.uint8)
        for m in range(books):
            c = self.words[m]
            cost = np.square(rest).sum(-1)[..., None] - 2 * rest @ c.T + np.square(c).sum(-1)
            flat = cost.reshape(len(x), -1)
            keep = min(beam, flat.shape[1])
            best = np.argpartition(flat, keep - 1, axis=1)[:, :keep]
            src, word = best // k, best % k
            rows = np.arange(len(x))[:, None]
            rest = rest[rows, src] - c[word]
            codes = np.concatenate((codes[rows, src], word[..., None].astype(np.uint8)), axis=-1)
        last = np.square(rest).sum(-1).argmin(axis=1)
        return codes[np.arange(len(x)), last]

    def decode(self, codes: np.ndarray) -> np.ndarray:
        return sum(self.words[m][codes[:, m]] for m in range(len(self.words)))

    def tables(self, q: np.ndarray) -> np.ndarray:
        """(queries, books * words) inner products."""
        return q.astype(np.float32) @ self.words.reshape(-1, self.words.shape[-1]).T


def _kmeans(x: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 8) -> np.ndarray:
    centre = x[rng.choice(len(x), k, replace=len(x) < k)].copy()
    for _ in range(rounds):
        near = (np.square(centre).sum(1) - 2 * x @ centre.T).argmin(1)
        count = np.bincount(near, minlength=k)
        order = np.argsort(near, kind="stable")
        at = np.flatnonzero(count)
        centre[at] = np.add.reduceat(x[order], (np.cumsum(count) - count)[at], axis=0) / count[at, None]
        empty = np.flatnonzero(count == 0)
        centre[empty] = x[rng.integers(len(x), size=len(empty))]
    return centre


def fit(sample: np.ndarray, books: int = BOOKS, words: int = WORDS, rounds: int = 1) -> Codebooks:
    rng = np.random.default_rng(7)
    rest, out = sample.astype(np.float32).copy(), []
    for _ in range(books):
        c = _kmeans(rest, words, rng)
        rest = rest - c[(np.square(c).sum(1) - 2 * rest @ c.T).argmin(1)]
        out.append(c)
    books_ = Codebooks(np.stack(out))
    for _ in range(rounds):
        codes = books_.encode(sample).astype(np.int64) + np.arange(books) * words
        gram = np.zeros((books * words, books * words), np.float32)
        for a in range(books):
            for b in range(books):
                np.add.at(gram, (codes[:, a], codes[:, b]), 1)
        right = np.zeros((books * words, sample.shape[1]), np.float32)
        for a in range(books):
            np.add.at(right, codes[:, a], sample)
        gram[np.diag_indices_from(gram)] += 1.0
        right += books_.words.reshape(right.shape)  # unused words stay
        books_ = Codebooks(np.linalg.solve(gram, right).astype(np.float32).reshape(books_.words.shape))
    return books_


def unit_rows(column) -> np.ndarray:
    flat = column.flatten().to_numpy().reshape(len(column), -1)
    flat = flat / np.abs(flat).max(axis=1, keepdims=True)
    return flat / np.sqrt(np.square(flat).sum(axis=1, keepdims=True))


def fit_in_task(sample: DataFrame) -> Codebooks:
    """Codebooks of a bounded sample (vector), fitted inside one task; the driver gets the codebooks only."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        books = fit(np.concatenate([unit_rows(b.column(0)) for b in batches if len(b)]))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(books)], pa.binary())], names=["books"])

    return pickle.loads(sample.repartition(1).mapInArrow(tidy(run), "books binary").first().books)


def build_index(vectors: DataFrame, books: Codebooks) -> DataFrame:
    """(chunk, ids, codes, norms): packed chunks of coded rows. vectors: (vec_id, vector: array<double>)."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), CHUNK):
                part = batch.slice(lo, CHUNK)
                codes = np.concatenate([books.encode(unit_rows(part.column(1).slice(k, 512))) for k in range(0, len(part), 512)])
                norms = np.sqrt(np.square(books.decode(codes)).sum(1)).astype(np.float32)
                ids = part.column(0).to_numpy().astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array([int(ids[0])]), pa.array([ids.tobytes()], pa.binary()), pa.array([codes.tobytes()], pa.binary()), pa.array([norms.tobytes()], pa.binary())], names=["chunk", "ids", "codes", "norms"])

    return vectors.select("vec_id", "vector").mapInArrow(tidy(run), "chunk long, ids binary, codes binary, norms binary")


def pack_queries(queries: DataFrame, n_blocks: int) -> DataFrame:
    """(block, qids, qvecs) for blocks 0..n_blocks-1."""
    import pyarrow as pa

    def run(rows: pa.Table) -> pa.Table:
        rows = rows.combine_chunks()
        q = unit_rows(rows.column("vector").combine_chunks() if isinstance(rows.column("vector"), pa.ChunkedArray) else rows.column("vector"))
        return pa.table({"block": pa.array([rows.column("block")[0].as_py()], pa.int64()), "qids": pa.array([rows.column("vec_id").to_numpy().astype(np.int64).tobytes()], pa.binary()), "qvecs": pa.array([q.astype(np.float32).tobytes()], pa.binary())})

    dealt = queries.select("vec_id", "vector", F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)).alias("block"))
    return dealt.groupBy("block").applyInArrow(run, "block long, qids binary, qvecs binary")


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Of each row the k largest scores (ties: the smaller id), as (scores, ids)."""
    if scores.shape[1] > k:
        # everything above the k-th score, and of its equals the smallest ids
        kth = -np.partition(-scores, k - 1, axis=1)[:, k - 1 : k]
        order = np.argsort(ids, kind="stable")
        scores, ids = scores[:, order], ids[order] if ids.ndim == 1 else ids
        above, equal = scores > kth, scores == kth
        room = k - above.sum(axis=1, keepdims=True)
        take = above | (equal & (np.cumsum(equal, axis=1) <= room))
        at = np.nonzero(take)[1].reshape(len(scores), k)
        return np.take_along_axis(scores, at, 1), ids[at]
    return scores, np.broadcast_to(ids, scores.shape)


def candidates(index: DataFrame, queries: DataFrame, books: Codebooks, n_blocks: int, n_groups: int, k: int) -> DataFrame:
    """(query_id, vec_id, estimate): of each task the k best rows of each query."""
    import pyarrow as pa

    dim = books.words.shape[-1]
    shift = (np.arange(BOOKS) * WORDS).astype(np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, top = None, None

        def told() -> Iterator[pa.RecordBatch]:
            if top is not None:
                qids, score, ids = top["q"], top["s"], top["i"]
                on = ids != qids[:, None]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(qids, on.sum(1))), pa.array(ids[on]), pa.array(score[on].astype(np.float64))], names=["query_id", "vec_id", "estimate"])

        for batch in batches:
            for r in range(len(batch)):
                key = (batch.column(0)[r].as_py(), batch.column(1)[r].as_py())
                if key != now:
                    yield from told()
                    qids = np.frombuffer(batch.column(2)[r].as_py(), np.int64)
                    q = np.frombuffer(batch.column(3)[r].as_py(), np.float32).reshape(len(qids), dim)
                    now, top = key, {"q": qids, "t": books.tables(q), "s": np.zeros((len(qids), 0), np.float32), "i": np.zeros((len(qids), 0), np.int64)}
                ids = np.frombuffer(batch.column(4)[r].as_py(), np.int64)
                codes = np.frombuffer(batch.column(5)[r].as_py(), np.uint8).reshape(len(ids), BOOKS) + shift
                norms = np.frombuffer(batch.column(6)[r].as_py(), np.float32)
                score = np.zeros((len(top["q"]), len(ids)), np.float32)
                for m in range(BOOKS):
                    score += top["t"][:, codes[:, m]]
                score /= np.maximum(norms, 1e-12)
                s, i = best(score, ids, k + 1)
                s, i = np.concatenate((top["s"], s), axis=1), np.concatenate((top["i"], i), axis=1)
                if s.shape[1] > k + 1:
                    order = np.lexsort((i, -s), axis=1)[:, : k + 1]
                    s, i = np.take_along_axis(s, order, 1), np.take_along_axis(i, order, 1)
                top["s"], top["i"] = s, i
        yield from told()

    spread = index.withColumn("grp", F.pmod(F.xxhash64("chunk"), F.lit(n_groups)))
    spread = spread.select("grp", "ids", "codes", "norms", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_blocks - 1).cast("long"))).alias("block"))
    asked = queries.select("block", "qids", "qvecs", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_groups - 1).cast("long"))).alias("grp"))
    met = asked.hint("shuffle_merge").join(spread, ["block", "grp"]).select("block", "grp", "qids", "qvecs", "ids", "codes", "norms")
    return met.mapInArrow(tidy(run), "query_id long, vec_id long, estimate double")


def cosine(a: str, b: str) -> F.Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def nearest(vectors: DataFrame, is_query: F.Column, k: int = 5, n_candidates: int = CANDIDATES) -> DataFrame:
    """Rows (query_id, rank, vec_id, score): for each query row the k nearest other rows found."""
    spark = vectors.sparkSession
    arrow_rows(spark, CHUNK)
    scratch = Scratch(spark, "additive-ann")
    rows = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("vector")).filter(F.col("vec_id").isNotNull() & F.coalesce(usable(F.col("vector")), F.lit(False)))
    sizes = rows.groupBy(F.size("vector").alias("dim")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), F.desc("dim")).first()
    none = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    if sizes is None:
        return none
    rows = rows.filter(F.size("vector") == sizes.dim)
    asked = rows.filter(is_query)
    n_queries = asked.count()
    if not n_queries:
        return none
    books = fit_in_task(rows.orderBy(F.xxhash64(F.lit(1), "vec_id"), "vec_id").limit(SAMPLE).select("vector"))
    index = scratch.put(build_index(rows, books), "index")
    n_blocks, n_groups = -(-n_queries // BLOCK), -(-sizes.n // TASK_ROWS)
    blocks = scratch.put(pack_queries(asked, n_blocks), "queries")
    arrow_rows(spark, 8)  # packed rows are large
    found = scratch.put(candidates(index, blocks, books, n_blocks, n_groups, n_candidates), "found")
    arrow_rows(spark)
    by = Window.partitionBy("query_id").orderBy(F.desc("estimate"), "vec_id")
    found = found.withColumn("at", F.row_number().over(by)).filter(F.col("at") <= n_candidates).select("query_id", "vec_id").distinct()
    exact = found.join(rows, "vec_id").join(asked.select(F.col("vec_id").alias("query_id"), F.col("vector").alias("asked")), "query_id")
    exact = exact.select("query_id", "vec_id", cosine("asked", "vector").alias("score"))
    by = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return exact.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op7_additive_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)
