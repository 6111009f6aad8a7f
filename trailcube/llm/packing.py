"""Vector best-fit packing of documents into sequences.

An item has three weights: tokens, one document, and attention cost (the tiles of TILE x TILE scores that its own block of
the attention matrix needs); a bin has a residual capacity in each: CAPACITY tokens, MAX_DOCS documents (position resets and
mask boundaries that a training step reserves), and the tiles of one full sequence. Bins of many short documents run out of
documents or, beside a long one, of tiles before they run out of tokens. Items go largest first. Of the bins that hold the item under every constraint, the one with the best
score takes it: ``norm`` leaves the least weighted residual, ``dot`` has the largest weighted product of item and
residual (so bins are filled in the direction in which they are still open). Weights are the inverse capacities.

Items are dealt to groups of about GROUP_ITEMS by a hash; every group is packed by one task in bounded memory. The
number of groups follows the corpus. Each group wastes at most its last few bins.

Cases. Null or empty text: one piece of one token, the end mark. A document longer than a sequence is cut in full
sequences and a rest; only such documents are cut. Repeated rows are packed each. Empty table: empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.bpe import SLICE, encoder, vocabulary
from trailcube.llm.common import arrow_rows, table, tidy
from trailcube.llm.textscan import slices, text_buffers

CAPACITY = 4096
MAX_DOCS, TILE = 512, 128
END_ID = 1
GROUP_ITEMS = 16_384


def token_pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID, keep_ids: bool = False) -> DataFrame:
    """Rows (doc_id, piece, start, length, ids_crc32 [, ids]): each document's ids and the end mark, cut only where
    they are more than a sequence holds."""
    import pyarrow as pa

    names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path, True)
        for batch in batches:
            raw, offsets = text_buffers(batch.column(1))
            doc_ids = batch.column(0)
            for lo, hi in slices(offsets, SLICE):
                rows: list[tuple] = []
                who = []
                for d, ids in enumerate(enc.encode(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]), lo):
                    ids = np.concatenate((ids, [end_id])).astype("<u4")
                    for piece, start in enumerate(range(0, len(ids), capacity)):
                        part = ids[start : start + capacity]
                        who.append(d)
                        rows.append((piece, start, len(part), zlib.crc32(part.tobytes()), part))
                cols = [
                    doc_ids.take(pa.array(who, pa.int64())),
                    pa.array([r[0] for r in rows], pa.int32()),
                    *(pa.array([r[k] for r in rows], pa.int64()) for k in (1, 2, 3)),
                ]
                if keep_ids:
                    cols.append(pa.array([r[4].astype(np.int32) for r in rows], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(cols, names=names[: len(cols)])

    arrow_rows(docs.sparkSession)
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * keep_ids
    return docs.select("doc_id", "text").mapInArrow(tidy(run, lambda: encoder(path, True).forget()), schema)


def attention_cost(lengths: np.ndarray) -> np.ndarray:
    return np.square(np.ceil(np.asarray(lengths, float) / TILE))


def best_fit(lengths: np.ndarray, capacity: tuple[float, float, float], score: str = "norm") -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each item. capacity: tokens, documents, attention cost."""
    cap = np.array(capacity, float)
    order = np.argsort(-lengths, kind="stable")
    cost = attention_cost(lengths)
    bins, offsets = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    residual = np.zeros((1024, 3))
    open_ids = np.zeros(1024, np.int64)
    n_open = made = 0
    smallest = float(lengths.min()) if len(lengths) else 0.0
    for k in order.tolist():
        size = float(lengths[k])
        item = np.array([size, 1.0, cost[k]])
        rest = residual[:n_open] - item
        fits = np.flatnonzero((rest >= 0).all(axis=1))
        if len(fits):
            if score == "dot":
                value = (residual[fits] / cap * (item / cap)).sum(axis=1)
                at = int(fits[np.argmax(value)])
            else:
                value = np.square(rest[fits] / cap).sum(axis=1)
                at = int(fits[np.argmin(value)])
        else:
            if n_open == len(residual):
                residual, open_ids = np.concatenate((residual, np.zeros_like(residual))), np.concatenate((open_ids, np.zeros_like(open_ids)))
            at = n_open
            residual[at], open_ids[at] = cap, made
            n_open, made = n_open + 1, made + 1
        bins[k], offsets[k] = open_ids[at], int(cap[0] - residual[at, 0])
        residual[at] -= item
        if residual[at, 0] < smallest or residual[at, 1] < 1 or residual[at, 2] < 1:  # full: no item can follow
            n_open -= 1
            residual[at], open_ids[at] = residual[n_open], open_ids[n_open]
    return bins, offsets


def pack(pieces: DataFrame, capacity: int = CAPACITY, max_docs: int = MAX_DOCS, max_cost: float | None = None, score: str = "norm", group_items: int = GROUP_ITEMS) -> DataFrame:
    """Pieces with (sequence_id, offset). Full pieces are sequences of their own and skip the search."""
    import pyarrow as pa

    caps = (float(capacity), float(max_docs), float(max_cost or attention_cost(capacity)))
    if caps[2] < attention_cost(capacity):
        raise ValueError("a full piece needs more tiles than max_cost")
    n = pieces.count()
    groups = max(1, -(-n // group_items))

    def run(rows: pa.Table) -> pa.Table:
        lengths = rows.column("length").to_numpy()
        group = rows.column("pack_group")[0].as_py()
        bins, offsets = best_fit(lengths, caps, score)
        return rows.append_column("sequence_id", pa.array(bins + (group << 32), pa.int64())).append_column("offset", pa.array(offsets, pa.int64()))

    dealt = pieces.withColumn("pack_group", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(groups)).cast("long"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in dealt.schema) + ", sequence_id long, offset long"
    return dealt.groupBy("pack_group").applyInArrow(run, schema).drop("pack_group")


def pack_documents(docs: DataFrame, path: str) -> DataFrame:
    from trailcube.llm.common import Scratch

    pieces = Scratch(docs.sparkSession, "packing").put(token_pieces(docs, path), "pieces")
    return pack(pieces).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))
