"""Quality by a regularised quadratic discriminant over transformed document statistics.

Each document becomes a row of statistics (lengths, shares of character kinds, repetition of words, lines and
neighbours, mark-up signs), log- or root-transformed so that they are closer to normal. Each class has a mean and a
covariance that is shrunk towards the pooled one and towards its own diagonal; its Cholesky factor is computed once
and cached in the model. The score is a logistic function of the difference of the classes' log densities
(Mahalanobis distances by triangular solves, and log determinants). Shrinkage weights are chosen by likelihood on a
part of the training rows, the logistic fit uses the same part.

Training sees at most MOST_TRAIN labelled documents of each class, chosen by hash, of at most MOST_BYTES each; held-out
rows are never among them. With fewer than two classes the score is the share of label 1 (0.5 without labels).

Cases. Null or empty text: the statistics are zeros, the score follows. Very long texts: whole, in bounded slices.
Repeated rows: equal scores. Empty table: empty result. Only doc_id and text enter a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import arrow_rows, table, tidy
from trailcube.llm.textscan import slices, span_hashes, text_buffers, word_spans
from trailcube.llm.toxicity import fit_in_task, fold, logistic, training_rows

MOST_TRAIN, MOST_BYTES = 4000, 100_000

# Byte kinds.
KINDS = {
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "lower": b"abcdefghijklmnopqrstuvwxyz",
    "digit": b"0123456789",
    "stop": b".,;:!?",
    "bar": b"|",
    "bang": b"!?",
    "sign": b"#$%&*@^~<>{}[]\\=+_`/",
    "line": b"\n",
}
NAMES = [
    "bytes", "words", "word_mean", "word_sd", "distinct", "neighbour_repeat", "longest_repeat", "line_repeat", "lines",
    *(f"share_{k}" for k in KINDS), "share_wide", "count_bar", "count_sign", "count_bang", "shouted", "signed", "top_word", "worst_line_repeat",
]


def _sums(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(values, dtype=np.float64)))
    return total[at[1:]] - total[at[:-1]]


def statistics(raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """(documents x NAMES), transformed."""
    n_docs = len(offsets) - 1
    n_bytes = np.diff(offsets).astype(float)
    kind = {}
    for name, chars in KINDS.items():
        member = np.zeros(256, bool)
        member[list(chars)] = True
        kind[name] = member[raw]
    share = {k: _sums(v, offsets) for k, v in kind.items()}
    wide = _sums(raw >= 0xC3, offsets)
    starts, ends, first = word_spans(raw, offsets)
    n_words = np.diff(first).astype(float)
    per = np.maximum(n_words, 1)
    doc = np.repeat(np.arange(n_docs), np.diff(first))
    size = (ends - starts).astype(float)
    mean = _sums(size, first) / per
    spread = np.sqrt(np.maximum(_sums(size * size, first) / per - mean * mean, 0))
    hashes = span_hashes(raw, starts, ends)
    keyed = np.sort((doc.astype(np.uint64) << np.uint64(48)) | hashes >> np.uint64(16))
    opens = np.ones(len(keyed), bool)
    opens[1:] = keyed[1:] != keyed[:-1]
    at = np.flatnonzero(opens)
    owner = (keyed[at] >> np.uint64(48)).astype(np.int64)
    distinct = np.bincount(owner, minlength=n_docs)[:n_docs]
    top = np.zeros(n_docs)
    np.maximum.at(top, owner, np.diff(np.append(at, len(keyed))).astype(float))
    same = np.zeros(len(hashes), bool)
    same[1:] = (hashes[1:] == hashes[:-1]) & (doc[1:] == doc[:-1])
    repeat = _sums(same, first)
    turn = np.flatnonzero(~same)
    longest = np.zeros(n_docs)
    if len(turn):
        np.maximum.at(longest, doc[turn], np.diff(np.append(turn, len(same))).astype(float))
    # lines
    line_at = np.flatnonzero(raw == 10)
    line_start = np.sort(np.concatenate((offsets[:-1], line_at + 1)))
    line_end = np.append(line_start[1:], offsets[-1])
    line_doc = np.searchsorted(offsets, line_start, side="right") - 1
    full = line_end - line_start > 1
    line_start, line_end, line_doc = line_start[full], line_end[full], np.minimum(line_doc[full], n_docs - 1)
    line_hash = np.sort((line_doc.astype(np.uint64) << np.uint64(48)) | span_hashes(raw, line_start, line_end) >> np.uint64(16))
    n_lines = np.bincount(line_doc, minlength=n_docs).astype(float)
    fresh = np.ones(len(line_hash), bool)
    fresh[1:] = line_hash[1:] != line_hash[:-1]
    line_repeat = n_lines - np.bincount((line_hash[fresh] >> np.uint64(48)).astype(np.int64), minlength=n_docs)[:n_docs]
    word_line = np.maximum(np.searchsorted(line_start, starts, side="right") - 1, 0)
    words_in = np.bincount(word_line, minlength=len(line_start)).astype(float)
    same_in = np.bincount(word_line, same, minlength=len(line_start))
    worst = np.zeros(n_docs)
    if len(line_start):
        np.maximum.at(worst, line_doc, np.where(words_in >= 8, same_in / np.maximum(words_in, 1), 0))
    upto = {k: np.concatenate(([0], np.cumsum(v))) for k, v in (("upper", kind["upper"]), ("lower", kind["lower"]), ("sign", kind["sign"] | kind["bang"]))}
    in_word = {k: v[ends] - v[starts] for k, v in upto.items()}
    shouted = _sums((in_word["upper"] >= 2) & (in_word["lower"] == 0), first)
    signed = _sums((in_word["sign"] >= 2) & (in_word["upper"] + in_word["lower"] >= 1), first)
    b = np.maximum(n_bytes, 1)
    cols = [
        np.log1p(n_bytes), np.log1p(n_words), np.log1p(mean), np.log1p(spread), np.sqrt(distinct / per), np.sqrt(repeat / per), np.log1p(longest),
        np.sqrt(line_repeat / np.maximum(n_lines, 1)), np.log1p(n_lines), *(np.sqrt(share[k] / b) for k in KINDS), np.sqrt(wide / b),
        np.log1p(share["bar"]), np.log1p(share["sign"]), np.log1p(share["bang"]), np.log1p(shouted), np.log1p(signed), np.sqrt(top / per), np.sqrt(worst),
    ]
    return np.stack(cols, axis=1)


@dataclass
class QualityModel:
    centre: np.ndarray
    scale: np.ndarray
    means: np.ndarray
    #: Inverses of the lower Cholesky factors, by class, and log determinants.
    factors: np.ndarray
    log_dets: np.ndarray
    slope: float
    shift: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        """Half the difference of the log densities, class 1 against class 0, root-compressed at the far ends."""
        z = (x - self.centre) / self.scale
        density = []
        for k in (0, 1):
            y = (z - self.means[k]) @ self.factors[k].T
            density.append(-0.5 * (np.square(y).sum(axis=1) + self.log_dets[k]))
        d = density[1] - density[0]
        return np.sign(d) * np.log1p(np.abs(d))

    def scores(self, x: np.ndarray) -> np.ndarray:
        if not len(self.means):
            return np.full(len(x), 1 / (1 + np.exp(-self.shift)))
        return 1 / (1 + np.exp(-np.clip(self.slope * self.margin(x) + self.shift, -500, 500)))


def _factor(z: list[np.ndarray], to_pooled: float, to_diagonal: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    means = np.stack([v.mean(axis=0) for v in z])
    own = [np.cov(v.T, bias=True) for v in z]
    pooled = sum(len(v) * c for v, c in zip(z, own, strict=True)) / sum(map(len, z))
    factors, dets = [], []
    for c in own:
        s = (1 - to_pooled) * c + to_pooled * pooled
        s = (1 - to_diagonal) * s + to_diagonal * np.diag(np.diag(s)) + 1e-2 * np.eye(len(s))
        low = np.linalg.cholesky(s)
        factors.append(np.linalg.inv(low))
        dets.append(2 * np.log(np.diag(low)).sum())
    return means, np.stack(factors), np.array(dets)


def fit(x: np.ndarray, y: np.ndarray) -> QualityModel:
    share = float(y.mean()) if len(y) else 0.5
    if min((y == 0).sum(), (y == 1).sum()) < 3:
        share = min(max(share, 1e-6), 1 - 1e-6)
        return QualityModel(np.zeros(0), np.ones(0), np.zeros((0, 0)), np.zeros(0), np.zeros(0), 1.0, float(np.log(share / (1 - share))))
    centre, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-3)
    z = (x - centre) / scale
    aside = np.zeros(len(y), bool)
    for k in (0, 1):
        aside[np.flatnonzero(y == k)[::3]] = True
    best, weights = -np.inf, (0.1, 0.1)
    for to_pooled in (0.02, 0.1, 0.3, 0.6):
        for to_diagonal in (0.02, 0.1, 0.3):
            means, factors, dets = _factor([z[(y == k) & ~aside] for k in (0, 1)], to_pooled, to_diagonal)
            model = QualityModel(centre, scale, means, factors, dets, 1.0, 0.0)
            m = model.margin(x[aside])
            a, b = logistic(m, y[aside].astype(float))
            p = 1 / (1 + np.exp(-np.clip(a * m + b, -30, 30)))
            fit_of = float(np.where(y[aside] == 1, np.log(p + 1e-9), np.log(1 - p + 1e-9)).mean())
            if fit_of > best:
                best, weights, line = fit_of, (to_pooled, to_diagonal), (a, b)
    means, factors, dets = _factor([z[y == k] for k in (0, 1)], *weights)
    return QualityModel(centre, scale, means, factors, dets, *line)


def all_statistics(texts: list[bytes]) -> np.ndarray:
    offsets = np.concatenate(([0], np.cumsum([len(t) for t in texts]))).astype(np.int64)
    raw = np.frombuffer(b"".join(texts), np.uint8)
    parts = [statistics(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]) for lo, hi in slices(offsets)]
    return np.concatenate(parts) if parts else np.zeros((0, len(NAMES)))


def train(docs: DataFrame, labels: DataFrame) -> QualityModel:
    """A model from the rows that are not held out (crc32 of doc_id mod 4 is not 2)."""
    rows = training_rows(docs, labels, "quality", fold(4) != 2, MOST_TRAIN, MOST_BYTES)
    return fit_in_task(rows, lambda texts, y: fit(all_statistics(texts), y))


def quality_scores(docs: DataFrame, model: QualityModel) -> DataFrame:
    """Rows (doc_id, score)."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = text_buffers(batch.column(1))
            for lo, hi in slices(offsets):
                score = model.scores(statistics(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(score)], names=["doc_id", "score"])

    arrow_rows(docs.sparkSession)
    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, score double")


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = quality_scores(docs, train(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (fold(4) == 2).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
