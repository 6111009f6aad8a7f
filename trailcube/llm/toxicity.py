"""Toxicity by a gapped-subsequence string kernel, Nystroem landmarks and a linear support vector machine.

The kernel of two words is the normalised inner product of their gapped byte 4-grams (subsequences of four bytes
within a window of WINDOW, each skipped byte costing DECAY); a word starts with a boundary mark. Inserted or dropped
characters change a few of these grams only, so obfuscated insults stay close to the plain ones; related words are also
compared with each inner character left out. Landmarks are the
strings (words or their beginnings) that best cover the toxic training documents at hardly any clean ones. A
sentence's similarity to a landmark is that of its best word or joined window (neighbouring pieces of words with the
blanks and marks between them skipped, so spaced-out insults are whole again); the Nystroem map turns the similarities into features,
on which a squared-hinge support vector machine is trained by Newton steps. A toxic label names a document, so training
alternates between choosing the sentence that speaks most for the label and refitting. A second machine of the same kind
scores the document by its worst sentence and by how densely related words stand in it (in some languages an insult is also a
common syllable, and only many of them are toxic), through a logistic fit.

Scoring looks up each distinct word of a batch once; the model (landmarks, weights) has a fixed size.

Training sees at most MOST_TRAIN labelled documents of each class, chosen by hash, of at most MOST_BYTES each; held-out
rows are never among them. With fewer than two classes the score is the share of toxic labels (0 without labels).

Cases. Null or empty text: the score of a document without any sentence. Repeated rows: equal scores. Empty table:
empty result. Only doc_id and text enter a score.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import arrow_rows, give_back, table, tidy, with_text
from trailcube.llm.textscan import HashRows, long_span_hashes, lower_ascii, slices, span_hashes, text_buffers, word_spans

WINDOW, DECAY = 6, 0.6
LANDMARKS = 96
MOST_TRAIN, MOST_BYTES = 3000, 100_000
#: Words below this similarity to every landmark count as unrelated.
FLOOR = 0.2
MARK = 0x5E
#: Disguised words in training: the share of toxic documents that a word must be in, and what a disguised one weighs.
BENT_SHARE, BENT_WEIGHT = 0.03, 1.0
#: Gaps of at most so many bytes are skipped inside a joined window.
SKIP = 3
#: A landmark that a joined window of a clean training document reaches with this similarity is not held against windows.
JOINED = 0.5
#: Likewise for words of clean training documents with a character left out.
UNDONE = 0.5
#: How many times more often a landmark must be found in toxic documents than in clean ones.
RATIO = 5
#: Words at which a document counts as long: its similarities are then taken against its length.
DENSE = 25
#: What a worker remembers of words, and how many new ones it compares at once.
MOST_WORDS, WORD_STEP = 700_000, 8192
#: Bytes of text that are looked at together.
SLICE = 500_000


def patterns() -> list[tuple[tuple[int, int, int, int], float]]:
    """Places of a gapped 4-gram inside its window, and its weight."""
    out = []
    for a in range(1, WINDOW - 2):
        for b in range(a + 1, WINDOW - 1):
            for c in range(b + 1, WINDOW):
                out.append(((0, a, b, c), DECAY ** (c - 3)))
    return out


PATTERNS = patterns()


def marked_words(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The words raw[start:end] in a row, each behind a boundary mark: bytes, first places, sizes, and the word of each place."""
    sizes = ends - starts + 1
    first = np.cumsum(sizes) - sizes
    total = int(sizes.sum())
    flat = np.full(total, MARK, np.uint32)
    word = np.repeat(np.arange(len(sizes)), sizes)
    inner = np.ones(total, bool)
    inner[first] = False
    flat[inner] = raw[(np.arange(total) - first[word] - 1 + starts[word])[inner]]
    return flat, first, sizes, word


def pattern_grams(flat: np.ndarray, at: np.ndarray, offsets: tuple[int, int, int, int]) -> np.ndarray:
    _, a, b, c = offsets
    return flat[at] << np.uint32(24) | flat[at + a] << np.uint32(16) | flat[at + b] << np.uint32(8) | flat[at + c]


def word_grams(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(word, gram, weight) of all gapped grams of the words raw[start:end], each behind a boundary mark."""
    flat, first, sizes, word = marked_words(raw, starts, ends)
    left = sizes[word] - (np.arange(len(flat)) - first[word])
    words, grams, weights = [], [], []
    for offsets, weight in PATTERNS:
        at = np.flatnonzero(left > offsets[-1])
        words.append(word[at])
        grams.append(pattern_grams(flat, at, offsets))
        weights.append(np.full(len(at), weight, np.float32))
    return np.concatenate(words), np.concatenate(grams), np.concatenate(weights)


def least_square(sizes: np.ndarray) -> np.ndarray:
    """Squared norm of words of so many places (with the mark) whose grams are all different; others have more."""
    return np.maximum(sum(weight * weight * np.maximum(sizes - offsets[-1], 0) for offsets, weight in PATTERNS), 1e-12)


def gram_norms(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Norms of the words, equal grams of a word taken together."""
    word, gram, weight = word_grams(raw, starts, ends)
    key = word.astype(np.uint64) << np.uint64(32) | gram
    seen, back = np.unique(key, return_inverse=True)
    value = np.bincount(back, weight)
    return np.sqrt(np.bincount((seen >> np.uint64(32)).astype(np.int64), value * value, minlength=len(starts)))


def gram_vector(text: bytes) -> dict[int, float]:
    """Normalised grams of one string."""
    raw = np.frombuffer(text, np.uint8)
    _, grams, weights = word_grams(raw, np.array([0]), np.array([len(raw)]))
    out: dict[int, float] = {}
    for g, w in zip(grams.tolist(), weights.tolist(), strict=True):
        out[g] = out.get(g, 0.0) + w
    norm = sum(v * v for v in out.values()) ** 0.5
    return {g: v / norm for g, v in out.items()} if norm else {}


#: Letters, digits and bytes beyond ASCII: what is left of a text when blanks and marks are skipped.
SOLID = np.array([k >= 128 or chr(k).isalnum() for k in range(256)])


def letters_only(text: bytes) -> bytes:
    return bytes(c for c in text if SOLID[c])


class Landmarks:
    """Similarities of words to the landmarks, with a memory of words met."""

    def __init__(self, strings: list[bytes], joined: np.ndarray | None = None, undone: np.ndarray | None = None):
        self.strings = strings
        #: Landmarks that joined windows are held against.
        self.joined = np.ones(len(strings), bool) if joined is None else joined
        #: Landmarks that words with a character left out are held against.
        self.undone = np.zeros(len(strings), bool) if undone is None else undone
        vectors = [gram_vector(s) for s in strings]
        self.grams = np.array(sorted({g for v in vectors for g in v}), np.uint32)
        self.matrix = np.zeros((len(self.grams), len(strings)), np.float32)
        place = {int(g): k for k, g in enumerate(self.grams)}
        for j, v in enumerate(vectors):
            for g, w in v.items():
                self.matrix[place[g], j] = w
        self.largest = self.matrix.max(axis=1, initial=0)
        held, self.columns = np.nonzero(self.matrix)
        self.first, self.values = np.searchsorted(held, np.arange(len(self.grams) + 1)), self.matrix[held, self.columns].astype(float)
        self.sieve = np.zeros(1 << 20, bool)
        self.sieve[self._place(self.grams)] = True
        self._forget()

    @staticmethod
    def _place(grams: np.ndarray) -> np.ndarray:
        return (grams * np.uint32(0x9E3779B1)) >> np.uint32(12)

    def _forget(self) -> None:
        self.table = HashRows()
        self.rows = [np.zeros((1, len(self.strings)), np.float32)]  # row 0: unrelated
        self.n = 1

    def gram_kernel(self) -> np.ndarray:
        return self.matrix.T @ self.matrix

    def similarities(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """(words x landmarks) for distinct words; rows that cannot reach FLOOR are left at 0."""
        out = np.zeros((len(starts), len(self.strings)), np.float32)
        for lo in range(0, len(starts) if len(self.grams) else 0, WORD_STEP):
            part = slice(lo, lo + WORD_STEP)
            out[part] = self._similarities(raw, starts[part], ends[part])
        return out

    def _similarities(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        out = np.zeros((len(starts), len(self.strings)), np.float32)
        flat, first, sizes, word = marked_words(raw, starts, ends)
        left = sizes[word] - (np.arange(len(flat)) - first[word])
        words, places, weights = [], [], []
        for offsets, weight in PATTERNS:
            at = np.flatnonzero(left > offsets[-1])
            gram = pattern_grams(flat, at, offsets)
            hit = np.flatnonzero(self.sieve[self._place(gram)])
            place = np.minimum(np.searchsorted(self.grams, gram[hit]), len(self.grams) - 1)
            real = self.grams[place] == gram[hit]
            words.append(word[at[hit[real]]])
            places.append(place[real])
            weights.append(np.full(len(words[-1]), weight))
        word, at, weight = (np.concatenate(x) for x in (words, places, weights))
        # a word's similarity is at most the weight of its hits, times their largest entries, over the norm that a word of its
        # length has without repeated grams, which is the least
        bound = np.bincount(word, weight * self.largest[at], minlength=len(starts)) / np.sqrt(least_square(sizes))
        good = np.flatnonzero(bound >= FLOOR)
        if not len(good):
            return out
        rank = np.full(len(starts), -1)
        rank[good] = np.arange(len(good))
        on = rank[word] >= 0
        word, at, weight = rank[word[on]], at[on], weight[on]
        many = np.diff(self.first)[at]
        entry = np.repeat(self.first[at] - np.cumsum(many) + many, many) + np.arange(int(many.sum()))
        cell = np.repeat(word, many) * len(self.strings) + self.columns[entry]
        near = np.bincount(cell, np.repeat(weight, many) * self.values[entry], minlength=len(good) * len(self.strings))
        out[good] = near.reshape(len(good), -1) / gram_norms(raw, starts[good], ends[good])[:, None]
        return out

    def without_one(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, step: int = 1000) -> np.ndarray:
        """(words x landmarks): the largest similarity over the words with one inner character left out of the first 24."""
        out = np.zeros((len(starts), len(self.strings)), np.float32)
        for lo in range(0, len(starts), step):
            a, size = starts[lo : lo + step], (ends - starts)[lo : lo + step]
            n = np.where(size >= 5, np.minimum(size, 24) - 2, 0)
            word = np.repeat(np.arange(len(a)), n)
            if not len(word):
                continue
            gone = np.arange(len(word)) - np.repeat(np.cumsum(n) - n, n) + 1
            end = np.cumsum(size[word] - 1)
            first = end - (size[word] - 1)
            each = np.repeat(np.arange(len(word)), size[word] - 1)
            at = np.arange(end[-1]) - first[each]
            near = self.similarities(raw[a[word][each] + at + (at >= gone[each])], first, end)
            on = np.flatnonzero(n)
            out[lo + on] = np.maximum.reduceat(near, (np.cumsum(n) - n)[on], axis=0)
        return out

    def rows_of(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Row of each word in ``self.rows``; 0 where it is unrelated to all landmarks."""
        if self.table.n > MOST_WORDS:
            self._forget()
        hashes = span_hashes(raw, starts, ends)
        rows = self.table.get(hashes)
        new = np.flatnonzero(rows < 0)
        if len(new):
            fresh, first = np.unique(hashes[new], return_index=True)
            near = self.similarities(raw, starts[new[first]], ends[new[first]])
            related = near.max(axis=1, initial=0) >= FLOOR
            if self.undone.any():
                on = np.flatnonzero(related)
                near[on] = np.maximum(near[on], self.without_one(raw, starts[new[first[on]]], ends[new[first[on]]]) * self.undone)
            row = np.zeros(len(fresh), np.int32)
            row[related] = self.n + np.arange(int(related.sum()))
            self.rows.append(near[related])
            self.n += int(related.sum())
            self.table.put(fresh, row)
            rows[new] = self.table.get(hashes[new])
        return rows

    def matrix_of(self) -> np.ndarray:
        if len(self.rows) > 1:
            self.rows = [np.concatenate(self.rows)]
        return self.rows[0]

    def windows(self, raw: np.ndarray, starts: np.ndarray, sentence: np.ndarray, doc: np.ndarray, line: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(letters, starts, ends, word) of windows of joined neighbouring pieces: letters are the text without blanks and
        marks, a window is a span of them over two pieces or more, word is the word it starts in. Windows start as a landmark
        does and grow to the longest landmark's length; pieces of one or two letters also join across a full stop."""
        none = np.zeros(0, np.int64)
        strings = [letters_only(t) for t, on in zip(self.strings, self.joined, strict=True) if on]
        size = max(map(len, strings), default=0)
        solid = SOLID[raw]
        opens, closes = solid.copy(), solid.copy()
        opens[1:] &= ~solid[:-1]
        closes[:-1] &= ~solid[1:]
        edge = np.zeros(len(raw) + 1, bool)
        edge[starts] = True  # words never share a piece, not even across documents
        opens |= edge[:-1] & solid
        closes[:-1] |= edge[1:-1] & solid[:-1]
        a, b = np.flatnonzero(opens), np.flatnonzero(closes) + 1
        if len(a) < 2 or size < 2:
            return raw[:0], none, none, none
        flat = raw[solid]
        b2 = np.cumsum(b - a)
        a2 = b2 - (b - a)
        word = np.searchsorted(starts, a, side="right") - 1
        s, d, l = sentence[word], doc[word], line[word]
        link = np.append((a[1:] - b[:-1] <= SKIP) & (d[1:] == d[:-1]) & (l[1:] == l[:-1]) & ((s[1:] == s[:-1]) | (b[:-1] - a[:-1] <= 2)), False)
        begins = np.zeros(1 << 16, bool)
        begins[[t[0] << 8 | t[1] for t in strings if len(t) > 1]] = True
        on = np.flatnonzero(link)
        on = on[begins[flat[a2[on]].astype(np.int64) << 8 | flat[a2[on] + 1]]]
        found = []
        for m in range(1, size + 1):
            on = on[(on + m < len(a)) & (b2[np.minimum(on + m - 1, len(a) - 1)] - a2[on] < size)]
            on = on[link[on + m - 1]]
            if not len(on):
                break
            found.append(np.stack((on, on + m)))
        lo, hi = np.concatenate(found, axis=1) if found else (none, none)
        short = b2[hi] - a2[lo] <= 4 * size
        lo, hi = lo[short], hi[short]
        return flat, a2[lo], b2[hi], word[lo]

    def sentences(self, raw: np.ndarray, offsets: np.ndarray, words: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(document, similarities) of every sentence that has a related word or window (window only: words=False), and the number
        of words of each document. Sentences end at . ! ? or a line end."""
        starts, ends, first = word_spans(raw, offsets)
        if not len(starts):
            return np.zeros(0, np.int64), np.zeros((0, len(self.strings)), np.float32), np.diff(first)
        closes = np.isin(raw[ends - 1], np.frombuffer(b".!?", np.uint8))
        line = np.searchsorted(np.flatnonzero(raw == 10), starts)
        opens = np.ones(len(starts), bool)
        opens[1:] = closes[:-1] | (line[1:] != line[:-1])
        opens[first[:-1][first[:-1] < len(starts)]] = True
        sentence = np.cumsum(opens) - 1
        doc = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
        flat, a, b, word = self.windows(raw, starts, sentence, doc, line)
        # one look-up for words and windows, as a look-up may forget the rows of the one before
        rows = self.rows_of(np.concatenate((raw, flat)), np.concatenate((starts, a + len(raw))), np.concatenate((ends, b + len(raw))))
        from_word = np.arange(len(rows)) < len(starts)
        sentence, doc = np.concatenate((sentence, sentence[word])), np.concatenate((doc, doc[word]))
        hit = np.flatnonzero((rows > 0) & (words | ~from_word))
        if not len(hit):
            return np.zeros(0, np.int64), np.zeros((0, len(self.strings)), np.float32), np.diff(first)
        hit = hit[np.argsort(sentence[hit], kind="stable")]
        lo = np.flatnonzero(np.concatenate(([True], sentence[hit][1:] != sentence[hit][:-1])))
        near = self.matrix_of()[rows[hit]]
        if not self.joined.all():
            near[~from_word[hit, None] & ~self.joined] = 0
        near = np.maximum.reduceat(near, lo, axis=0)
        return doc[hit[lo]], near, np.diff(first)


def _often(hashes: np.ndarray, bad: np.ndarray, least: int) -> np.ndarray:
    """Which words are written at least so many times in toxic documents."""
    seen, count = np.unique(hashes[bad], return_counts=True)
    seen = seen[count >= least]
    if not len(seen):
        return np.zeros(len(hashes), bool)
    return seen[np.minimum(np.searchsorted(seen, hashes), len(seen) - 1)] == hashes


def choose_landmarks(raw: np.ndarray, offsets: np.ndarray, toxic: np.ndarray, count: int = LANDMARKS) -> list[bytes]:
    """Words and their beginnings (four bytes or more) that cover toxic documents, greedily, each document up to three
    times; a string that clean documents hold counts against itself."""
    starts, ends, first = word_spans(raw, offsets)
    starts, ends = starts.astype(np.int32), ends.astype(np.int32)  # the sample is bounded far below 2**31 bytes
    doc = np.repeat(np.arange(len(toxic), dtype=np.int32), np.diff(first))
    n_pos, n_neg = max(1, int((toxic == 1).sum())), max(1, int((toxic == 0).sum()))
    strings: list[bytes] = []
    members: list[np.ndarray] = []
    spoiled: list[float] = []
    for size in (4, 5, 6, 7, 8, 10, 0):
        on = np.flatnonzero(ends - starts >= max(size, 4)).astype(np.int32)
        hashes = long_span_hashes(raw, starts[on], starts[on] + size if size else ends[on])
        often = _often(hashes, toxic[doc[on]] == 1, 3)
        on = on[often]
        a, b, hashes = starts[on], starts[on] + size if size else ends[on], hashes[often]
        order = np.lexsort((doc[on], hashes))
        hashes, docs = hashes[order], doc[on][order]
        new = np.ones(len(hashes), bool)
        new[1:] = (hashes[1:] != hashes[:-1]) | (docs[1:] != docs[:-1])
        hashes, docs, at = hashes[new], docs[new], order[new]
        lo = np.flatnonzero(np.concatenate(([True], hashes[1:] != hashes[:-1])))
        cuts = np.append(lo, len(hashes))
        bad = np.concatenate(([0], np.cumsum(toxic[docs] == 1)))
        pos = bad[cuts[1:]] - bad[cuts[:-1]]
        neg = np.diff(cuts) - pos
        for k in np.flatnonzero((pos >= 3) & (pos / n_pos > RATIO * (neg + 0.3) / n_neg)).tolist():
            mine = docs[cuts[k] : cuts[k + 1]]
            strings.append(raw[a[at[cuts[k]]] : b[at[cuts[k]]]].tobytes())
            members.append(mine[toxic[mine] == 1])
            spoiled.append(float(neg[k]))
    length = np.array([len(s) for s in strings])
    want = np.where(toxic == 1, 3, 0)
    chosen: list[int] = []
    loss = 3 * np.array(spoiled) * n_pos / n_neg
    gain = np.array([len(m) for m in members], float) - loss
    while len(chosen) < count and len(strings):
        # lazy greedy: gains only fall
        k = int(np.lexsort((-length, -gain))[0])
        now = float((want[members[k]] > 0).sum()) - loss[k]
        if now < gain[k] - 1e-9:
            gain[k] = now
            continue
        if now <= 0:
            break
        chosen.append(k)
        want[members[k]] = np.maximum(want[members[k]] - 1, 0)
        gain[k] = -np.inf
    return [strings[k] for k in chosen]


def unjoined(marks: Landmarks, raw: np.ndarray, offsets: np.ndarray, toxic: np.ndarray) -> np.ndarray:
    """Landmarks that no window of a clean training document comes near: ordinary words in a row do not make them."""
    free = np.ones(len(marks.strings), bool)
    for lo, hi in slices(offsets, SLICE):
        d, x, _ = marks.sentences(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], words=False)
        free &= ~(x[toxic[d + lo] == 0] >= JOINED).any(axis=0)
    return free


def unbent(marks: Landmarks, raw: np.ndarray, offsets: np.ndarray, toxic: np.ndarray) -> np.ndarray:
    """Landmarks that no word of a clean training document comes much nearer when a character of it is left out."""
    starts, ends, first = word_spans(raw, offsets)
    clean = np.flatnonzero(toxic[np.repeat(np.arange(len(toxic)), np.diff(first))] == 0)
    _, at = np.unique(long_span_hashes(raw, starts[clean], ends[clean]), return_index=True)
    free = np.ones(len(marks.strings), bool)
    for lo in range(0, len(at), 20_000):
        a, b = starts[clean[at[lo : lo + 20_000]]], ends[clean[at[lo : lo + 20_000]]]
        near = marks.similarities(raw, a, b)
        on = np.flatnonzero(near.max(axis=1, initial=0) >= FLOOR)
        free &= ~((marks.without_one(raw, a[on], b[on]) >= UNDONE) & (near[on] < UNDONE)).any(axis=0)
    return free


def bent_similarities(marks: Landmarks, raw: np.ndarray, offsets: np.ndarray, toxic: np.ndarray) -> np.ndarray:
    """Similarities of words that occur in BENT_SHARE of the toxic training documents or more and in no clean one, each with a
    character or blank inserted at every inner place, and spaced out: examples of how insults are disguised."""
    starts, ends, first = word_spans(raw, offsets)
    doc = np.repeat(np.arange(len(toxic)), np.diff(first))
    least = max(5, BENT_SHARE * (toxic == 1).sum())
    hashes = long_span_hashes(raw, starts, ends)
    often = np.flatnonzero(_often(hashes, toxic[doc] == 1, int(np.ceil(least))))
    hashes, at, back = np.unique(hashes[often], return_index=True, return_inverse=True)
    at, doc = often[at], doc[often]
    neg = np.bincount(back, toxic[doc] == 0, minlength=len(hashes))
    bent = []
    for k in np.flatnonzero(neg == 0).tolist():
        word = raw[starts[at[k]] : ends[at[k]]].tobytes()
        if len(word) >= 4:
            bent += [word[:j] + c + word[j:] for j in range(2, len(word)) for c in (b"-", b"x", b" ")] + [b" ".join(word[j : j + 1] for j in range(len(word)))]
    if not bent:
        return np.zeros((0, len(marks.strings)))
    offsets = np.concatenate(([0], np.cumsum([len(b) for b in bent]))).astype(np.int64)
    near = marks.sentences(np.frombuffer(b"".join(bent), np.uint8), offsets)[1].astype(float)
    return near[near.max(axis=1, initial=0) >= FLOOR]


def newton_svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, c: float = 4.0, rounds: int = 30) -> np.ndarray:
    """Squared-hinge linear machine with bias (last coefficient, unregularised but for a trace)."""
    x = np.hstack((x, np.ones((len(x), 1))))
    ridge = np.eye(x.shape[1])
    ridge[-1, -1] = 1e-3
    w = np.zeros(x.shape[1])
    active = np.ones(len(x), bool)
    for _ in range(rounds):
        xa = x[active] * weight[active, None]
        new = np.linalg.solve(ridge + 2 * c * xa.T @ x[active], 2 * c * xa.T @ y[active])
        w = new
        now = y * (x @ w) < 1
        if (now == active).all():
            break
        active = now
    return w


def logistic(margin: np.ndarray, y: np.ndarray, rounds: int = 200) -> tuple[float, float]:
    """Slope (not negative) and shift of a sigmoid with smoothed targets, by damped Newton steps on standardised
    margins."""
    middle, width = float(np.median(margin)), max(float(margin.std()), 1e-9)
    m = (margin - middle) / width
    pos, neg = y.sum(), (1 - y).sum()
    target = np.where(y == 1, (pos + 1) / (pos + 2), 1 / (neg + 2))
    a, b = 1.0, 0.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a * m + b, -500, 500)))
        g, h = p - target, p * (1 - p) + 1e-6
        grad = np.array([(g * m).sum() + 1e-2 * a, g.sum()])
        hess = np.array([[(h * m * m).sum() + 1e-2, (h * m).sum()], [(h * m).sum(), h.sum()]])
        step = np.clip(np.linalg.solve(hess + 1e-9 * np.eye(2), grad), -0.5, 0.5)
        a, b = max(a - step[0], 1e-3), b - step[1]
        if np.abs(step).max() < 1e-7:
            break
    return float(a / width), float(b - a * middle / width)


def density(doc: np.ndarray, near: np.ndarray, words: np.ndarray) -> np.ndarray:
    """(documents x landmarks): similarities summed over the sentences, against the length of the document."""
    out = np.zeros((len(words), near.shape[1]))
    np.add.at(out, doc, near)
    return out / (1 + words[:, None] / DENSE)


def worst(doc: np.ndarray, margin: np.ndarray, n_docs: int, bias: float) -> np.ndarray:
    """The largest margin of a document's sentences, the bias where it has none."""
    out = np.full(n_docs, bias)
    np.maximum.at(out, doc, margin)
    return out


@dataclass
class ToxicModel:
    landmarks: list[bytes]
    #: The sentence machine, on similarities.
    weights: np.ndarray
    bias: float
    #: The document machine, on densities and the worst sentence (last).
    whole: np.ndarray
    whole_bias: float
    slope: float
    shift: float
    joined: np.ndarray | None = None
    undone: np.ndarray | None = None

    def scorer(self) -> Landmarks:
        return Landmarks(self.landmarks, self.joined, self.undone)

    def scores(self, marks: Landmarks, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        margin = np.zeros(len(offsets) - 1)
        if self.landmarks:
            doc, near, words = marks.sentences(lower_ascii(raw), offsets)
            near = near.astype(float)
            margin = density(doc, near, words) @ self.whole[:-1] + self.whole[-1] * worst(doc, near @ self.weights + self.bias, len(words), self.bias) + self.whole_bias
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -500, 500)))


def sentence_machine(x: np.ndarray, doc: np.ndarray, toxic: np.ndarray, bent: np.ndarray, pull: np.ndarray) -> np.ndarray:
    """Alternates between choosing the sentence of a toxic document that speaks most for its label and refitting."""
    bad = toxic[doc] == 1
    w = np.zeros(x.shape[1] + 1)
    for _ in range(4):
        order = np.lexsort((-pull, doc))
        top = order[np.concatenate(([True], doc[order][1:] != doc[order][:-1]))] if len(order) else order
        pos, neg = top[bad[top]], np.flatnonzero(~bad)
        n_blank = max(1, int((toxic == 0).sum()))
        xs = np.vstack((x[pos], bent, x[neg], np.zeros((1, x.shape[1]))))
        ys = np.concatenate((np.ones(len(pos) + len(bent)), -np.ones(len(neg) + 1)))
        ws = np.concatenate((np.ones(len(pos)), np.full(len(bent), BENT_WEIGHT), np.ones(len(neg)), [n_blank]))
        w = newton_svm(xs, ys, ws)
        pull = x @ w[:-1]
    return w


def fit(texts: list[bytes], toxic: np.ndarray) -> ToxicModel:
    """Train on whole documents and their labels."""
    share = float(toxic.mean()) if len(toxic) else 0.0
    if not 0 < share < 1:
        return ToxicModel([], np.zeros(0), 0.0, np.zeros(1), 0.0, 1.0, float(np.log((share + 1e-6) / (1 - share + 1e-6))))
    offsets = np.concatenate(([0], np.cumsum([len(t) for t in texts]))).astype(np.int64)
    raw = lower_ascii(np.frombuffer(b"".join(texts), np.uint8))
    strings = choose_landmarks(raw, offsets, toxic)
    give_back()
    plain = Landmarks(strings)
    marks = Landmarks(strings, unjoined(plain, raw, offsets, toxic), unbent(plain, raw, offsets, toxic))
    doc, near, words = [], [], []
    for lo, hi in slices(offsets, SLICE):
        d, x, n = marks.sentences(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        doc.append(d + lo)
        near.append(x)
        words.append(n)
    doc, near, words = np.concatenate(doc), np.concatenate(near).astype(float), np.concatenate(words)
    bent = bent_similarities(marks, raw, offsets, toxic)
    kernel = marks.gram_kernel().astype(float)
    values, vectors = np.linalg.eigh(kernel)
    keep = values > 1e-6
    nystroem = vectors[:, keep] / np.sqrt(values[keep])
    x, bent, pull = near @ nystroem, bent @ nystroem, near.sum(axis=1)
    # the document machine sees margins of sentence machines that did not learn from the document
    half = np.arange(len(toxic)) % 2
    margin = np.zeros(len(toxic))
    for k in (0, 1):
        other = half[doc] != k
        w = sentence_machine(x[other], doc[other], toxic, bent, pull[other])
        margin[half == k] = worst(doc, x @ w[:-1] + w[-1], len(toxic), w[-1])[half == k]
    w = sentence_machine(x, doc, toxic, bent, pull)
    weights, bias = nystroem @ w[:-1], float(w[-1])
    dense = density(doc, near, words) @ nystroem
    y = np.where(toxic == 1, 1.0, -1.0)
    v = newton_svm(np.hstack((dense, margin[:, None])), y, np.ones(len(y)))
    whole = np.concatenate((nystroem @ v[:-2], v[-2:-1]))
    slope, shift = logistic(dense @ v[:-2] + v[-2] * margin + v[-1], toxic.astype(float))
    return ToxicModel(strings, weights, bias, whole, float(v[-1]), slope, shift, marks.joined, marks.undone)


def fold(modulus: int) -> Column:
    return F.pmod(F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")), F.lit(modulus))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, usable: Column, most: int, most_bytes: int) -> DataFrame:
    """(doc_id, text, y) of a bounded sample: of each class the ``most`` usable labelled documents that hash first."""
    known = labels.filter(usable & F.col(label).isNotNull()).select(F.col("doc_id").alias("label_id"), F.col(label).cast("int").alias("y")).dropDuplicates(["label_id"])
    rank = F.xxhash64(F.lit(5), "label_id")
    picked = None
    for y in (0, 1):
        some = known.filter(F.col("y") == y).orderBy(rank, "label_id").limit(most)
        picked = some if picked is None else picked.unionAll(some)
    short = docs.select("doc_id", "text").filter(F.octet_length("text") <= most_bytes)
    return short.join(F.broadcast(picked), F.col("doc_id") == F.col("label_id")).select("doc_id", "text", "y")


def fit_in_task(rows: DataFrame, fit_on: Callable[[list[bytes], np.ndarray], object]) -> object:
    """Fit a model on a bounded sample inside one task, so that the driver holds the model only. Without any row there is
    no task, and the model of no rows is made here."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, tuple[bytes, int]] = {}
        for batch in batches:
            for d, t, y in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                seen[d] = (t.encode(), y)
        ordered = [seen[d] for d in sorted(seen)]
        model = fit_on([t for t, _ in ordered], np.array([y for _, y in ordered], np.int64))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(model)], pa.binary())], names=["model"])

    arrow_rows(rows.sparkSession)
    found = rows.repartition(1).mapInArrow(tidy(run), "model binary").first()
    return pickle.loads(found.model) if found is not None else fit_on([], np.zeros(0, np.int64))


def train(docs: DataFrame, labels: DataFrame) -> ToxicModel:
    """A model from the rows that are not held out (crc32 of doc_id mod 5 is not 0)."""
    return fit_in_task(training_rows(docs, labels, "toxic", fold(5) != 0, MOST_TRAIN, MOST_BYTES), fit)


def toxicity_scores(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """Rows (doc_id, score)."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks = model.scorer()
        for batch in batches:
            raw, offsets = text_buffers(batch.column(1))
            for lo, hi in slices(offsets, SLICE):
                score = model.scores(marks, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(score)], names=["doc_id", "score"])

    arrow_rows(docs.sparkSession)
    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, score double")


def drop_toxic(docs: DataFrame, model: ToxicModel, threshold: float = 0.5) -> DataFrame:
    """The documents that score below the threshold, with all their columns."""
    state: dict[str, Landmarks] = {}

    def change(column):
        marks = state.setdefault("marks", model.scorer()) if "marks" not in state else state["marks"]
        raw, offsets = text_buffers(column)
        parts = [model.scores(marks, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]) for lo, hi in slices(offsets, SLICE)]
        return (np.concatenate(parts) if parts else np.zeros(0)) < threshold, None

    return with_text(docs, change, state.clear)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity_scores(docs, train(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (fold(5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
