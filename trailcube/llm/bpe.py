"""BPE by a compiled tokenization automaton.

Compilation. Start from an automaton whose states are the single symbols and in which every symbol may follow every
other. Merges are then taken in order of rank, one gadget each. The gadget of a merge (a, b) -> c adds the state c and
fixes from then on that b never directly follows a where this merge would have fired. What decides that is which
states can be seen at the end of a token before it was completed (its exits: c itself, and what b exposes, each with
the rank that closes it) and at its start (its entries: c, and what a exposes). So a gadget adds two short rows, made
from the rows of a and b alone. An arc x -> y exists unless some exit of x and some entry of y form a merge that ranks
before both are closed; of equal ranks the leftmost fires first. The automaton is deterministic on words: of the
tokens that end at a place, exactly one has an arc from the state that its start carries.

Encoding runs table-driven transitions over all distinct words of a batch at once, position by position: a goto table
over symbols walks the vocabulary, the arc table (a direct-mapped memory of decided arcs) picks the one token that may
follow, and a backward pass reads the words' token rows. Words are remembered between batches in bounded caches.
Decoding emits the label (the bytes) of each arc.

Cases. Null text: as empty, no ids. Very long words take a scalar walk of the same tables. The texts of special tokens
become their ids, as the tokenizers library does. Repeated rows and extra columns have no effect; an empty table gives
an empty result.
"""

from __future__ import annotations

import hashlib
import json
import unicodedata
from collections.abc import Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame, SparkSession

from trailcube.llm.common import arrow_rows, table, tidy
from trailcube.llm.textscan import HashRows, slices, span_hashes, text_buffers, word_spans

NEVER = np.int64(1 << 40)
LONG_WORD = 192
#: Bounds of what a worker remembers; beyond them it starts afresh.
MOST_CHUNKS, MOST_WORDS = 600_000, 100_000
#: New chunks that are split and coded together, and bytes of text that are looked at together.
LEARN_STEP, SLICE = 30_000, 1_000_000

# The pre-splitting patterns of the two public tokenizer files.
SPACE = r"\t-\r \x85\xa0  -     　"
BYTE_PATTERN = rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{SPACE}\p{{L}}\p{{N}}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+"
WORD_PATTERN = rf"'s|'t|'re|'ve|'m|'ll|'d|[\p{{L}}]+|[\p{{N}}]|[^{SPACE}\p{{L}}\p{{N}}]+"


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 stands for itself, the other
    bytes take the code points from 256 on, in order."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class IntTable:
    """Open addressing from 64-bit keys to ints, read by whole arrays; -1 where a key is missing."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(8, int(len(keys)).bit_length() + 2)
        self.mask = np.int64((1 << self.bits) - 1)
        self.keys = np.full(1 << self.bits, -1, np.int64)
        self.values = np.full(1 << self.bits, -1, np.int32)
        left = np.arange(len(keys))
        at = self._home(keys)
        while len(left):
            _, first = np.unique(at[left], return_index=True)
            mine = left[first]
            mine = mine[self.keys[at[mine]] == -1]
            self.keys[at[mine]], self.values[at[mine]] = keys[mine], values[mine]
            left = left[self.keys[at[left]] != keys[left]]
            taken = left[self.keys[at[left]] != -1]
            at[taken] = (at[taken] + 1) & self.mask

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def get(self, keys: np.ndarray) -> np.ndarray:
        at = self._home(keys)
        found = self.keys[at]
        out = np.where(found == keys, self.values[at], -1)
        left = np.flatnonzero((found != keys) & (found != -1))
        at = at[left]
        while len(left):
            at = (at + 1) & self.mask
            found = self.keys[at]
            hit = found == keys[left]
            out[left[hit]] = self.values[at[hit]]
            on = ~hit & (found != -1)
            left, at = left[on], at[on]
        return out


class MergeAutomaton:
    """Compiled merges over symbols 0..511: a byte, plus 256 where it ends a word of a vocabulary with word ends."""

    def __init__(self, path: str):
        spec = json.load(open(path, encoding="utf-8"))
        model = spec["model"]
        self.word_end = model.get("end_of_word_suffix") or ""
        self.specials = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        alphabet, vocab = byte_alphabet(), model["vocab"]
        self.n = max(max(vocab.values()), *self.specials.values()) + 1
        end = len(self.word_end)
        spelled: list[tuple[int, ...]] = [()] * self.n
        self.labels = [b""] * self.n
        for token, i in vocab.items():
            final = bool(end) and token.endswith(self.word_end) and len(token) > end
            raw = [alphabet[ch] for ch in (token[:-end] if final else token)] if all(ch in alphabet for ch in (token[:-end] if final else token)) else []
            self.labels[i] = bytes(raw)
            spelled[i] = tuple(raw[:-1]) + (raw[-1] + 256,) if final and raw else tuple(raw)
        for token, i in self.specials.items():
            self.labels[i] = token.encode()
        self._compile(vocab, model["merges"])
        made = np.zeros(self.n, bool)
        made[[i for i, s in enumerate(spelled) if len(s) == 1]] = True
        made[self.result] = True
        self._goto_table(spelled, made)
        self.arc_bits = 20
        self.arc_key = np.full(1 << self.arc_bits, -1, np.int64)
        self.arc_ok = np.zeros(1 << self.arc_bits, bool)

    def _compile(self, vocab: dict[str, int], merges: list) -> None:
        exits = [[(i, NEVER)] for i in range(self.n)]
        entries = [[(i, NEVER)] for i in range(self.n)]
        keys, self.result = np.empty(len(merges), np.int64), np.empty(len(merges), np.int64)
        for rank, pair in enumerate(merges):
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            a, b = vocab[left], vocab[right]
            c = vocab[left.removesuffix(self.word_end) + right if self.word_end and left.endswith(self.word_end) else left + right]
            exits[c] = [(c, NEVER), *((t, min(cap, rank)) for t, cap in exits[b])]
            entries[c] = [(c, NEVER), *((t, min(cap, rank)) for t, cap in entries[a])]
            keys[rank], self.result[rank] = a << 20 | b, c
        self.merge_rank = IntTable(keys, np.arange(len(merges), dtype=np.int32))
        self.exits, self.entries = (self._padded(x) for x in (exits, entries))

    def _padded(self, rows: list[list[tuple[int, int]]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        width = max(map(len, rows))
        token, cap = np.zeros((len(rows), width), np.int64), np.full((len(rows), width), -1, np.int64)
        for i, row in enumerate(rows):
            for j, (t, c) in enumerate(row):
                token[i, j], cap[i, j] = t, c
        return token, cap, np.array([len(r) for r in rows])

    def _goto_table(self, spelled: list[tuple[int, ...]], made: np.ndarray) -> None:
        nodes: dict[tuple[int, int], int] = {}
        at_node = [-1]
        for token, symbols in enumerate(spelled):
            if not symbols or not made[token]:
                continue
            node = 0
            for s in symbols:
                nxt = nodes.get((node, s))
                if nxt is None:
                    nxt = nodes[node, s] = len(at_node)
                    at_node.append(-1)
                node = nxt
            at_node[node] = token
        self.goto_map = nodes
        self.goto = IntTable(np.array([n << 9 | s for n, s in nodes], np.int64), np.fromiter(nodes.values(), np.int32, len(nodes)))
        self.token_at = np.array(at_node, np.int64)

    def _decide(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Whether the arc x -> y exists, from exits and entries."""
        (xt, xc, xn), (yt, yc, yn) = self.exits, self.entries
        ok = np.ones(len(x), bool)
        for i in range(int(xn[x].max(initial=0))):
            for j in range(int(yn[y].max(initial=0))):
                on = np.flatnonzero(ok & (xn[x] > i) & (yn[y] > j))
                if not len(on):
                    continue
                rank = self.merge_rank.get(xt[x[on], i] << 20 | yt[y[on], j]).astype(np.int64)
                ok[on[(rank >= 0) & (rank < xc[x[on], i]) & (rank <= yc[y[on], j])]] = False
        return ok

    def arcs(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        key = x << 20 | y
        at = ((key.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - self.arc_bits)).astype(np.int64)
        ok = self.arc_ok[at]
        new = np.flatnonzero(self.arc_key[at] != key)
        if len(new):
            fresh, back = np.unique(key[new], return_inverse=True)
            told = self._decide(fresh >> 20, fresh & 0xFFFFF)
            ok[new] = told[back]
            self.arc_key[at[new]], self.arc_ok[at[new]] = key[new], ok[new]
        return ok

    def encode_words(self, words: list[bytes]) -> list[bytes]:
        """Ids of each word (not empty) as little-endian 32-bit integers."""
        out: list[bytes] = [b""] * len(words)
        short = [k for k, w in enumerate(words) if len(w) <= LONG_WORD]
        for k, w in enumerate(words):
            if len(w) > LONG_WORD:
                out[k] = self._walk(w)
        for lo in range(0, len(short), 40_000):
            part = short[lo : lo + 40_000]
            for k, ids in zip(part, self._sweep([words[k] for k in part]), strict=True):
                out[k] = ids
        return out

    def _sweep(self, words: list[bytes]) -> list[bytes]:
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        order = np.argsort(-sizes, kind="stable")
        sizes = sizes[order]
        symbols = np.frombuffer(b"".join(words[k] for k in order), np.uint8).astype(np.int64)
        start = np.concatenate(([0], np.cumsum(sizes)[:-1]))
        if self.word_end:
            symbols[start + sizes - 1] += 256
        base = start + np.arange(len(words))  # each word has sizes + 1 places
        last = np.full(len(symbols) + len(words), -1, np.int64)
        came = np.zeros(len(last), np.int32)
        for s in range(int(sizes[0])):
            live = np.arange(np.searchsorted(-sizes, -s, side="left"))  # longer than s: a prefix of the order
            state = last[base[live] + s]
            if s:
                on = state >= 0
                live, state = live[on], state[on]
            node, length = np.zeros(len(live), np.int64), 0
            while len(live):
                node = self.goto.get(node << 9 | symbols[start[live] + s + length]).astype(np.int64)
                length += 1
                on = node >= 0
                live, state, node = live[on], state[on], node[on]
                token = self.token_at[node]
                can = np.flatnonzero(token >= 0)
                if s and len(can):
                    can = can[self.arcs(state[can], token[can])]
                to = base[live[can]] + s + length
                last[to], came[to] = token[can], length
                on = sizes[live] > s + length
                live, state, node = live[on], state[on], node[on]
        steps, at, who = [], base + sizes, np.arange(len(words))
        counts = np.zeros(len(words), np.int64)
        while len(who):
            steps.append((who, last[at]))
            counts[who] += 1
            at = at - came[at]
            on = at > base[who]
            who, at = who[on], at[on]
        first = np.concatenate(([0], np.cumsum(counts)))
        ids = np.empty(first[-1], "<u4")
        for k, (who, token) in enumerate(steps):
            ids[first[who] + counts[who] - 1 - k] = token
        raw, back = ids.tobytes(), np.empty(len(words), np.int64)
        back[order] = np.arange(len(words))
        lo, hi = (first[:-1] * 4)[back].tolist(), (first[1:] * 4)[back].tolist()
        return [raw[a:b] for a, b in zip(lo, hi, strict=True)]

    def _walk(self, word: bytes) -> bytes:
        """One long word, place by place, over the same tables."""
        symbols = list(word)
        if self.word_end:
            symbols[-1] += 256
        n = len(symbols)
        last, came = [-1] * (n + 1), [0] * (n + 1)
        decided: dict[tuple[int, int], bool] = {}
        for s in range(n):
            if s and last[s] < 0:
                continue
            node, k = 0, s
            while k < n and (node := self.goto_map.get((node, symbols[k]), -1)) >= 0:
                k += 1
                token = int(self.token_at[node])
                if token < 0:
                    continue
                ok = True
                if s:
                    pair = (last[s], token)
                    if pair not in decided:
                        decided[pair] = bool(self.arcs(np.array([pair[0]]), np.array([pair[1]]))[0])
                    ok = decided[pair]
                if ok:
                    last[k], came[k] = token, k - s
        ids, at = [], n
        while at:
            ids.append(last[at])
            at -= came[at]
        return np.array(ids[::-1], "<u4").tobytes()

    def decode(self, ids: bytes) -> str:
        labels = self.labels
        return b"".join([labels[i] for i in np.frombuffer(ids, "<u4").tolist()]).decode("utf-8", "replace")


class TextEncoder:
    """Whole texts to ids. Blank-separated chunks are found and hashed by array operations and looked up in a table of
    chunks met before; only new chunks are split by the pattern and run through the automaton. Texts with special
    tokens or with white space beyond ASCII are split by the pattern as a whole."""

    def __init__(self, path: str, pattern: str, drops_space: bool, most_chunks: int = MOST_CHUNKS):
        self.automaton = MergeAutomaton(path)
        self.find = regex.compile(pattern).findall
        self.find_lines = regex.compile("\n|" + pattern).findall
        self.drops_space, self.most_chunks = drops_space, most_chunks
        self.wide_blank = regex.compile(rf"[{SPACE}--[\t-\r ]]", regex.V1).search
        self.special = regex.compile("(" + "|".join(map(regex.escape, self.automaton.specials)) + ")") if self.automaton.specials else None
        self.forget()

    def forget(self) -> None:
        self.table, self.words = HashRows(), {}
        self.ids, self.used = np.zeros(1 << 16, np.uint32), 0
        self.first, self.size, self.rows = np.zeros(1 << 15, np.int64), np.zeros(1 << 15, np.int64), 0

    def _prepared(self, text: str) -> str:
        """Word-end vocabularies: composed, lower case (letter by letter)."""
        return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower() if self.drops_space else text

    def _ids_of(self, words: list[str]) -> list[bytes]:
        if len(self.words) > MOST_WORDS:
            self.words = {}
        new = [w for w in set(words) if w not in self.words]
        self.words.update(zip(new, self.automaton.encode_words([w.encode() for w in new]), strict=True))
        return [self.words[w] for w in words]

    def encode_whole(self, text: str) -> bytes:
        """One text without the table of chunks."""
        out = []
        for piece in self.special.split(text) if self.special else [text]:
            if piece in self.automaton.specials:
                out.append(self.automaton.specials[piece].to_bytes(4, "little"))
            else:
                out += self._ids_of(self.find(self._prepared(piece)))
        return b"".join(out)

    def _chunks(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Spans of chunks in order. Where blanks count, a blank before a word belongs to the word; of the other white
        space before a word the last character stands alone, and so does the run before it."""
        starts, ends, first = word_spans(raw, offsets)
        if self.drops_space:
            return starts, ends
        doc = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
        from_doc = offsets[:-1][doc]
        before = np.concatenate(([0], ends[:-1]))[: len(starts)]
        before = np.maximum(before, from_doc)
        led = (starts > from_doc) & (raw[np.maximum(starts - 1, 0)] == 32)
        opens = starts - led
        lone = (opens > before) & ~led
        run_end = np.where(lone, opens - 1, opens)
        run = run_end > before
        closed = np.where(first[1:] > first[:-1], ends[np.maximum(first[1:] - 1, 0)] if len(ends) else 0, offsets[:-1])
        tail = closed < offsets[1:]
        at = np.concatenate((before[run], run_end[lone], opens, closed[tail]))
        to = np.concatenate((run_end[run], opens[lone], ends, offsets[1:][tail]))
        order = np.argsort(at, kind="stable")
        return at[order], to[order]

    def _learn(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray) -> None:
        data = raw.tobytes()
        texts = [data[a:b].decode() for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
        blank = [t.isspace() for t in texts]
        found = self.find_lines(self._prepared("\n".join([t for t, gap in zip(texts, blank, strict=True) if not gap])))
        ids = iter(self._ids_of(found))
        joined: list[bytes] = []
        part: list[bytes] = []
        for word, got in zip(found, ids, strict=True):
            if word == "\n":
                joined.append(b"".join(part))
                part = []
            else:
                part.append(got)
        joined.append(b"".join(part))
        rest, gaps = iter(joined), iter(self._ids_of([t for t, gap in zip(texts, blank, strict=True) if gap]))
        got = [next(gaps) if gap else next(rest) for gap in blank]
        flat = np.frombuffer(b"".join(got), "<u4")
        size = np.fromiter(map(len, got), np.int64, len(got)) // 4
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros_like(self.ids)))
        while self.rows + len(got) > len(self.first):
            self.first, self.size = (np.concatenate((x, np.zeros_like(x))) for x in (self.first, self.size))
        self.ids[self.used : self.used + len(flat)] = flat
        rows = np.arange(self.rows, self.rows + len(got))
        self.first[rows], self.size[rows] = self.used + np.cumsum(size) - size, size
        self.table.put(hashes, rows.astype(np.int32))
        self.used, self.rows = self.used + len(flat), self.rows + len(got)

    def encode(self, raw: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
        """Ids (uint32) of each text of a byte buffer."""
        if self.rows > self.most_chunks:
            self.forget()
        slow: dict[int, bytes] = {}
        hard = (raw == 0xC2) | ((raw >= 0xE1) & (raw <= 0xE3))
        hard[:-1] |= (raw[:-1] == 0x3C) & (raw[1:] == 0x7C)
        for d in np.unique(np.searchsorted(offsets, np.flatnonzero(hard), side="right") - 1).tolist():
            text = raw[offsets[d] : offsets[d + 1]].tobytes().decode()
            if (self.special and "<|" in text and self.special.search(text)) or self.wide_blank(text):
                slow[d] = self.encode_whole(text)
        starts, ends = self._chunks(raw, offsets)
        if slow:  # their chunks may hold or end in wide blanks, which the table of chunks knows nothing of
            doc = np.searchsorted(offsets, starts, side="right") - 1
            quick = ~np.isin(doc, np.fromiter(slow, np.int64, len(slow)))
            starts, ends = starts[quick], ends[quick]
        hashes = span_hashes(raw, starts, ends)
        rows = self.table.get(hashes)
        new = np.flatnonzero(rows < 0)
        if len(new):
            fresh, first = np.unique(hashes[new], return_index=True)
            for lo in range(0, len(fresh), LEARN_STEP):
                part = new[first[lo : lo + LEARN_STEP]]
                self._learn(raw, starts[part], ends[part], fresh[lo : lo + LEARN_STEP])
            rows[new] = self.table.get(hashes[new])
        size = self.size[rows]
        upto = np.concatenate(([0], np.cumsum(size)))
        ids = self.ids[np.repeat(self.first[rows] - upto[:-1], size) + np.arange(upto[-1])]
        bounds = upto[np.searchsorted(starts, offsets)]
        return [np.frombuffer(slow[d], "<u4") if d in slow else ids[bounds[d] : bounds[d + 1]] for d in range(len(offsets) - 1)]

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian 32-bit integers."""
        data = [t.encode() for t in texts]
        offsets = np.concatenate(([0], np.cumsum([len(t) for t in data]))).astype(np.int64)
        raw = np.frombuffer(b"".join(data), np.uint8)
        return [x.astype("<u4").tobytes() for x in self.encode(raw, offsets)]


_ENCODERS: dict[tuple[str, bool], TextEncoder] = {}


def encoder(path: str, drops_space: bool) -> TextEncoder:
    """One encoder for each worker process and vocabulary."""
    key = (path, drops_space)
    if key not in _ENCODERS:
        _ENCODERS[key] = TextEncoder(path, WORD_PATTERN if drops_space else BYTE_PATTERN, drops_space)
    return _ENCODERS[key]


def vocabulary(name: str) -> str:
    from trailcube import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def encode_decode(docs: DataFrame, path: str, keep_ids: bool = False) -> DataFrame:
    """Rows (doc_id, n_tokens, ids_sha256, decoded_sha256 [, ids]) by the automaton of the byte-level vocabulary at
    ``path``; ids, where asked for, as an array."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path, False)
        for batch in batches:
            raw, offsets = text_buffers(batch.column(1))
            for lo, hi in slices(offsets, SLICE):
                ids = enc.encode(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                data = [x.astype("<u4").tobytes() for x in ids]
                cols = [
                    batch.column(0).slice(lo, hi - lo),
                    pa.array([len(x) for x in ids], pa.int64()),
                    pa.array([hashlib.sha256(x).hexdigest() for x in data], pa.string()),
                    pa.array([hashlib.sha256(enc.automaton.decode(x).encode("utf-8", "replace")).hexdigest() for x in data], pa.string()),
                ]
                if keep_ids:
                    cols.append(pa.array([x.astype(np.int64) for x in ids], pa.list_(pa.int64())))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids"][: len(cols)])

    arrow_rows(docs.sparkSession)
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<long>" * keep_ids
    return docs.select("doc_id", "text").mapInArrow(tidy(run, lambda: encoder(path, False).forget()), schema)


def op9_bpe_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))
