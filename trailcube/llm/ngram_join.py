"""N-gram Jaccard join over prefix trees.

Every document is the set of its distinct five-word shingles. Equal sets collapse to one class first. All sets share
one global order: shingles that are frequent in a bounded sample come last, the rest stand by how common their words are
in that sample, those of rare words first, then by hash (any order is right; this one keeps prefixes selective: by hash
alone, shingles of common words meet by chance in a share of the prefixes that grows with the corpus, and every set is
sent to ever more others). Two sets that reach the threshold share one of their first
``n - need + 1`` shingles, so sets are dealt to buckets by the shingles of that prefix, packed as arrays.

A set leaves the buckets in which it can have no partner: partners share as many buckets as the set asks for, so every
set counts in how many of its buckets there is a mate of each of 64 colours (a hash of the mate), and a bucket without a
mate of a colour that reaches the asked number is no use to it. That is linear in the rows of the buckets, drops no link,
and takes away what meets by chance, which grows faster than the corpus; a second round has other colours.

Buckets are gathered around their leader, the class of the bucket that meets most others, into communities; a pair of
bucket mates is together in one community at least. In communities of more than CHUNK sets every member is first held
against the leader alone; buckets that are one component then are done, and only members outside the leader's component
are held against all, chunk by chunk, so a group of near copies costs work in proportion to its members. A task counts common prefix shingles of its sets, which with the lengths behind the prefixes
bounds the overlap, and runs the rest on a prefix tree: the ordered sets form a trie (shared beginnings are stored and
matched once), a set walks down it with the overlap so far, and a subtree is left as soon as that overlap and the
remaining lengths cannot reach the threshold, or when all of it is linked to the walking set already. Only forest
edges leave a task, so a group of near copies is never expanded into its pairs and no link between different
components is lost.

Cases. Null or empty text, or white space only: no shingles, linked with nothing. Fewer than five words: the whole
sequence is the one shingle. Ties and repeated rows: equal rows get equal results. Hash collisions (64 bits for a
class, 48 for a shingle of one document) are taken as equal. Empty table: empty result. Only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import Scratch, arrow_rows, components, free_shuffles, hot_split, table, tidy
from trailcube.llm.textscan import GRADE_BITS, GRADED_DOCS, GRAM_BITS, GRAM_MASK, WORD_BITS, lower_ascii, mix, set_marks, shingle_sets, slices, span_hashes, text_buffers, word_cells, word_spans

WIDTH = 5
#: Threshold: NUM / DEN.
NUM, DEN = 3, 4
#: Documents whose shingles decide which ones count as frequent, and in how many of these a frequent one occurs.
SAMPLE_DOCS, SAMPLE_HITS, MOST_FREQUENT = 8192, 4, 1_000_000
#: Prefix shingles in one packed bucket group, and in one map-side flush.
GROUP_TOKENS, FLUSH_TOKENS = 1_000_000, 2_000_000
#: A prefix is stretched by n / STRETCH shingles, and partners share as many in their prefixes.
STRETCH = 10
#: Sets of one chunk of a community, and of one part that is held against the leader; below FEW the trie alone decides.
CHUNK, STAR, FEW = 1024, 256, 6
FILTER_BITS = 24
#: Common shingles that a set asks for fit into a short.
MOST_ASKED = (1 << 15) - 1


def set_rows(docs: DataFrame, levels: np.ndarray) -> DataFrame:
    """(doc_id, n, sid): set size and class mark of every document."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = text_buffers(batch.column(1))
            for lo, hi in slices(offsets, most=GRADED_DOCS):
                grams, at = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], WIDTH, levels)
                cols = [batch.column(0).slice(lo, hi - lo), pa.array(np.diff(at), pa.int64()), pa.array(set_marks(grams & GRAM_MASK, at).view(np.int64))]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n", "sid"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, n long, sid long")


def sampled(docs: DataFrame, n_docs: int) -> DataFrame:
    every = max(1, n_docs // SAMPLE_DOCS)
    return docs.filter(F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(every)) == 0).select("text")


def frequent_shingles(some: DataFrame) -> np.ndarray:
    """Shingles of SAMPLE_HITS or more of the documents (sorted); MOST_FREQUENT at most."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = text_buffers(batch.column(0))
            for lo, hi in slices(offsets):
                grams, _ = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], WIDTH)
                seen, hits = np.unique(grams, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(seen.astype(np.int64)), pa.array(hits)], names=["gram", "hits"])

    counts = some.mapInArrow(tidy(run), "gram long, hits long").groupBy("gram").agg(F.sum("hits").alias("hits")).filter(F.col("hits") >= SAMPLE_HITS)
    rows = counts.orderBy(F.desc("hits"), "gram").limit(MOST_FREQUENT).select("gram").toPandas()
    return np.sort(rows["gram"].to_numpy(np.int64))


def word_levels(some: DataFrame) -> np.ndarray:
    """How common the words of each cell are in the documents: 0 for fewer than four occurrences, then one more for each doubling."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = text_buffers(batch.column(0))
            for lo, hi in slices(offsets):
                part = lower_ascii(raw[offsets[lo] : offsets[hi]])
                starts, ends, _ = word_spans(part, offsets[lo : hi + 1] - offsets[lo])
                cells, hits = np.unique(word_cells(span_hashes(part, starts, ends)), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(cells), pa.array(hits)], names=["cell", "hits"])

    counts = some.mapInArrow(tidy(run), "cell long, hits long").groupBy("cell").agg(F.sum("hits").alias("hits")).filter("hits >= 4").toPandas()
    out = np.zeros(1 << WORD_BITS, np.uint8)
    out[counts["cell"].to_numpy(np.int64)] = np.minimum(16, np.log2(counts["hits"].to_numpy(np.float64)).astype(np.int64) - 1)
    return out


class GlobalOrder:
    """The order of shingles: frequent ones last, those of rare words first, then by hash."""

    def __init__(self, frequent: np.ndarray, levels: np.ndarray):
        self.levels = levels
        self.frequent = frequent.astype(np.uint64)
        self.sieve = np.zeros(1 << 22, bool)
        self.sieve[(self.frequent & np.uint64((1 << 22) - 1)).astype(np.int64)] = True

    def is_frequent(self, grams: np.ndarray) -> np.ndarray:
        out = np.zeros(len(grams), bool)
        if len(self.frequent):
            maybe = np.flatnonzero(self.sieve[(grams & np.uint64((1 << 22) - 1)).astype(np.int64)])
            at = np.minimum(np.searchsorted(self.frequent, grams[maybe]), len(self.frequent) - 1)
            out[maybe] = self.frequent[at] == grams[maybe]
        return out

    def sets(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Marks, order keys (ascending in each set) and offsets of the sets of up to GRADED_DOCS documents."""
        graded, at = shingle_sets(raw, offsets, WIDTH, self.levels)
        grams = graded & GRAM_MASK
        sid = set_marks(grams, at).view(np.int64)
        late = self.is_frequent(grams)
        if late.any():
            bits = np.uint64(GRAM_BITS + GRADE_BITS)
            doc = np.repeat(np.arange(len(at) - 1, dtype=np.uint64), np.diff(at))
            graded = np.sort(doc << (bits + np.uint64(1)) | late.astype(np.uint64) << bits | graded) & np.uint64((1 << GRAM_BITS + GRADE_BITS + 1) - 1)
        return sid, graded.astype(np.int64), at


def need(n: np.ndarray) -> np.ndarray:
    """Least overlap of a set of n with any partner."""
    return -(-n * NUM // DEN)


def stretch(n: np.ndarray) -> np.ndarray:
    """How many common shingles a set of n asks of its prefix, which is longer by as many."""
    return np.maximum(1, n // STRETCH)


def asked(n: np.ndarray) -> np.ndarray:
    """Common prefix shingles that any partner of a set of n asks for at least; MOST_ASKED stands for more, too."""
    return np.minimum(np.maximum(1, need(n) // STRETCH), MOST_ASKED).astype(np.uint16)


def mates(first: np.ndarray, sids: np.ndarray, seed: int) -> np.ndarray:
    """The colours of the other sets of its bucket, as bits, for every row; first: where buckets open."""
    colour = mix(sids.view(np.uint64) + np.uint64(seed)) >> np.uint64(58)
    bit = np.uint64(1) << colour
    every = np.bitwise_or.reduceat(bit, first)
    bucket = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(sids))))
    _, at, count = np.unique(bucket * 64 + colour.astype(np.int64), return_inverse=True, return_counts=True)
    return np.where(count[at] > 1, every[bucket], every[bucket] & ~bit).view(np.int64)


def useful(first: np.ndarray, ask: np.ndarray, mates: np.ndarray) -> np.ndarray:
    """Whether a set may have a partner in its bucket, for every row; first: where sets open."""
    bits = np.unpackbits(mates.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    reached = np.add.reduceat(bits, first, axis=0, dtype=np.int64) >= ask[first][:, None]
    colours = np.packbits(reached, axis=1, bitorder="little").view(np.int64).ravel()
    return (mates & np.repeat(colours, np.diff(np.append(first, len(mates))))) != 0


def whole_groups(batches: Iterator, key: int) -> Iterator[tuple[np.ndarray, list[np.ndarray]]]:
    """Columns of batches that are sorted by one of them, cut so that no key is torn, and where the keys open."""
    held: list[list[np.ndarray]] = []

    def joined() -> tuple[np.ndarray, list[np.ndarray]]:
        cols = [np.concatenate(x) for x in zip(*held, strict=True)]
        return np.flatnonzero(np.concatenate(([True], cols[key][1:] != cols[key][:-1]))), cols

    for batch in batches:
        if not batch.num_rows:
            continue
        now = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        k = now[key]
        if held and k[-1] == held[0][key][0]:
            held.append(now)
            continue
        cut = int(np.flatnonzero(k != k[-1])[-1]) + 1 if k[0] != k[-1] else 0
        if cut:
            held.append([c[:cut] for c in now])
        if held:
            yield joined()
        held = [[c[cut:] for c in now]]
    if held:
        yield joined()


def with_partners(rows: DataFrame) -> DataFrame:
    """(bucket, sid, ask, hits) without the rows of no use; hits: rows that the set keeps. rows: (bucket, sid, ask, mates)."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for first, (bucket, sid, ask, seen) in whole_groups(batches, 1):
            keep = useful(first, ask, seen)
            hits = np.repeat(np.add.reduceat(keep, first, dtype=np.int64), np.diff(np.append(first, len(sid))))
            yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in (bucket, sid, ask, hits)], names=["bucket", "sid", "ask", "hits"])

    return rows.repartition("sid").sortWithinPartitions("sid").mapInArrow(tidy(run), "bucket long, sid long, ask short, hits long")


def met_again(rows: DataFrame, seed: int) -> DataFrame:
    """(bucket, sid, ask, mates) of the buckets that still have two classes; rows: with_partners."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for first, (bucket, sid, ask) in whole_groups(batches, 0):
            seen = mates(first, sid, seed)
            keep = np.repeat(np.diff(np.append(first, len(sid))) > 1, np.diff(np.append(first, len(sid))))
            yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in (bucket, sid, ask, seen)], names=["bucket", "sid", "ask", "mates"])

    rows = rows.select("bucket", "sid", "ask").repartition("bucket").sortWithinPartitions("bucket")
    return rows.mapInArrow(tidy(run), "bucket long, sid long, ask short, mates long")


def led(rows: DataFrame) -> DataFrame:
    """(bucket, sid, leader) of the buckets that still have two classes. The leader of a bucket is its class with the most hits."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for first, (bucket, sid, hits) in whole_groups(batches, 0):
            size = np.diff(np.append(first, len(sid)))
            at = np.repeat(np.arange(len(first)), size)
            leader = np.repeat(sid[np.lexsort((sid, hits, at))[first + size - 1]], size)
            keep = np.repeat(size > 1, size)
            yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in (bucket, sid, leader)], names=["bucket", "sid", "leader"])

    rows = rows.select("bucket", "sid", "hits").repartition("bucket").sortWithinPartitions("bucket")
    return rows.mapInArrow(tidy(run), "bucket long, sid long, leader long")


def bucket_rows(docs: DataFrame, frequent: np.ndarray, levels: np.ndarray, n_groups: int) -> DataFrame:
    """(bucket, sid, ask, mates) for every prefix shingle that two or more classes share."""
    import pyarrow as pa

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        count = 0

        def flush() -> pa.RecordBatch:
            tokens, sids, asks = (np.concatenate(x) for x in zip(*held, strict=True))
            spread = mix(tokens.astype(np.uint64))
            group = ((spread >> np.uint64(32)) % np.uint64(n_groups)).astype(np.uint16 if n_groups < 1 << 16 else np.uint32)
            order = np.argsort(group, kind="stable")
            group, short, sids, asks = group[order], spread[order].astype(np.uint32), sids[order], asks[order]
            lo = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
            cuts = [*lo.tolist(), len(group)]
            cols = [
                pa.array(group[lo].astype(np.int64)),
                pa.array([short[a:b].tobytes() for a, b in zip(cuts, cuts[1:], strict=False)], pa.binary()),
                pa.array([sids[a:b].tobytes() for a, b in zip(cuts, cuts[1:], strict=False)], pa.binary()),
                pa.array([asks[a:b].tobytes() for a, b in zip(cuts, cuts[1:], strict=False)], pa.binary()),
            ]
            return pa.RecordBatch.from_arrays(cols, names=["grp", "tokens", "sids", "asks"])

        order_of = GlobalOrder(frequent, levels)
        for batch in batches:
            raw, offsets = text_buffers(batch.column(0))
            for lo, hi in slices(offsets, most=GRADED_DOCS):
                sid, keys, at = order_of.sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                _, one = np.unique(sid, return_index=True)
                n = np.diff(at)[one]
                size = prefix_sizes(n)
                at_token = np.repeat(at[:-1][one] - np.cumsum(size) + size, size) + np.arange(size.sum())
                held.append((keys[at_token], np.repeat(sid[one], size), np.repeat(asked(n), size)))
                count += len(at_token)
                if count >= FLUSH_TOKENS:
                    yield flush()
                    held, count = [], 0
        if count:
            yield flush()

    def meet(rows: pa.Table) -> pa.Table:
        group = rows.column("grp")[0].as_py()
        tokens = np.concatenate([np.frombuffer(x.as_py(), np.uint32) for x in rows.column("tokens")])
        sids = np.concatenate([np.frombuffer(x.as_py(), np.int64) for x in rows.column("sids")])
        asks = np.concatenate([np.frombuffer(x.as_py(), np.uint16) for x in rows.column("asks")])
        order = np.lexsort((sids, tokens))
        tokens, sids, asks = tokens[order], sids[order], asks[order]
        new = np.ones(len(tokens), bool)
        new[1:] = (tokens[1:] != tokens[:-1]) | (sids[1:] != sids[:-1])
        tokens, sids, asks = tokens[new], sids[new], asks[new]
        alone = np.ones(len(tokens) + 1, bool)
        alone[1:-1] = tokens[1:] != tokens[:-1]
        shared = ~(alone[:-1] & alone[1:])
        first = np.flatnonzero(alone[:-1][shared])
        tokens, sids, asks = tokens[shared], sids[shared], asks[shared]
        bucket = (np.int64(group) << np.int64(32)) | tokens.astype(np.int64)
        return pa.table({"bucket": bucket, "sid": sids, "ask": asks.astype(np.int16), "mates": mates(first, sids, 0) if len(first) else sids})

    packed = docs.select("text").mapInArrow(tidy(deal), "grp long, tokens binary, sids binary, asks binary")
    return packed.groupBy("grp").applyInArrow(meet, "bucket long, sid long, ask short, mates long")


def active_filter(sids: DataFrame) -> np.ndarray:
    """A bit map over the leading bits of the marks: of fixed size, so it can be sent anywhere; it only ever lets too
    many marks through."""
    at = F.shiftrightunsigned("sid", 64 - FILTER_BITS)
    words = sids.groupBy(F.shiftright(at, 6).alias("word")).agg(F.expr(f"bit_or(shiftleft(1L, cast(shiftrightunsigned(sid, {64 - FILTER_BITS}) & 63L as int)))").alias("bits")).toPandas()
    out = np.zeros(1 << (FILTER_BITS - 6), np.int64)
    out[words["word"].to_numpy(np.int64)] = words["bits"].to_numpy(np.int64)
    return out


def set_table(docs: DataFrame, frequent: np.ndarray, levels: np.ndarray, wanted: np.ndarray) -> DataFrame:
    """(sid, keys): the ordered sets, packed, of the classes that the filter lets through, one row for each task and
    class."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        order_of = GlobalOrder(frequent, levels)
        for batch in batches:
            raw, offsets = text_buffers(batch.column(0))
            for lo, hi in slices(offsets, most=GRADED_DOCS):
                sid, keys, at = order_of.sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                place = sid.view(np.uint64) >> np.uint64(64 - FILTER_BITS)
                on = (wanted[(place >> np.uint64(6)).astype(np.int64)].view(np.uint64) >> (place & np.uint64(63))) & np.uint64(1)
                take = [k for k in np.flatnonzero((on == 1) & (np.diff(at) > 0)).tolist() if not (int(sid[k]) in seen or seen.add(int(sid[k])))]
                yield pa.RecordBatch.from_arrays([pa.array(sid[take]), pa.array([keys[at[k] : at[k + 1]].tobytes() for k in take], pa.binary())], names=["sid", "keys"])

    return docs.select("text").mapInArrow(tidy(run), "sid long, keys binary")


class SetTrie:
    """Ordered sets as a compact trie: sets in lexical order, and how many keys neighbours share at the start. A node
    is a range of sets with a depth; its label is what the range shares beyond the parent."""

    def __init__(self, sets: list[np.ndarray]):
        order = sorted(range(len(sets)), key=lambda k: sets[k].astype(">i8").tobytes())
        self.order, self.sets = order, [sets[k] for k in order]
        self.size = np.array([len(s) for s in self.sets])
        self.shared = np.zeros(len(sets), np.int64)
        for k in range(1, len(sets)):
            a, b = self.sets[k - 1], self.sets[k]
            n = min(len(a), len(b))
            differ = np.flatnonzero(a[:n] != b[:n])
            self.shared[k] = differ[0] if len(differ) else n

    def partners(self, query: np.ndarray, asked: np.ndarray) -> list[int]:
        """Sets among the asked ones whose overlap with the query reaches the threshold:
        (DEN + NUM) * overlap >= NUM * (sum of sizes)."""
        out, nq = [], len(query)
        wanted = np.concatenate(([0], np.cumsum(asked[self.order])))
        stack = [(0, len(self.sets), 0, 0, 0)]  # range, depth, overlap so far, query keys behind
        while stack:
            lo, hi, depth, overlap, behind = stack.pop()
            if hi <= lo or wanted[hi] == wanted[lo]:
                continue
            size = self.size[lo:hi]
            deep = int(self.size[lo] if hi - lo == 1 else min(self.shared[lo + 1 : hi].min(), size.min()))
            if deep > depth:
                label = self.sets[lo][depth:deep]
                at = np.searchsorted(query, label)
                overlap += int((query[np.minimum(at, nq - 1)] == label).sum())
                behind = int(np.searchsorted(query, label[-1], side="right"))
            most = overlap + np.minimum(nq - behind, size - deep)
            if not ((DEN + NUM) * most >= NUM * (nq + size)).any():
                continue
            if hi - lo == 1:
                if (DEN + NUM) * overlap >= NUM * (nq + int(size[0])):
                    out.append(self.order[lo])
                continue
            at = lo
            while at < hi and self.size[at] == deep:  # sets that end here sort first
                if asked[self.order[at]] and (DEN + NUM) * overlap >= NUM * (nq + deep):
                    out.append(self.order[at])
                at += 1
            cuts = [at, *(at + 1 + np.flatnonzero(self.shared[at + 1 : hi] <= deep)).tolist(), hi]
            stack += [(a, b, deep, overlap, behind) for a, b in zip(cuts, cuts[1:], strict=False)]
        return out


def prefix_sizes(n: np.ndarray) -> np.ndarray:
    return np.where(n > 0, n - need(n) + stretch(n), 0)


def forest(left: list[np.ndarray], right: list[np.ndarray] | None, roots: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links that connect the sets of one task like all links do: (place, place), places of right behind those of
    left. Without right, links inside left; else links between left and right. roots: sets of one root are linked already."""
    sets = left + (right or [])
    size = np.array([len(x) for x in sets])
    prefix = prefix_sizes(size)
    label = np.arange(len(sets)) if roots is None else np.unique(roots, return_inverse=True)[1]
    base = 0 if right is None else len(left)
    trie = SetTrie(sets[base:])
    tokens = members = None
    if len(sets) > FEW:
        tokens = np.concatenate([x[:p] for x, p in zip(sets[base:], prefix[base:], strict=True)])
        members = np.repeat(np.arange(len(sets) - base), prefix[base:])
        order = np.argsort(tokens, kind="stable")
        tokens, members = tokens[order], members[order]
    n, rest = size[base:], (size - prefix)[base:]
    links = []
    for k in range(len(left)):
        asked = label[base:] != label[k]
        if right is None:
            asked[: k + 1] = False  # each pair once
        if tokens is not None:
            mine = sets[k][: prefix[k]]
            lo, hi = np.searchsorted(tokens, mine), np.searchsorted(tokens, mine, side="right")
            some = hi > lo
            lo, count = lo[some], (hi - lo)[some]
            at = np.repeat(lo - np.cumsum(count) + count, count) + np.arange(count.sum())
            hits = np.bincount(members[at], minlength=len(n))
            asked &= (hits > 0) & ((DEN + NUM) * (hits + np.maximum(rest, size[k] - prefix[k])) >= NUM * (n + size[k]))
        # one set of each component first, as most others are linked through it; then all that are still open
        one = np.zeros(len(n), bool)
        one[np.flatnonzero(asked)[np.unique(label[base:][asked], return_index=True)[1]]] = True
        for some in (one, ~one):
            some = some & asked & (label[base:] != label[k])
            for j in trie.partners(sets[k], some) if some.any() else ():
                if label[base + j] != label[k]:
                    links.append((k, base + j))
                    label[label == label[base + j]] = label[k]
    return links


def star(centre: np.ndarray, sets: list[np.ndarray]) -> np.ndarray:
    """Places of the sets that are linked to the centre."""
    size = np.array([len(x) for x in sets])
    flat = np.concatenate(sets)
    common = centre[np.minimum(np.searchsorted(centre, flat), len(centre) - 1)] == flat
    overlap = np.bincount(np.repeat(np.arange(len(sets)), size), common, minlength=len(sets))
    return np.flatnonzero((DEN + NUM) * overlap >= NUM * (len(centre) + size))


#: What a row is to its task: left or right side of a cross comparison, one of the sets that are all compared, centre of a star.
LEFT, RIGHT, INSIDE, CENTRE = range(4)
TASK_COLUMNS = ["leader", "i", "j", "side", "sid", "root", "keys"]


def community_links(rows: DataFrame) -> DataFrame:
    """(a, b): forest edges. rows: TASK_COLUMNS, groups (leader, i, j) together and in order."""
    import pyarrow as pa

    def linked(side: np.ndarray, root: np.ndarray, sets: list[np.ndarray]) -> list[tuple[int, int]]:
        centre = np.flatnonzero(side == CENTRE)
        if len(centre):
            points = np.flatnonzero(side == RIGHT).tolist()
            return [(int(centre[0]), points[k]) for k in star(sets[centre[0]], [sets[k] for k in points])] if points else []
        left = np.flatnonzero(side != RIGHT).tolist()
        right = np.flatnonzero(side == RIGHT).tolist()
        if len(left) < (1 if right else 2):
            return []
        places = left + right
        found = forest([sets[k] for k in left], [sets[k] for k in right] or None, root[places])
        return [(places[a], places[b]) for a, b in found]

    def told(held: list) -> Iterator[pa.RecordBatch]:
        leader, i, j, side, sid, root, keys = held
        opens = np.ones(len(leader), bool)
        opens[1:] = (leader[1:] != leader[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])
        cuts = [*np.flatnonzero(opens).tolist(), len(leader)]
        found: list[tuple[int, int]] = []
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            if hi - lo > 1:
                sets = [np.frombuffer(k, np.int64) for k in keys[lo:hi]]
                found += [(int(sid[lo + a]), int(sid[lo + b])) for a, b in linked(side[lo:hi], root[lo:hi], sets) if sid[lo + a] != sid[lo + b]]
        if found:
            yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list | None = None
        for batch in batches:
            now = [*(batch.column(c).to_numpy() for c in range(6)), batch.column(6).to_pylist()]
            held = now if held is None else [*(np.concatenate(x) for x in zip(held[:6], now[:6], strict=True)), held[6] + now[6]]
            open_ = int(((held[0] == held[0][-1]) & (held[1] == held[1][-1]) & (held[2] == held[2][-1])).sum())
            whole = len(held[0]) - open_
            yield from told([x[:whole] for x in held])
            held = [x[whole:] for x in held]
        if held is not None:
            yield from told(held)

    return rows.mapInArrow(tidy(run), "a long, b long")


def dealt(tasks: DataFrame, sets: DataFrame) -> DataFrame:
    """Rows of community_links with their sets; tasks: (leader, i, j, side, sid, root)."""
    rows = tasks.join(sets, "sid").select(*TASK_COLUMNS)
    return rows.repartition("leader", "i", "j").sortWithinPartitions("leader", "i", "j")


def first_tasks(members: DataFrame) -> DataFrame:
    """Communities of up to CHUNK sets are compared inside one task. Of a larger one each part of STAR sets is held against its
    leader only, so the work is linear in the members; what that leaves open comes later. members: (leader, sid, n)."""
    no = F.lit(-1).cast("long")
    small = members.filter(F.col("n") <= CHUNK).select("leader", no.alias("i"), no.alias("j"), F.lit(INSIDE).alias("side"), "sid", F.col("sid").alias("root"))
    large = members.filter(F.col("n") > CHUNK).withColumn("parts", F.ceil(F.col("n") / STAR))
    points = large.select("leader", F.pmod(F.xxhash64("sid"), F.col("parts")).alias("i"), no.alias("j"), F.lit(RIGHT).alias("side"), "sid", F.col("sid").alias("root"))
    centres = large.select("leader", "parts").distinct().select("leader", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("i"))
    centres = centres.select("leader", "i", no.alias("j"), F.lit(CENTRE).alias("side"), F.col("leader").alias("sid"), F.col("leader").alias("root"))
    return small.unionAll(points).unionAll(centres)


def later_tasks(buckets: DataFrame, members: DataFrame, roots: DataFrame) -> DataFrame:
    """What the stars leave open: in large communities, the buckets that still hold several components. Members that are not of
    their leader's component are held against all members, chunk by chunk; a group of near copies has none of these."""
    known = members.filter(F.col("n") > CHUNK).join(roots, F.col("sid") == F.col("node"), "left").select("leader", "sid", F.coalesce("root", "sid").alias("root"))
    named = buckets.join(known, ["leader", "sid"])
    open_ = named.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo < hi").select("bucket")
    left = named.join(open_, "bucket", "left_semi").select("leader", "sid", "root").distinct()
    main = known.filter("leader = sid").select("leader", F.col("root").alias("main"))
    left = left.join(main, "leader").withColumn("off", F.col("root") != F.col("main"))
    sizes = left.groupBy("leader").agg(F.ceil(F.count_if("off") / CHUNK).alias("offs"), F.ceil(F.count("*") / CHUNK).alias("alls"))
    left = left.join(sizes.filter("offs > 0"), "leader")
    upto = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    of = lambda n: F.pmod(F.xxhash64("sid"), F.col(n))
    lefts = left.filter("off").select("leader", of("offs").alias("i"), upto("alls").alias("j"), F.lit(LEFT).alias("side"), "sid", "root")
    rights = left.select("leader", upto("offs").alias("i"), of("alls").alias("j"), F.lit(RIGHT).alias("side"), "sid", "root")
    return lefts.unionAll(rights)


def jaccard_classes(docs: DataFrame) -> DataFrame:
    """Rows (doc_id, n_shingles, component_id, class_id): class_id is the least doc_id with an equal set."""
    spark = docs.sparkSession
    arrow_rows(spark)
    scratch = Scratch(spark, "ngram-join")
    n_docs = docs.count()
    some = sampled(docs, n_docs)
    levels = word_levels(some)
    marks = scratch.put(set_rows(docs, levels), "marks", rebalance=True)
    classes = scratch.put(marks.filter("n > 0").groupBy("sid").agg(F.min("doc_id").alias("class_id"), F.max("n").alias("n"), F.count("*").alias("copies")), "classes")
    n_grams = marks.agg(F.sum("n")).first()[0] or 0
    links = None
    if n_grams:
        frequent = frequent_shingles(some)
        n_groups = max(8, int(n_grams * (DEN - NUM) / DEN / GROUP_TOKENS) + 1)
        buckets = scratch.put(with_partners(bucket_rows(docs, frequent, levels, n_groups)), "buckets-0")
        free_shuffles(spark)
        buckets = scratch.put(with_partners(met_again(buckets, 1)), "buckets-1")
        scratch.drop("buckets-0")
        free_shuffles(spark)
        buckets = scratch.put(led(buckets), "buckets-2")
        scratch.drop("buckets-1")
        free_shuffles(spark)
        sets = set_table(docs, frequent, levels, active_filter(buckets.select("sid").distinct()))
        sets = scratch.put(sets.groupBy("sid").agg(F.first("keys").alias("keys")), "sets")
        free_shuffles(spark)
        members = buckets.select("leader", "sid").distinct()
        members = scratch.put(members.join(members.groupBy("leader").agg(F.count("*").alias("n")), "leader"), "members")
        links = scratch.put(community_links(dealt(first_tasks(members), sets)), "links", rebalance=True)
        free_shuffles(spark)
        if members.filter(F.col("n") > CHUNK).limit(1).count():
            linked = components(spark, links, scratch, "stars")
            later = scratch.put(later_tasks(buckets, members, linked), "later")
            links = links.unionAll(scratch.put(community_links(dealt(later, sets)), "links-later", rebalance=True))
        named = classes.select("sid", "class_id")
        edges = links.join(named.withColumnRenamed("sid", "a").withColumnRenamed("class_id", "ca"), "a").join(named.withColumnRenamed("sid", "b").withColumnRenamed("class_id", "cb"), "b")
        roots = components(spark, edges.select(F.col("ca").alias("a"), F.col("cb").alias("b")), scratch, "roots")
        classes = classes.join(roots, F.col("class_id") == F.col("node"), "left").select("sid", "class_id", "copies", F.coalesce("root", "class_id").alias("component_id"))
        classes = scratch.put(classes, "named")
    else:
        classes = classes.select("sid", "class_id", "copies", F.col("class_id").alias("component_id"))
    hot, rest = hot_split(classes, "copies", n_docs)
    alone = marks.filter("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), F.col("doc_id").alias("class_id"))
    out = ["doc_id", F.col("n").alias("n_shingles"), "component_id", "class_id"]
    shingled = marks.filter("n > 0")
    by_hot = shingled.join(F.broadcast(hot), "sid").select(*out)
    by_rest = shingled.join(F.broadcast(hot.select("sid")), "sid", "left_anti").join(rest, "sid").select(*out)
    return by_hot.unionAll(by_rest).unionAll(alone)


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """Of each group of linked documents the one with the least doc_id, with all its columns; documents without words
    stay. Rows that repeat a doc_id stay or go together."""
    classes = jaccard_classes(docs.select("doc_id", "text"))
    kept = classes.filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__kept")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("__kept")), "left_semi")


def op2_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_classes(table(spark, sf_dir, "documents"))


#: Rows of op2 in SQL: all pairs by their common shingles, components by closure.
OP2_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
grams AS (
  SELECT DISTINCT doc_id, g FROM (
    SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
                               ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS g
    FROM words)),
sizes AS (SELECT doc_id, count(*) AS n, md5(string_agg(g, chr(10) ORDER BY g)) AS whole FROM grams GROUP BY doc_id),
links AS (
  SELECT x, y FROM (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL)
  JOIN sizes s ON s.doc_id = x JOIN sizes t ON t.doc_id = y
  WHERE 100 * k >= 75 * (s.n + t.n - k)),
reach(doc_id, root) AS (
  SELECT doc_id, doc_id FROM documents
  UNION
  SELECT y, root FROM reach JOIN links ON x = reach.doc_id)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, component_id, coalesce(min(d.doc_id) OVER (PARTITION BY coalesce(whole, d.doc_id::VARCHAR)), d.doc_id) AS class_id
FROM documents d LEFT JOIN sizes USING (doc_id) JOIN (SELECT doc_id, min(root) AS component_id FROM reach GROUP BY doc_id) USING (doc_id)
"""
