"""Awkward inputs of the corpus operators: wide blanks, empty tables, missing labels, repeated rows, clashing columns."""

import random

import numpy as np
import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
BLANKS = ["\xa0", "　", " ", "\x85", " ", " ", "\x1c", " ", "\n", "\t", "  ", "\r\n"]
ATOMS = ["word", "x", "don't", "'ll", "É", "ñandú", "日本", "123", "٣", "!!", "<|endoftext|>", "<|", "İ", "ΣΑΣ", "é́", "🙂", "_", "a_b", "=" * 9, "́"]


def fuzz_texts(n, seed=11):
    rng = random.Random(seed)
    return ["".join(rng.choice(rng.choice((BLANKS, ATOMS, ATOMS))) for _ in range(rng.randrange(30))) for _ in range(n)]


@pytest.mark.parametrize(("name", "words"), [("byte_bpe_50k.json", False), ("word_bpe_49k.json", True)])
def test_fuzzed_texts_equal_the_library(name, words):
    from tokenizers import Tokenizer

    from trailcube.llm import bpe

    texts = ["a word\xa0 b", "x　 y", "end.\xa0\n next", "\xa0", "a\xa0", *fuzz_texts(3000)]
    enc, ref = bpe.TextEncoder(bpe.vocabulary(name), bpe.WORD_PATTERN if words else bpe.BYTE_PATTERN, words), Tokenizer.from_file(bpe.vocabulary(name))
    for lo in range(0, len(texts), 100):
        part = texts[lo : lo + 100]
        want = [e.ids for e in ref.encode_batch(part, add_special_tokens=False)]
        assert [np.frombuffer(x, "<u4").tolist() for x in enc.encode_batch(part)] == want


def test_wide_blanks_through_spark(spark):
    from trailcube.llm import bpe, packing

    docs = spark.createDataFrame([(1, "a word\xa0 b"), (2, "x　 y"), (3, "end.\xa0\n next"), (4, None), (5, "")], "doc_id long, text string")
    assert bpe.encode_decode(docs, bpe.vocabulary("byte_bpe_50k.json")).count() == 5
    assert packing.token_pieces(docs, bpe.vocabulary("word_bpe_49k.json")).count() == 5
    assert bpe.encode_decode(docs.limit(0), bpe.vocabulary("byte_bpe_50k.json")).count() == 0
    assert packing.pack_documents(docs.limit(0), bpe.vocabulary("word_bpe_49k.json")).count() == 0


@pytest.fixture(scope="module")
def folders(spark, tmp_path_factory):
    """Documents without labels, and nothing at all."""
    out = {}
    some = spark.createDataFrame([(k, None if k == 3 else f"some words of text {k}\nand more", "en", "s", 9) for k in range(20)], DOCS)
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    known = spark.createDataFrame([(k, k % 2, k % 2) for k in range(20)], "doc_id long, quality int, toxic int")
    for name, docs, marks in (("unlabelled", some, labels), ("empty", some.limit(0), known), ("nothing", some.limit(0), labels)):
        root = str(tmp_path_factory.mktemp(name))
        docs.write.parquet(f"{root}/documents.parquet")
        marks.write.parquet(f"{root}/labels.parquet")
        out[name] = root
    return out


@pytest.mark.parametrize("name", ["unlabelled", "empty", "nothing"])
def test_classifiers_and_pipeline_without_rows_or_labels(spark, folders, name):
    import corpus_pipeline
    from trailcube.llm import quality, toxicity

    n = 20 if name == "unlabelled" else 0
    for run, score in ((toxicity.op5_toxicity, 0.0), (quality.op8_quality, 0.5)):
        rows = run(spark, folders[name]).collect()
        assert len(rows) == n and all(abs(r.score - score) < 1e-3 and r.predicted == 0 for r in rows)
    packed = corpus_pipeline.run(spark, folders[name]).collect()
    assert len(packed) == n


def test_similarities_equal_the_kernel_of_gram_vectors():
    from trailcube.llm.toxicity import FLOOR, Landmarks, gram_vector

    rng = np.random.default_rng(8)
    strings = [b"idiot", b"moron", b"worthless", b"scum", b"ch\xc3\xb3n", b"aaaaaa"]
    words = [bytes(rng.choice(list(b"aidiotmrn"), rng.integers(1, 14)).tolist()) for _ in range(400)] + strings + [b"id-iot", b"idxiot", b"aaaaaaaaaaaa", b"a", b"wworthlesss"]
    ends = np.cumsum([len(w) for w in words])
    got = Landmarks(strings).similarities(np.frombuffer(b"".join(words), np.uint8), ends - [len(w) for w in words], ends)
    vectors = [gram_vector(s) for s in strings]
    related = 0
    for row, w in zip(got, words, strict=True):
        own = gram_vector(w)
        want = [sum(x * v.get(g, 0.0) for g, x in own.items()) for v in vectors]
        assert np.allclose(row, want, atol=1e-5) or (max(want) < FLOOR and not row.any())
        related += max(want) >= FLOOR
    assert related > 10


def test_discriminant_equals_plain_densities():
    from trailcube.llm import quality

    rng = np.random.default_rng(3)
    x = np.concatenate((rng.normal(0, 1, (200, 4)) @ rng.normal(size=(4, 4)), rng.normal(1, 2, (200, 4))))
    model = quality.fit(x, np.repeat([0, 1], 200))
    z = (x - model.centre) / model.scale
    log = []
    for k in (0, 1):
        low = np.linalg.inv(model.factors[k])
        cov, d = low @ low.T, z - model.means[k]
        log.append(-0.5 * (np.einsum("ij,ij->i", d, np.linalg.solve(cov, d.T).T) + np.linalg.slogdet(cov)[1]))
    gap = log[1] - log[0]
    assert np.allclose(model.margin(x), np.sign(gap) * np.log1p(np.abs(gap)))


def test_quantiser_finds_neighbours_with_few_candidates(spark):
    from pyspark.sql import functions as F

    from trailcube.llm import additive_ann

    rng = np.random.default_rng(6)
    base = rng.normal(size=(60, 32))
    v = (base[np.arange(1200) % 60] + 0.4 * rng.normal(size=(1200, 32))).astype("f4")
    rows = [(k, x.tolist()) for k, x in enumerate(v)] + [(1200, v[7].tolist()), (1201, v[7].tolist()), (1202, [1.0, 2.0]), (1203, []), (1204, None)]
    got = {}
    for r in additive_ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") % 50 == 0, n_candidates=60).collect():
        got.setdefault(r.query_id, {})[r["rank"]] = (r.vec_id, r.score)
    full = np.array([x for _, x in rows[:1202]], float)
    full /= np.linalg.norm(full, axis=1, keepdims=True)
    hits = 0
    for q in range(0, 1202, 50):
        s = full @ full[q]
        order = [k for k in np.lexsort((np.arange(1202), -s)).tolist() if k != q][:5]
        hits += len(set(order) & {i for i, _ in got[q].values()})
        assert all(abs(s[i] - score) < 1e-12 for i, score in got[q].values())
    assert hits / (5 * len(range(0, 1202, 50))) >= 0.9


def test_pipeline_equals_plain_python(spark):
    """Every stage again by loops over the small table: rejected, cut, kept, replaced and packed documents."""
    import zlib
    from collections import Counter

    from tokenizers import Tokenizer

    import corpus_pipeline
    from test_llm import SF, brute_classes
    from trailcube.llm import pii, toxicity
    from trailcube.llm.bpe import vocabulary

    spark.conf.set(pii.KEY_SETTING, "a key of the tests")
    try:
        packed = corpus_pipeline.run(spark, SF).collect()
    finally:
        spark.conf.unset(pii.KEY_SETTING)
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    texts = {r.doc_id: r.text for r in docs.collect()}
    model = toxicity.train(docs, labels)
    raws = [(t or "").encode() for t in texts.values()]
    score = model.scores(model.scorer(), np.frombuffer(b"".join(raws), np.uint8), np.concatenate(([0], np.cumsum([len(r) for r in raws]))))
    texts = {d: t for (d, t), s in zip(texts.items(), score.tolist(), strict=True) if s < 0.5}
    upper, blank = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)}), " \t\n\x0b\x0c\r"
    key = lambda line: line.strip(blank).translate(upper)
    held = Counter(k for t in texts.values() for k in {key(x) for x in (t or "").split("\n")} if k)
    texts = {d: t if t is None else "\n".join(x for x in t.split("\n") if held[key(x)] < 10) for d, t in texts.items()}
    classes = brute_classes(list(texts.items()))
    texts = {d: t for d, t in texts.items() if classes[d][1] == d}
    texts = {d: t if t is None else pii.rewrite(t, b"a key of the tests")[0] for d, t in texts.items()}
    reference = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    want = {d: [*reference.encode(t or "", add_special_tokens=False).ids, 1] for d, t in texts.items()}
    pieces = {(r.doc_id, r.piece): r for r in packed}
    assert len(pieces) == len(packed) == sum(-(-len(ids) // 4096) for ids in want.values())
    for (d, k), r in pieces.items():
        part = want[d][4096 * k : 4096 * (k + 1)]
        assert (r.start, r.length, r.ids_crc32) == (4096 * k, len(part), zlib.crc32(np.array(part, "<u4").tobytes()))
    bins = {}
    for r in packed:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for held in bins.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= 4096
