"""Byte-pair encoding, fingerprints, token counts and mixing."""

import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tristream.llm import attribution, bpe, fingerprint, mixing

_tokenizer_assets = pytest.importorskip("tristream._tokenizer_assets")
FILES = ("word_bpe_49k.json", "byte_bpe_50k.json")


@pytest.fixture(scope="module", params=FILES)
def both(request):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(request.param)
    return Tokenizer.from_file(path), bpe.Codec(bpe.tokenizer_text(path))


def check(both, text):
    theirs, ours = both
    ids = theirs.encode(text, add_special_tokens=False).ids
    assert ours.encode(text) == ids
    decoded = theirs.decode(ids, skip_special_tokens=False)
    assert ours.decode(ids) == decoded
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    assert ours.digests(text) == (len(ids), sha(" ".join(map(str, ids))), sha(decoded))


def test_codec_on_hard_texts(both):
    rng = random.Random(1)
    tokens = list(both[1].merges.ids)
    texts = ["", " ", "İSTANBUL ΣΑΣ ςσ", "a\x1cb\x85c d", "x <|endoftext|>y<|startoftext|>", "é́ ́", "²½Ⅷ٣ I'LL don't", "🙂👩‍👩‍👧 日本語", "!" * 4001, "ab" * 3000, "é" * 1500, "a b " * 40_000]
    texts += ["".join(t.replace("</w>", "") for t in rng.choices(tokens, k=200)) for _ in range(20)]
    texts += ["".join(rng.choice("inthaoue") for _ in range(3000)) for _ in range(5)]
    for t in texts:
        check(both, t)


@settings(max_examples=150, deadline=None)
@given(text=st.text(max_size=60))
def test_codec_on_any_text(text):
    for name in FILES:
        if name not in _CACHE:
            from tokenizers import Tokenizer

            path = _tokenizer_assets.path(name)
            _CACHE[name] = (Tokenizer.from_file(path), bpe.Codec(bpe.tokenizer_text(path)))
        check(_CACHE[name], text)


_CACHE: dict = {}


def test_stream_needs_one_window(both):
    merges = both[1].merges
    assert 0 < merges.lookahead < 2000
    seen = 0

    def symbols():
        nonlocal seen
        for i in range(50_000):
            seen = i
            yield "abcdefgh"[i * 7 % 8]

    stream = merges.stream(symbols())
    next(stream)
    assert seen < merges.window


def test_operator(spark, docs):
    d = docs([(1, None), (2, ""), (3, "Hello world, hello"), (3, "Hello world, hello"), (None, "é")])
    got = {(r.doc_id, r.n_tokens) for r in bpe.encode_decode_digests(d).collect()}
    assert {(1, 0), (2, 0)} <= got and bpe.encode_decode_digests(d).count() == 5
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    encoded = bpe.encode_documents(d, path)
    assert {r.text for r in bpe.decode_documents(encoded, path).collect()} == {"", "Hello world, hello", "é"}
    assert bpe.encode_decode_digests(d.limit(0)).count() == 0


def test_entropies_against_histograms():
    rng = np.random.default_rng(1)
    data = np.concatenate([rng.integers(97, 110, 300), np.full(100, 32), rng.integers(0, 256, 300)]).astype(np.uint8)
    for width in (64, 16):
        got = fingerprint.window_entropies(data, width)
        for i in range(0, len(got), 7):
            p = np.bincount(data[i : i + width]) / width
            h = -(p[p > 0] * np.log2(p[p > 0])).sum() / np.log2(width) * fingerprint.LEVELS
            assert abs(got[i] - h) <= 1.01


def test_fingerprints_do_not_depend_on_neighbours():
    rng = random.Random(2)
    texts = ["".join(rng.choice("abcdefghij klmn.") for _ in range(n)).encode() for n in (0, 1, 15, 16, 63, 64, 65, 127, 128, 500, 1023, 1024, 5000, 40_000)]
    ranks = fingerprint.ranks_of(fingerprint.entropy_counts(texts))
    whole = fingerprint.fingerprints(texts, ranks)
    for t, f in zip(texts, whole, strict=True):
        assert (fingerprint.fingerprints([t], ranks)[0] == f).all()
        assert (fingerprint.decoded(fingerprint.encoded(f)) == f).all() and fingerprint.likeness(f, f) == 1
        assert (len(f) == 0) == (len(t) == 0)
    assert fingerprint.likeness(whole[0], whole[5]) == 0


def test_edited_and_next(spark, docs, words):
    rows = [(i * 3, " ".join(words(50 + i, i))) for i in range(60)] + [(1000, None), (1001, ""), (1002, "é" * 10)]
    got = {r.doc_id: r for r in fingerprint.edited_and_next(docs(rows)).collect()}
    order = sorted((r for r in rows), key=lambda r: -r[0])
    assert len(got) == len(rows)
    for a, b in zip(order, order[1:] + order[:1], strict=True):
        t, u = a[1] or "", b[1] or ""
        n = len(t) // 3
        r = got[a[0]]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256((t[: len(t) - n] + u[:n]).encode()).hexdigest()
    prose = [got[i * 3] for i in range(60)]
    assert np.mean([r.near_edited for r in prose]) > 0.4 and np.mean([r.near_next for r in prose]) < 0.05
    assert fingerprint.edited_and_next(docs([(7, "alone " * 30)])).count() == 1
    assert fingerprint.edited_and_next(docs([(7, "x")]).limit(0)).count() == 0


def test_buckets_of_the_order(spark, docs, words, monkeypatch):
    rows = [(i, " ".join(words(20, i))) for i in range(97)]
    one = {tuple(r) for r in fingerprint.edited_and_next(docs(rows)).collect()}
    monkeypatch.setattr(fingerprint, "BUCKET_DOCS", 10)
    assert {tuple(r) for r in fingerprint.edited_and_next(docs(rows)).collect()} == one


def test_equal_texts_have_equal_fingerprints(spark, docs):
    d = docs([(1, "some text that repeats itself " * 9), (2, "some text that repeats itself " * 9), (3, None), (4, "")])
    f = {r.doc_id: r.fingerprint for r in fingerprint.fingerprint_documents(d).collect()}
    assert f[1] == f[2] != "" and f[3] == f[4] == ""


def test_token_counts_against_tokens(spark, docs):
    texts = ["one line\ntwo lines\n\n\nafter a gap  \n x", "", None, "é日本\n🙂 end", "a" * 5000 + "\n" + "b " * 3000]
    got = attribution.count_tokens(docs(list(enumerate(texts)))).collect()
    tool = attribution.Attributor(*attribution.ranks_text())
    for r in got:
        t = texts[r.doc_id] or ""
        ends = tool.token_ends(t) if t else []
        assert r.n_tokens == len(ends) == sum(s.n_tokens for s in r.sections)
        spans, at = [], 0
        for e in ends:
            spans.append((at, int(e)))
            at = int(e)
        lines, start = [], 0
        for line in t.splitlines(keepends=True) if t else []:
            lines.append((start, start + len(line.encode())))
            start = lines[-1][1]
        want = [0] * len(lines)
        for a, b in spans:
            shares = [max(0, min(b, y) - max(a, x)) for x, y in lines]
            want[shares.index(max(shares))] += 1
        assert [s.n_tokens for s in r.sections] == want


def test_token_counts_of_given_spans(spark, docs):
    from pyspark.sql import functions as F

    spans = F.array(F.struct(F.lit(0).alias("start"), F.lit(5).alias("end")), F.struct(F.lit(8).alias("start"), F.lit(99).alias("end")))
    d = docs([(1, "title   body of the text"), (2, None)]).withColumn("spans", spans)
    got = {r.doc_id: r for r in attribution.count_tokens(d, "spans").collect()}
    assert [s.section for s in got[1].sections] == [0, -1, 1] and got[1].n_tokens == sum(s.n_tokens for s in got[1].sections)
    assert got[2].n_tokens == 0


def test_mixing(spark, docs, words):
    rows = [(i, " ".join(words(5 + i % 40, i)), None if i % 11 == 0 else f"s{i % 4}") for i in range(400)] + [(900, None, "s1"), (901, "", "s2"), (902, "   ", "s9")]
    out = mixing.mix(docs(rows)).collect()
    assert len(out) == len(rows)
    total = sum(r["size"] for r in out)
    assert sum(r.taken for r in out) <= 1.5 * total and sum(r.taken for r in out) > 1.5 * total - 200
    assert all(r.taken in (0, r["size"], 2 * r["size"]) for r in out)
    by = {}
    source = {r[0]: r[2] for r in rows}
    for r in out:
        x = by.setdefault(source[r.doc_id], [0, r.target, r.source_size])
        x[0] += r.taken
    assert all(abs(x[0] - x[1]) <= 60 and x[1] <= 2 * x[2] + 1e-9 for x in by.values())
    assert sum(x[1] for x in by.values()) == pytest.approx(1.5 * total)
    again = mixing.mix(docs(rows).repartition(7)).collect()
    assert {(r.doc_id, r.taken) for r in out} == {(r.doc_id, r.taken) for r in again}
    assert mixing.mix(docs([(1, "a")]).limit(0)).count() == 0
    assert [r.taken for r in mixing.mix(docs([(1, "a b c", None)])).collect()] == [3]
    staged = mixing.stage_mix(spark, docs(rows), "")
    assert staged.columns == docs(rows).columns and staged.count() == sum(r.copies for r in out)


def test_mixing_narrows_its_bins(spark, docs, words, monkeypatch):
    rows = [(i, " ".join(words(5 + i % 40, i)), f"s{i % 3}") for i in range(300)]
    want = {(r.doc_id, r.taken) for r in mixing.mix(docs(rows)).collect()}
    monkeypatch.setattr(mixing, "EDGE_ROWS", 1)
    monkeypatch.setattr(mixing, "BINS", 8)
    assert {(r.doc_id, r.taken) for r in mixing.mix(docs(rows)).collect()} == want
