"""MinHash and embedding near-dedup, components."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tristream.llm import crosspoly, minhash
from tristream.llm.components import connected_components


def classes(df):
    return {r.doc_id: r.class_id for r in df.collect()}


def truth(texts, threshold=0.8):
    """Components of plain Jaccard over five-word shingles."""
    sets = {i: {tuple(w[j : j + 5]) for j in range(len(w) - 4)} or {tuple(w)} for i, t in texts if (w := t.lower().split())}
    root = {i: i for i, _ in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    items = list(sets.items())
    for n, (i, s) in enumerate(items):
        for j, t in items[:n]:
            if len(s & t) / len(s | t) >= threshold:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i, _ in texts}


def edited(w, n, seed):
    r = random.Random(seed)
    w = list(w)
    for _ in range(n):
        w[r.randrange(len(w))] = f"new{r.randrange(10**9)}"
    return w


def test_near_copies_and_strangers(spark, docs, words):
    texts = []
    for g in range(12):
        base = words(150, g)
        texts.append((g * 10, " ".join(base)))
        texts += [(g * 10 + c, " ".join(edited(base, c % 3, g * 100 + c))) for c in range(1, 6)]
    texts += [(1000 + i, " ".join(words(120, 5000 + i))) for i in range(40)]
    assert classes(minhash.near_duplicates(docs(texts))) == truth(texts)


def test_edge_cases(spark, docs, words):
    long = " ".join(words(30_000, 1))
    rows = [(5, None), (6, ""), (7, "one two"), (8, "one two"), (9, "One, TWO"), (10, "..."), (11, long), (12, long + " end"), (None, "x y z a b c"), (13, "one two"), (13, "one two"), (14, "three four")]
    out = minhash.near_duplicates(docs(rows)).collect()
    got = [(r.doc_id, r.class_id) for r in out if r.doc_id is not None]
    c = dict(got)
    assert len(out) == len(rows) and c[5] == c[6] == 5 and c[7] == c[8] == c[9] == c[13] == 7
    assert c[10] == 10 and c[11] == c[12] == 11 and c[14] == 14
    assert [r.kept for r in out if r.doc_id is None] == [True]
    assert minhash.near_duplicates(docs([(1, "a")]).limit(0)).count() == 0


def test_one_large_group_of_near_copies(spark, docs, words):
    base = words(140, 9)
    texts = [(i, " ".join(edited(base, i % 3, i))) for i in range(150)] + [(900 + i, " ".join(words(140, 700 + i))) for i in range(50)]
    got = classes(minhash.near_duplicates(docs(texts)))
    assert {got[i] for i in range(150)} == {0} and all(got[900 + i] == 900 + i for i in range(50))


def test_samples_estimate_similarity(words):
    s = minhash.Sampler(512)
    rng = np.random.default_rng(0)
    a = rng.integers(0, 1 << 63, 300, np.uint64)
    wa = np.r_[np.full(150, 2.0), np.full(150, 0.7)]
    b, wb = np.r_[a[60:], rng.integers(0, 1 << 63, 60, np.uint64)], np.r_[wa[60:] * 1.5, np.full(60, 1.0)]
    one, two = (s.sample(h, np.log(w).astype(np.float32), np.array([0]))[0] for h, w in ((a, wa), (b, wb)))
    whole = {**dict.fromkeys(a.tolist(), 0), **dict.fromkeys(b.tolist(), 0)}
    x, y = dict(zip(a.tolist(), wa, strict=True)), dict(zip(b.tolist(), wb, strict=True))
    want = sum(min(x.get(k, 0), y.get(k, 0)) for k in whole) / sum(max(x.get(k, 0), y.get(k, 0)) for k in whole)
    assert abs((one == two).mean() - want) < 0.09


def test_stage_keeps_one_of_each_class(spark, docs, words):
    base = words(100, 3)
    d = docs([(1, " ".join(base)), (2, " ".join(edited(base, 1, 1))), (3, "other words here for once"), (None, "q"), (3, "other words here for once")])
    out = minhash.stage_dedup(spark, d, "")
    assert out.columns == d.columns
    assert sorted((r.doc_id or 0) for r in out.collect()) == [0, 1, 3]


def test_components(spark):
    rng = random.Random(2)
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 100 + i) for i in range(1, 40)] + [(rng.randrange(300, 400), rng.randrange(300, 400)) for _ in range(60)] + [(5, 5), (None, 4)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    assert got == {x: find(x) for x in root}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")


def brute(rows):
    ok = {i: np.array(v, float) for i, v, _ in rows if v and None not in v and np.isfinite(np.array(v, float)).all() and np.any(v)}
    links = Counter()
    root = {i: i for i, *_ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = list(ok)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            if len(ok[i]) == len(ok[j]) and ok[i] @ ok[j] / np.sqrt((ok[i] @ ok[i]) * (ok[j] @ ok[j])) >= 0.95:
                links[i] += 1
                links[j] += 1
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: (links[i], find(i)) for i, *_ in rows}


def test_vectors_against_brute_force(spark):
    rng = np.random.default_rng(4)
    rows = []
    for g in range(20):
        c = rng.normal(size=64)
        rows += [(g * 50 + i, [float(np.float32(x)) for x in c + rng.normal(size=64) * 0.15], 0) for i in range(15)]
    rows += [(2000 + i, rows[0][1], 1) for i in range(30)] + [(3000, None, 0), (3001, [0.0] * 64, 0), (3002, [float("nan")] * 64, 0), (3003, [1.0, None], 0), (3004, [1.0, 0.0, 0.0], 0), (3005, [2.0, 0.0, 0.0], 0), (3006, [], 0)]
    got = {r.vec_id: (r.n_links, r.component_id) for r in crosspoly.near_vectors(vectors(spark, rows)).collect()}
    assert got == brute(rows)
    assert crosspoly.near_vectors(vectors(spark, [])).count() == 0


def test_a_bucket_of_many_blocks(spark):
    rng = np.random.default_rng(6)
    c = rng.normal(size=64)
    rows = [(i, [float(np.float32(x)) for x in c + rng.normal(size=64) * 0.02], 0) for i in range(1300)]
    got = crosspoly.near_vectors(vectors(spark, rows)).collect()
    assert {r.n_links for r in got} == {1299} and {r.component_id for r in got} == {0} and sum(r.kept for r in got) == 1


def test_one_id_with_different_vectors(spark):
    rng = np.random.default_rng(9)
    a, b, c = ([float(np.float32(x)) for x in rng.normal(size=64)] for _ in range(3))
    near = lambda v: [float(np.float32(x + 0.01)) for x in v]
    rows = [(1, a, 0), (1, b, 0), (2, near(a), 0), (3, near(b), 0), (4, c, 0), (4, c, 0)]
    got = sorted((r.vec_id, r.n_links, r.component_id) for r in crosspoly.near_vectors(vectors(spark, rows)).collect())
    assert got == [(1, 1, 1), (1, 1, 1), (2, 1, 1), (3, 1, 1), (4, 1, 4), (4, 1, 4)]


@pytest.mark.parametrize("dimension", [8, 48, 200])
def test_other_dimensions_against_brute_force(spark, dimension):
    rng = np.random.default_rng(dimension)
    rows = []
    for g in range(12):
        c = rng.normal(size=dimension)
        rows += [(g * 50 + i, [float(np.float32(x)) for x in c + rng.normal(size=dimension) * 0.2], 0) for i in range(12)]
    got = {r.vec_id: (r.n_links, r.component_id) for r in crosspoly.near_vectors(vectors(spark, rows)).collect()}
    assert got == brute(rows)


def test_signs_lose_no_pair_at_the_threshold():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(20000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    z = rng.normal(size=x.shape)
    z -= (z * x).sum(1, keepdims=True) * x
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    a, b = crosspoly.sketches(x), crosspoly.sketches(0.95 * x + np.sqrt(1 - 0.95**2) * z)
    differ = np.bitwise_count((a ^ b).view(np.uint64)).sum(1)
    assert differ.max() <= crosspoly.sketch_limit(0.95) < 45


@pytest.mark.parametrize("k", [1, 2, 3])
def test_chance_to_agree(k):
    rng = np.random.default_rng(77)
    x = rng.normal(size=(1500, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    z = rng.normal(size=x.shape)
    z -= (z * x).sum(1, keepdims=True) * x
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    y = 0.95 * x + np.sqrt(1 - 0.95**2) * z
    (a, p), (b, q) = crosspoly.axis_codes(x, k, 3), crosspoly.axis_codes(y, k, 3)
    hit = (a == b) | (p == b[:, :, None]).any(2) | (q == a[:, :, None]).any(2)
    assert hit.mean() > crosspoly.agreement(64, k, 0.95)


def test_hadamard_is_orthogonal():
    h = crosspoly.hadamard(np.eye(16))
    assert np.allclose(h @ h.T, np.eye(16))


def stored(docs):
    return minhash.shingled(docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", minhash._text_key("text").alias("text_key"), "text"))


def test_idf_counts_documents_but_not_copies(spark, docs, words):
    from tristream.llm.common import WordHashes

    common, base = "the same five words here", " ".join(words(100, 99))
    d = docs([(i, f"{common} " + " ".join(words(30, i))) for i in range(60)] + [(100 + i, base + f" x{i}") for i in range(60)])
    w = minhash.fit_weights(stored(d))
    h = lambda t: minhash.shingle_counts(t, WordHashes())[0]
    shared, own, copied = w.of(h(common))[0], w.of(h(" ".join(words(30, 3)[:5])))[0], w.of(h(base)).mean()
    assert 55 <= w.docs <= 64 and shared == pytest.approx(np.log1p(w.docs / 60), abs=0.1)
    assert own == pytest.approx(np.log1p(w.docs), abs=0.01) and copied > 0.75 * own


def test_every_document_counts_in_idf(spark, docs, words):
    """A passage that only near copies hold, one in each of 40 pairs: none of its holders is the first of its pair."""
    from tristream.llm.common import WordHashes

    passage = "these five words come often"
    own = [" ".join(words(100, 50 + i)) for i in range(40)]
    d = docs([(2 * i + k, t + k * f" {passage}") for i, t in enumerate(own) for k in range(2)])
    w = minhash.fit_weights(stored(d))
    h = lambda t: minhash.shingle_counts(t, WordHashes())[0]
    assert w.docs == pytest.approx(40, rel=0.1) and w.of(h(passage))[0] == pytest.approx(np.log1p(2), abs=0.2)
    # each document brings all its shingles to both rows of the table, by its share
    assert w.counts.sum() == pytest.approx(2 * sum(len(h(t)) + len(h(f"{t} {passage}")) for t in own) / 2, rel=0.1)


def weighted_truth(texts, threshold=0.8):
    """Pairs of rows by weighted Jaccard similarity, df counted exactly over documents that share no min-hash with an earlier one."""
    from tristream.llm.common import WordHashes, mix

    memo = WordHashes()
    sets = [minhash.shingle_counts(t, memo) for t in texts]
    seen, df, n = [set() for _ in range(minhash.SKETCHES)], Counter(), 0
    for h, _ in sets:
        low = [int(mix(h * k).min()) for k in minhash._SKETCH_KEYS] if len(h) else []
        if low and not any(x in s for x, s in zip(low, seen, strict=True)):
            n += 1
            df.update(h.tolist())
        for x, s in zip(low, seen, strict=False):
            s.add(x)
    maps = [{x: c * np.log1p(n / max(1, df[x])) for x, c in zip(h.tolist(), tf.tolist(), strict=True)} for h, tf in sets]
    holders = {}
    for i, m in enumerate(maps):
        for x in m:
            holders.setdefault(x, []).append(i)
    shared = Counter()
    for held in holders.values():
        for a, i in enumerate(held):
            for j in held[:a]:
                shared[j, i] += 1
    total = [sum(m.values()) for m in maps]
    out = {}
    for i, j in shared:
        if len(maps[i].keys() & maps[j].keys()) * 3 > min(len(maps[i]), len(maps[j])):
            both = sum(min(v, maps[j].get(x, 0)) for x, v in maps[i].items())
            out[i, j] = both / (total[i] + total[j] - both)
    return out


def test_recall_against_brute_force_weighted_similarity(spark):
    """On the documents, and on texts that share long passages: every pair from 0.8 on ends in one class, and no class without such a link."""
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = [(r.doc_id, r.text) for r in d.collect()]
    r = random.Random(8)
    for i, (_, t) in list(enumerate(rows))[:120]:  # near copies at all distances, and strangers that share a third of their words
        w = (t or "").split()
        if len(w) > 60:
            rows.append((10_000 + i, " ".join(edited(w, 1 + r.randrange(len(w) // 25), i))))
            rows.append((20_000 + i, " ".join(rows[0][1].split()[:200] + w[: 2 * 200])))
    got = classes(minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")))
    sim = weighted_truth([t for _, t in rows])
    ids = [i for i, _ in rows]
    near = [(i, j) for (i, j), s in sim.items() if s >= 0.8]
    found = sum(got[ids[i]] == got[ids[j]] for i, j in near)
    assert len(near) > 120 and found >= 0.95 * len(near)
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (i, j), s in sim.items():
        if s >= 0.78:
            a, b = find(ids[i]), find(ids[j])
            root[max(a, b)] = min(a, b)
    assert all(find(i) == find(c) for i, c in got.items())


def test_one_id_with_different_texts(spark, docs, words):
    a, b = words(120, 1), words(120, 2)
    d = docs([(1, " ".join(a)), (1, " ".join(b)), (2, " ".join(edited(a, 1, 1))), (3, " ".join(edited(b, 1, 2))), (4, " ".join(words(120, 3)))])
    out = minhash.near_duplicates(d).collect()
    assert sorted((r.doc_id, r.class_id, r.class_size, r.kept) for r in out) == [(1, 1, 2, True), (1, 1, 2, True), (2, 1, 2, False), (3, 1, 2, False), (4, 4, 1, True)]
    assert sorted((r.doc_id, r.text) for r in minhash.stage_dedup(spark, d, "").collect()) == sorted([(1, " ".join(a)), (1, " ".join(b)), (4, " ".join(words(120, 3)))])


def test_a_bucket_with_many_components(spark, docs, words, monkeypatch):
    """Strangers that share most of their words fill common buckets; blocks are met pairwise and links between components are found."""
    monkeypatch.setattr(minhash, "BLOCK", 16)
    base = words(100, 5)
    texts = [(i, " ".join(base + words(60, 100 + i // 2) + words(3, 300 + i))) for i in range(120)]
    assert classes(minhash.near_duplicates(docs(texts))) == {i: i - i % 2 for i in range(120)}
