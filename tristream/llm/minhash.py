"""Near duplicates by improved consistent weighted sampling over TF-IDF shingles.

A document is the weighted set of its five-word shingles.  Every sample draws
one (shingle, level) pair so that two documents agree with a chance equal to
their weighted Jaccard similarity; rows of samples form bands, equal bands form
buckets, and pairs out of the buckets are verified on the whole shingle sets.

Weights.  tf * log(1 + N / df).  Every document counts in N and df, with all of its shingles, but n documents that are
copies of one another count for one together: each counts 1 / n, n the most documents that share one of its SKETCHES
min-hashes.  So a shingle weighs little if many different documents hold it, and a group of near copies stays whole
however large it is.  df comes from a two-row count table of fixed width over all documents, whose error is
(mean shingles a document) / width of N at any size: shares below some 0.1 % of N weigh about alike.

Rows are told apart by a number of their own, not by doc_id, so rows that repeat an id with different texts
are documents by themselves.  Equal texts are one class beforehand.  Buckets never expand into all pairs: each first links
its members to its most central one (a star); components of the verified links are found; then the members of a
bucket that are still in different components are compared as well, so no link that could join two components
is lost.  For that a bucket is dealt into blocks, two blocks are one unit of work, and a unit returns
the links that join components, not its pairs.  Only members with a likely partner in their unit bring their shingles.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import BROADCAST_IDS, WordHashes, cut, given_back, heaps_given_back, join_heavy, keep_ids, lean, mix, shingles, sliced, word_hashes
from tristream.llm.components import connected_components

SHINGLE_WORDS = 5
THRESHOLD = 0.8
ROWS, BANDS = 4, 16
#: Samples are kept as 6-bit prints, nine to a long, for an estimate ahead of verification.
LANES, PRINT_BITS = 9, 6
#: Members of a block, and pairs of one star that are verified together.
BLOCK = 256
WIDTH = 1 << 18
SKETCHES = 3
#: Parts of one document in the counts; sums stay exact up to 2 ** 31 documents.
ONE = 1 << 32
_SKETCH_KEYS = tuple(np.uint64(k) for k in (0x9FB21C651E98DF25, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F))
_DRAWS = 1 << 16
#: Shingles are kept as hashes of 48 bits, six bytes each.
_HASH_BYTES = 6


def _cells(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    mask = np.uint64(WIDTH - 1)
    return (h & mask).astype(np.int64), ((h >> np.uint64(24)) & mask).astype(np.int64) + WIDTH


def shingle_counts(text: str | None, memo: WordHashes) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of a whole text in order, as 48-bit hashes, and how often each occurs."""
    return np.unique(shingles(word_hashes(text, memo), SHINGLE_WORDS) >> np.uint64(64 - 8 * _HASH_BYTES), return_counts=True)


def _stored(h: np.ndarray) -> bytes:
    return h.view(np.uint8).reshape(-1, 8)[:, :_HASH_BYTES].tobytes()


def _loaded(h: bytes, tf: bytes | None) -> tuple[np.ndarray, np.ndarray]:
    part = np.frombuffer(h, np.uint8).reshape(-1, _HASH_BYTES)
    wide = np.zeros((len(part), 8), np.uint8)
    wide[:, :_HASH_BYTES] = part
    return wide.view(np.uint64).ravel(), np.ones(len(part)) if tf is None else np.frombuffer(tf, np.uint32).astype(float)


def shingled(docs: DataFrame) -> DataFrame:
    """(row, doc_id, text_key, h, tf, sketch) of (row, doc_id, text_key, text): shingles in six bytes each, counts unless all are 1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = WordHashes(100_000)
        for batch in sliced(batches):
            hs, tfs, sketches = [], [], []
            for text in batch.column(3).to_pylist():
                h, n = shingle_counts(text, memo)
                hs.append(_stored(h))
                tfs.append(None if not len(n) or n.max() == 1 else n.astype(np.uint32).tobytes())
                sketches.append([int(mix(h * k).min() >> np.uint64(1)) for k in _SKETCH_KEYS] if len(h) else None)
            columns = [*(batch.column(i) for i in range(3)), pa.array(hs, pa.binary()), pa.array(tfs, pa.binary()), pa.array(sketches, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, ["row", "doc_id", "text_key", "h", "tf", "sketch"])

    return docs.select("row", "doc_id", "text_key", "text").mapInArrow(lean(run), "row long, doc_id long, text_key string, h binary, tf binary, sketch array<long>")


def copies(vectors: DataFrame) -> DataFrame:
    """(row, n) of the documents that share a min-hash with others: n is the size of the largest such group, itself included."""
    groups = vectors.where("sketch IS NOT NULL").select("row", F.posexplode("sketch").alias("i", "low")).select("row", F.xxhash64("i", "low").alias("group"))
    sizes = cut(groups.groupBy("group").agg(F.count("*").alias("n")).where("n > 1"))
    total = sizes.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    return join_heavy(groups, sizes, "group", "n", total).groupBy("row").agg(F.max("n").alias("n"))


def _count_cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of shares by cell of (h, n), in whole parts of 1 / ONE so that no order of rows changes them; the last cell is N."""
    counts, held, shares, units = np.zeros(2 * WIDTH + 1, np.int64), [], [], 0

    def add() -> None:
        each = np.repeat(np.array(shares, float), [len(h) for h in held])
        for cells in _cells(np.concatenate(held)):
            np.add(counts, np.bincount(cells, each, 2 * WIDTH + 1).astype(np.int64), out=counts)
        counts[-1] += sum(shares)
        held.clear()
        shares.clear()

    for batch in sliced(batches):
        for b, n in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            held.append(_loaded(b, None)[0])
            shares.append(ONE // n)
            units += len(held[-1])
            if units >= 1 << 20:
                add()
                units = 0
    if held:
        add()
    at = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(counts[at])], ["cell", "n"])


class Weights:
    """idf of shingles from the count table."""

    def __init__(self, docs: float, counts: np.ndarray):
        self.docs, self.counts = docs, counts

    def of(self, h: np.ndarray) -> np.ndarray:
        one, two = _cells(h)
        # the rarer of both rows: a shared cell only ever counts too many
        df = np.minimum(self.counts[one], self.counts[two])
        return np.log1p(self.docs / np.maximum(df, 1))

    def loaded(self, h: bytes, tf: bytes | None) -> tuple[np.ndarray, np.ndarray]:
        """(shingles, weights) of a stored document."""
        h, n = _loaded(h, tf)
        return h, n * self.of(h)

    def vector(self, text: str | None, memo: WordHashes) -> tuple[np.ndarray, np.ndarray]:
        h, n = shingle_counts(text, memo)
        return h, n * self.of(h)


def fit_weights(vectors: DataFrame) -> Weights:
    """Document frequencies over all documents; a table of 2 * WIDTH counts comes to the driver, whatever the corpus."""
    alike = cut(copies(vectors))
    side = F.broadcast(alike) if alike.count() <= BROADCAST_IDS // 2 else alike
    every = vectors.where("octet_length(h) > 0").select("row", "h").join(side, "row", "left").select("h", F.coalesce("n", F.lit(1)).alias("n"))
    cells = every.mapInArrow(lean(_count_cells), "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    sums = np.zeros(2 * WIDTH + 1, np.int64)
    sums[cells["cell"].to_numpy()] = cells["n"].to_numpy()
    del cells
    given_back()
    return Weights(max(1.0, sums[-1] / ONE), sums[:-1] / ONE)


def _draws() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20_240_229)
    r = rng.gamma(2.0, 1.0, _DRAWS).astype(np.float32) + np.float32(1e-6)
    return r, (1 / r).astype(np.float32), rng.random(_DRAWS, np.float32)


class Sampler:
    """Draws BANDS * ROWS consistent samples for many documents at once."""

    def __init__(self, samples: int = ROWS * BANDS):
        rng = np.random.default_rng(7)
        self.keys = rng.integers(1, 1 << 63, samples, np.uint64) | np.uint64(1)
        self.r, self.inv, self.beta = _draws()

    def sample(self, h: np.ndarray, log_w: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """One row of sample hashes per document; starts: first shingle of each document."""
        out = np.empty((len(starts), len(self.keys)), np.uint64)
        lens = np.diff(np.append(starts, len(h)))
        for k, key in enumerate(self.keys):
            z = h * key
            z ^= z >> np.uint64(32)
            z *= np.uint64(0xD6E8FEB86659FD93)
            z ^= z >> np.uint64(29)
            halves = z.view(np.uint32)
            low, high = halves[0::2], halves[1::2]
            at = high >> np.uint32(16)
            # c ~ Gamma(2, 1) is minus the log of a product of two uniform draws
            c = ((low >> np.uint32(8)) | np.uint32(1)).view(np.int32).astype(np.float32)
            c *= ((high & np.uint32(0xFFFF)) | np.uint32(1)).view(np.int32).astype(np.float32)
            np.log(c, out=c)
            np.subtract(np.float32(40 * math.log(2)), c, out=c)
            np.maximum(c, np.float32(1e-7), out=c)
            np.log(c, out=c)
            beta, r = self.beta.take(at), self.r.take(at)
            level = self.inv.take(at)
            level *= log_w
            level += beta
            np.floor(level, out=level)
            np.subtract(level, beta, out=beta)
            beta += np.float32(1)
            beta *= r
            c -= beta
            best = np.minimum.reduceat(c, starts)
            hit = np.flatnonzero(c == np.repeat(best, lens))
            doc = np.searchsorted(starts, hit, "right") - 1
            # the least float may be shared; take the least shingle hash among them
            order = np.lexsort((h[hit], doc)) if len(hit) > len(starts) else slice(None)
            hit, doc = hit[order], doc[order]
            first = hit[np.append(True, doc[1:] != doc[:-1])]
            out[:, k] = mix(h[first] + level[first].astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        return out


def _band_hashes(samples: np.ndarray) -> np.ndarray:
    n = len(samples)
    grid = samples.reshape(n, BANDS, ROWS)
    out = np.zeros((n, BANDS), np.uint64) + np.arange(1, BANDS + 1, dtype=np.uint64)
    for i in range(ROWS):
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + grid[:, :, i])
    return out.view(np.int64)


def _prints(samples: np.ndarray) -> np.ndarray:
    n, k = samples.shape
    lanes = np.zeros((n, -(-k // LANES) * LANES), np.uint64)
    lanes[:, :k] = samples & np.uint64((1 << PRINT_BITS) - 1)
    shifts = np.arange(LANES, dtype=np.uint64) * np.uint64(PRINT_BITS + 1)
    return (lanes.reshape(n, -1, LANES) << shifts).sum(2, dtype=np.uint64).view(np.int64)


def least_agreement(samples: int, threshold: float, lost: float = 1e-6) -> int:
    """Fewest equal samples that a pair at the threshold has, but for a chance of `lost`."""
    below = 0.0
    for m in range(samples + 1):
        below += math.comb(samples, m) * threshold**m * (1 - threshold) ** (samples - m)
        if below > lost:
            return m
    return samples


def _agree(a: str, b: str, threshold: float):
    """Whether enough samples of both agree: lanes that differ carry into their top bit."""
    ones = sum(((1 << PRINT_BITS) - 1) << (i * (PRINT_BITS + 1)) for i in range(LANES))
    tops = sum(1 << (PRINT_BITS + i * (PRINT_BITS + 1)) for i in range(LANES))
    differ = F.lit(0)
    for i in range(-(-ROWS * BANDS // LANES)):
        x = F.col(a)[i].bitwiseXOR(F.col(b)[i])
        differ = differ + F.bit_count((x + F.lit(ones)).bitwiseAND(F.lit(tops)))
    return differ <= ROWS * BANDS - least_agreement(ROWS * BANDS, threshold)


def signatures(vectors: DataFrame, weights) -> DataFrame:
    """(rep, weight, bands, checks) of stored documents (row, h, tf) that have shingles.

    ``checks`` holds a short print of every sample, for an estimate before verification.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler, w = Sampler(), weights.value

        def flush(rows: list) -> pa.RecordBatch:
            h = np.concatenate([x[1] for x in rows])
            log_w = np.log(np.concatenate([x[2] for x in rows])).astype(np.float32)
            lens = np.array([len(x[1]) for x in rows])
            drawn = sampler.sample(h, log_w, np.cumsum(lens) - lens)
            columns = [
                pa.array([x[0] for x in rows], pa.int64()), pa.array([float(x[2].sum()) for x in rows], pa.float64()),
                pa.array(list(_band_hashes(drawn)), pa.list_(pa.int64())), pa.array(list(_prints(drawn)), pa.list_(pa.int64())),
            ]
            return pa.RecordBatch.from_arrays(columns, ["rep", "weight", "bands", "checks"])

        rows, units = [], 0
        for batch in sliced(batches):
            for i, h, tf in zip(*(batch.column(c).to_pylist() for c in range(3)), strict=True):
                rows.append((i, *w.loaded(h, tf)))
                units += len(rows[-1][1])
                if units >= 60_000:
                    yield flush(rows)
                    rows, units = [], 0
        if rows:
            yield flush(rows)

    return vectors.where("octet_length(h) > 0").select("row", "h", "tf").mapInArrow(lean(run), "rep long, weight double, bands array<long>, checks array<long>")


def similarity(x: tuple, y: tuple) -> float:
    """Weighted Jaccard similarity of two (shingles, weights)."""
    _, i, j = np.intersect1d(x[0], y[0], assume_unique=True, return_indices=True)
    both = np.minimum(x[1][i], y[1][j]).sum()
    whole = x[1].sum() + y[1].sum() - both
    return float(both / whole) if whole > 0 else 0.0


def verify(pairs: DataFrame, vectors: DataFrame, weights, threshold: float) -> DataFrame:
    """Keep the pairs (a, b) with a weighted Jaccard similarity of at least `threshold`.

    The pairs of one `a` are dealt into lots of about BLOCK; each lot brings the shingles of `a` once.
    """
    lots = cut(pairs.groupBy("a").agg(F.count("*").alias("n")))
    total = pairs.count()
    held = cut(join_heavy(pairs, lots, "a", "n", total).withColumn("lot", F.pmod(F.xxhash64("b"), F.ceil(F.col("n") / BLOCK)).cast("int")).select("a", "b", "lot"))
    ids = cut(pairs.select(F.explode(F.array("a", "b")).alias("row")).distinct())
    vectors = keep_ids(vectors, ids, "row", ids.count())
    left = vectors.select(F.col("row").alias("a"), F.col("h").alias("ha"), F.col("tf").alias("ta")).join(lots, "a")
    left = left.select("a", "ha", "ta", F.explode(F.sequence(F.lit(0), F.ceil(F.col("n") / BLOCK).cast("int") - 1)).alias("lot"))
    right = vectors.select(F.col("row").alias("b"), F.col("h").alias("hb"), F.col("tf").alias("tb"))
    joined = held.join(right, "b").join(left, ["a", "lot"]).select("a", "b", "ha", "ta", "hb", "tb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, last = weights.value, (None, None)
        for batch in sliced(batches):
            good = []
            for a, b, ha, ta, hb, tb in zip(*(batch.column(i).to_pylist() for i in range(6)), strict=True):
                if last[0] != a:
                    last = (a, w.loaded(ha, ta))
                if similarity(last[1], w.loaded(hb, tb)) >= threshold - 1e-12:
                    good.append((a, b))
            yield _pairs(good)

    return joined.mapInArrow(lean(run), "a long, b long")


UNIT = "unit string, bucket long, side int, rep long, part long, weight double, checks array<long>, bands array<long>"


def _likely(rows: list, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places (x, y) of the likely pairs of a unit that lie in different components, and how many of their prints differ.

    rows: (unit, bucket, side, rep, part, weight, checks, bands, ...).  Each pair is met once: in the first bucket that both
    are in, and once in a block with itself.
    """
    least, lanes = least_agreement(ROWS * BANDS, threshold), -(-ROWS * BANDS // LANES)
    ones = np.uint64(sum(((1 << PRINT_BITS) - 1) << (i * (PRINT_BITS + 1)) for i in range(LANES)))
    tops = np.uint64(sum(1 << (PRINT_BITS + i * (PRINT_BITS + 1)) for i in range(LANES)))
    _, bucket, side, rep, part, weight, checks, bands, *_ = zip(*rows, strict=True)
    side, rep, part, weight = np.array(side), np.array(rep), np.array(part), np.array(weight)
    prints = np.array(checks, np.int64).view(np.uint64).reshape(len(rows), lanes)
    bands = np.array(bands, np.int64)
    i, j = (np.flatnonzero(side == 0), np.flatnonzero(side == 1)) if side.any() else (np.arange(len(rows)),) * 2
    differ = np.zeros((len(i), len(j)), np.int64)
    for k in range(lanes):
        differ += np.bitwise_count(((prints[i, k][:, None] ^ prints[j, k][None, :]) + ones) & tops)
    near = (differ <= ROWS * BANDS - least) & (part[i][:, None] != part[j][None, :])
    near &= np.minimum(weight[i][:, None], weight[j][None, :]) >= np.maximum(weight[i][:, None], weight[j][None, :]) * (threshold - 1e-9)
    x, y = np.nonzero(near)
    differ = differ[x, y]
    x, y = i[x], j[y]
    same = bands[x] == bands[y]
    first = bands[x][np.arange(len(x)), same.argmax(1)] if len(x) else np.zeros(0)
    keep = (first == bucket[0]) & ((rep[x] < rep[y]) | bool(side.any()))
    return x[keep], y[keep], differ[keep]


def _units(batches: Iterator[pa.RecordBatch], columns: int) -> Iterator[list[tuple]]:
    """Rows of each unit with two or more, in partitions sorted by unit."""
    held: list = []
    for batch in sliced(batches):
        for row in zip(*(batch.column(c).to_pylist() for c in range(columns)), strict=True):
            if held and held[-1][0] != row[0]:
                if len(held) > 1:
                    yield held
                held = []
            held.append(row)
    if len(held) > 1:
        yield held


def _promising(threshold: float):
    """Only those rows of each unit that are in a likely pair."""
    kinds = [pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.list_(pa.int64()), pa.list_(pa.int64())]
    names = [c.split()[0] for c in UNIT.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _units(batches, len(kinds)):
            x, y, _ = _likely(rows, threshold)
            if len(x):
                some = [rows[i] for i in np.unique(np.concatenate([x, y]))]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*some, strict=True), kinds, strict=True)], names)

    return run


def _joiner(weights, threshold: float):
    """Links between components among the members (with h and tf) of each unit of work."""

    def links(rows: list) -> list:
        x, y, differ = _likely(rows, threshold)
        part, rep = [r[4] for r in rows], [r[3] for r in rows]
        root: dict = {}

        def find(p):
            while root.get(p, p) != p:
                p = root[p]
            return p

        vectors: dict = {}
        found = []
        for k in np.argsort(differ, kind="stable"):
            p, q = find(part[x[k]]), find(part[y[k]])
            if p == q:
                continue
            for at in (x[k], y[k]):
                if at not in vectors:
                    vectors[at] = weights.value.loaded(*rows[at][8:10])
            if similarity(vectors[x[k]], vectors[y[k]]) >= threshold - 1e-12:
                root[max(p, q)] = min(p, q)
                found.append((rep[x[k]], rep[y[k]]))
        return found

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _units(batches, 10):
            yield _pairs(links(rows))

    return run


def _pairs(links: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in range(2)], ["a", "b"])


def join_apart(members: DataFrame, facts: DataFrame, vectors: DataFrame, weights, threshold: float) -> DataFrame:
    """Links (a, b) between components, from buckets whose members (bucket, rep, part) are in several."""
    mixed = members.groupBy("bucket").agg(F.min("part").alias("p"), F.max("part").alias("q"), F.count("*").alias("n")).where("p < q").select("bucket", "n")
    mixed = cut(mixed)
    total = mixed.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    m = join_heavy(members, mixed, "bucket", "n", total).withColumn("blocks", F.ceil(F.col("n") / BLOCK).cast("int"))
    m = m.join(facts, "rep").withColumn("mine", F.pmod(F.xxhash64("rep"), "blocks").cast("int"))
    m = m.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    m = m.withColumn("unit", F.concat_ws(":", "bucket", F.least("mine", "other"), F.greatest("mine", "other")))
    m = m.withColumn("side", (F.col("mine") > F.col("other")).cast("int"))
    m = m.select("unit", "bucket", "side", "rep", "part", "weight", "checks", "bands")
    some = cut(m.repartition("unit").sortWithinPartitions("unit").mapInArrow(lean(_promising(threshold)), UNIT))
    ids = cut(some.select(F.col("rep").alias("row")).distinct())
    whole = some.join(keep_ids(vectors, ids, "row", ids.count()).select(F.col("row").alias("rep"), "h", "tf"), "rep").select(*some.columns, "h", "tf")
    return whole.repartition("unit").sortWithinPartitions("unit").mapInArrow(lean(_joiner(weights, threshold)), "a long, b long")


def _plausible(wa: str, wb: str, threshold: float):
    """Weights so unequal that no similarity of `threshold` is possible are ruled out exactly."""
    return F.least(wa, wb) >= F.greatest(wa, wb) * (threshold - 1e-9)


def _text_key(text: str):
    return F.md5(F.coalesce(F.col(text), F.lit("")).cast("binary"))


def _links(vectors: DataFrame, weights, threshold: float) -> DataFrame:
    """(node, component) of the rows of distinct texts that are linked to others; both are numbers of rows."""
    sig = cut(signatures(vectors, weights))
    members = cut(sig.select("rep", F.explode("bands").alias("bucket")))
    sizes = cut(members.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1"))
    total = sizes.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    members = cut(join_heavy(members, sizes, "bucket", "n", total))
    # the member that shares the most buckets with others is the likeliest to be near them all
    central = members.groupBy("rep").agg(F.sum("n").alias("central"))
    heads = members.join(central, "rep").groupBy("bucket").agg(F.max_by("rep", F.struct("central", -F.col("rep"))).alias("head"), F.max("n").alias("n"))
    shared = join_heavy(members.drop("n"), cut(heads), "bucket", "n", total).where("rep <> head").select("head", "rep").distinct()
    facts = sig.select("rep", "weight", "checks", "bands")
    shared = cut(shared.join(facts.drop("bands"), "rep"))
    stars = cut(shared.groupBy("head").agg(F.count("*").alias("n")))
    head_facts = cut(stars.join(facts.select(F.col("rep").alias("head"), F.col("weight").alias("head_weight"), F.col("checks").alias("head_checks")), "head"))
    alike = _plausible("weight", "head_weight", threshold) & _agree("checks", "head_checks", threshold)
    pairs = join_heavy(shared, head_facts, "head", "n", shared.count()).where(alike)
    links = cut(verify(cut(pairs.select(F.col("head").alias("a"), F.col("rep").alias("b"))), vectors, weights, threshold))
    labels = cut(connected_components(links))
    parts = members.join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("bucket", "rep", F.coalesce("component", "rep").alias("part"))
    more = cut(join_apart(cut(parts), facts, vectors, weights, threshold))
    return cut(connected_components(links.union(more))) if more.limit(1).count() else labels


def classify(docs: DataFrame, threshold: float = THRESHOLD, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text_key, class_id, class_size, kept) of the rows with a doc_id; text_key is the MD5 of the text."""
    rows = docs.where(F.col(doc_id).isNotNull()).select(F.monotonically_increasing_id().alias("row"), F.col(doc_id).cast("long").alias("doc_id"), _text_key(text).alias("text_key"), F.col(text).alias("text"))
    vectors = cut(shingled(rows))
    weights = docs.sparkSession.sparkContext.broadcast(fit_weights(vectors))  # 4 MB at any size
    classes = cut(vectors.groupBy("text_key").agg(F.min("row").alias("rep"), F.min("doc_id").alias("low"), F.count("*").alias("copies")))
    texts = classes.count()
    labels = _links(keep_ids(vectors.select("row", "h", "tf"), classes.select(F.col("rep").alias("row")), "row", texts), weights, threshold)
    classes = cut(classes.join(labels.withColumnRenamed("node", "rep"), "rep", "left").withColumn("part", F.coalesce("component", "rep")).drop("component"))
    groups = cut(classes.groupBy("part").agg(F.min(F.struct("low", "text_key")).alias("top"), F.sum("copies").alias("class_size"), F.count("*").alias("texts")))
    final = cut(join_heavy(classes, groups, "part", "texts", texts).select("text_key", "copies", "top", "class_size"))
    out = join_heavy(vectors.select("doc_id", "text_key"), final, "text_key", "copies", vectors.count())
    kept = (F.col("doc_id") == F.col("top.low")) & (F.col("text_key") == F.col("top.text_key"))
    return out.select("doc_id", "text_key", F.col("top.low").alias("class_id"), "class_size", kept.alias("kept"))


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, class_id, class_size, kept): one row per input row, class_id the least doc_id of its class.

    Null texts count as empty; equal texts (empty ones too) share a class; texts
    of fewer than five words are one shingle, and texts without words are alike only if equal.  Rows that repeat a doc_id with
    different texts are documents by themselves, each in the class of its own text; rows equal in doc_id and text are all
    kept or none.  A null doc_id is returned with a null class, class_size 1 and kept.  Other columns of `docs`
    are not read.  An empty table gives an empty result.
    """
    unnamed = docs.where(F.col(doc_id).isNull()).select(
        F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("class_id"), F.lit(1).cast("long").alias("class_size"), F.lit(True).alias("kept")
    )
    return classify(docs, threshold, doc_id, text).drop("text_key").union(unnamed)


def op1_minhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    """Class of every document: doc_id, class_id, class_size, kept."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage_dedup(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one document of each class stays, with its columns as they were.

    Rows that repeat a doc_id and its text stay once; rows without a doc_id stay.
    """
    heaps_given_back(spark)
    kept = cut(classify(docs).where("kept").select(F.col("doc_id").alias("_kept_id"), F.xxhash64("text_key").alias("_kept_key")))
    ids = cut(kept.distinct())
    n, repeated = ids.count(), kept.count()
    side = F.broadcast(ids) if n <= BROADCAST_IDS // 4 else ids
    keyed = docs.withColumn("_key", F.xxhash64(_text_key("text")))
    held = keyed.join(side, (F.col("doc_id") == F.col("_kept_id")) & (F.col("_key") == F.col("_kept_key")), "left_semi")
    held = held.dropDuplicates(["doc_id", "_key"]) if repeated > n else held
    return held.select(*docs.columns).unionByName(docs.where("doc_id IS NULL"))
