"""Document fingerprints: digests of improbable byte windows in chained Bloom filters.

Every 64-byte window of a text has an entropy.  How often each entropy occurs in
the corpus ranks the windows: the rarer, the better a window identifies its text.
In every run of neighbouring windows the first of best rank scores a point, and
windows with enough points are features.  Their hashes go into Bloom filters, a new
one whenever the last has taken its share, so a digest grows with its text.
Digests compare by the bits that their filters share, less what chance explains.

Texts under SHORT_BYTES have few 64-byte windows, so 16-byte windows add to their features.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import mix, sliced

#: (bytes a window, windows a run, points of a feature)
LONG, SHORT = (64, 64, 16), (16, 16, 4)
SHORT_BYTES = 1024
LEVELS = 1000
FILTER_BITS, HASHES, PER_FILTER = 2048, 5, 160
CHANCE = 0.3
BATCH_BYTES = 400_000
BUCKET_DOCS, MOST_BUCKETS = 2_000, 65_536
_SCALE = 1 << 20


def _gains() -> np.ndarray:
    """n log n - (n - 1) log (n - 1) in whole 2^-20 bits, so that sums over windows are exact."""
    n = np.arange(LONG[0] + 2, dtype=np.float64)
    whole = np.round(np.where(n > 0, n * np.log2(np.maximum(n, 1)), 0) * _SCALE).astype(np.int64)
    return np.diff(whole, prepend=0)


GAINS = _gains()


def window_entropies(data: np.ndarray, width: int) -> np.ndarray:
    """Entropy level (0 to LEVELS) of every window of a byte array, the first one at its first byte.

    Sliding by one adds a byte and drops one; both change the sum of n log n by what
    their byte's count in width + 1 bytes says.  Counts follow from positions sorted by byte.
    """
    n = len(data)
    if n < width:
        return np.zeros(0, np.int64)
    order = np.argsort(data, kind="stable")
    key = data[order].astype(np.int64) * (n + 2 * width) + order
    first = np.searchsorted(key, key - width)  # earliest of the same byte up to width back
    index = np.arange(n)
    change = np.empty(n, np.int64)
    change[order] = GAINS[index - first + 1]
    # latest of the same byte up to width ahead: the inverse of `first`
    dropped = np.empty(n, np.int64)
    dropped[order] = GAINS[np.cumsum(np.bincount(first, minlength=n)) - index]
    change[width:] -= dropped[: n - width]
    total = np.cumsum(change)[width - 1 :]
    most = int(np.log2(width) * width * _SCALE)
    return np.clip((most - total) * LEVELS // most, 0, LEVELS)


def _batch(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of many texts end to end, with the start and length of each."""
    lens = np.array([len(t) for t in texts], np.int64)
    return np.frombuffer(b"".join(texts), np.uint8), np.cumsum(lens) - lens, lens


def _inside(n: int, starts: np.ndarray, lens: np.ndarray, width: int) -> np.ndarray:
    """Which windows lie within one text."""
    delta = np.zeros(n + 1, np.int64)
    full = lens >= width
    np.add.at(delta, starts[full], 1)
    np.add.at(delta, starts[full] + lens[full] - width + 1, -1)
    return np.cumsum(delta)[:n] > 0


def entropy_counts(texts: list[bytes]) -> np.ndarray:
    """How many windows have each entropy level; row 0 for long windows, row 1 for short ones."""
    out = np.zeros((2, LEVELS + 1), np.int64)
    for row, (scale, some) in enumerate(((LONG, texts), (SHORT, [t for t in texts if len(t) < SHORT_BYTES]))):
        data, starts, lens = _batch(some)
        levels = window_entropies(data, scale[0])
        inside = _inside(len(data), starts, lens, scale[0])[: len(levels)]
        out[row] = np.bincount(levels[inside], minlength=LEVELS + 1)
    return out


def ranks_of(counts: np.ndarray) -> np.ndarray:
    """Rank of each entropy level, 0 for the rarest in the corpus; equal counts rank by level, higher first."""
    ranks = np.empty((2, LEVELS + 1), np.int64)
    for row in range(2):
        ranks[row, np.lexsort((-np.arange(LEVELS + 1), counts[row]))] = np.arange(LEVELS + 1)
    return ranks


def fit_ranks(docs: DataFrame, text: str = "text") -> np.ndarray:
    """Ranks from the windows of all texts; 2 * 1001 counts come to the driver, whatever the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, held, size = np.zeros((2, LEVELS + 1), np.int64), [], 0
        for batch in sliced(batches):
            for t in batch.column(0).to_pylist():
                held.append((t or "").encode("utf-8", "surrogatepass"))
                size += len(held[-1])
                if size >= BATCH_BYTES:
                    total += entropy_counts(held)
                    held, size = [], 0
        if held:
            total += entropy_counts(held)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total.reshape(-1)[at])], ["level", "n"])

    rows = docs.select(F.col(text)).mapInArrow(run, "level int, n long").groupBy("level").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(2 * (LEVELS + 1), np.int64)
    for r in rows:
        counts[r.level] = r.n
    return ranks_of(counts.reshape(2, -1))


def _first_of_run(key: np.ndarray, run: int) -> np.ndarray:
    """The least key of `run` neighbours (a power of two) from each place on, by doubling."""
    width, low = 1, key
    while width < run:
        low = np.minimum(low[:-width], low[width:])
        width *= 2
    return low


_POWER = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_POWER), -1, 1 << 64))
_TABLES: dict[int, np.ndarray] = {}


def _powers(base: np.uint64, n: int) -> np.ndarray:
    held = _TABLES.get(int(base))
    if held is None or len(held) < n:
        held = np.full(max(n, 2 * BATCH_BYTES), base, np.uint64)
        held[0] = 1
        held = np.cumprod(held, dtype=np.uint64)
        if n <= 16 * BATCH_BYTES:
            _TABLES[int(base)] = held
    return held[:n]


def _features(texts: list[bytes], ranks: np.ndarray, scale: tuple) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of the improbable windows of each text, in order."""
    width, run, least = scale
    data, starts, lens = _batch(texts)
    n, docs = len(data), len(texts)
    if n < width:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    doc_of = np.repeat(np.arange(docs), lens)
    levels = window_entropies(data, width)
    chosen = np.zeros(len(levels), bool)
    inside = _inside(n, starts, lens, width)[: len(levels)]
    mask = np.int64((1 << 40) - 1)
    key = np.where(inside, ranks[levels], LEVELS + 2) << np.int64(40) | np.arange(len(levels))
    if len(key) >= run:
        low = _first_of_run(key, run)
        m = len(low)
        # runs whose first and last window are in one text
        one = inside[:m] & inside[run - 1 :] & (doc_of[:m] == doc_of[run - 1 : run - 1 + m])
        chosen = np.bincount(low[one] & mask, minlength=len(levels)) >= least
    has = np.bincount(doc_of[: len(levels)][chosen], minlength=docs) > 0
    for d in np.flatnonzero(~has & (lens >= width)):
        chosen[key[starts[d] : starts[d] + lens[d] - width + 1].min() & mask] = True
    at = np.flatnonzero(chosen)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * _powers(_POWER, n), out=sums[1:], dtype=np.uint64)
    # a window's polynomial, moved back to the first power so that its place does not matter
    return doc_of[at], mix((sums[at + width] - sums[at]) * _powers(_INVERSE, n)[at] + np.uint64(width))


def fingerprints(texts: list[bytes], ranks: np.ndarray) -> list[np.ndarray]:
    """Filters (rows of FILTER_BITS / 8 bytes) of each text; none for an empty one.

    A text shorter than a short window is one feature; one without a window of enough
    points has its window of best rank.
    """
    docs = len(texts)
    owner, hashes = _features(texts, ranks[0], LONG)
    some = np.array([i for i, t in enumerate(texts) if len(t) < SHORT_BYTES], np.int64)
    more_owner, more = _features([texts[i] for i in some], ranks[1], SHORT)
    tiny = [i for i in some if 0 < len(texts[i]) < SHORT[0]]
    whole = [int.from_bytes(hashlib.blake2b(texts[i], digest_size=8).digest(), "little") for i in tiny]
    owner = np.concatenate([owner, some[more_owner], np.array(tiny, np.int64)]).astype(np.int64)
    hashes = np.concatenate([hashes, more, np.array(whole, np.uint64)])
    order = np.argsort(owner, kind="stable")
    owner, hashes = owner[order], hashes[order]
    # each feature once, in order of its first place
    order = np.lexsort((np.arange(len(owner)), hashes, owner))
    a, b = owner[order], hashes[order]
    first = np.sort(order[np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1]))[: len(order)]])
    owner, hashes = owner[first], hashes[first]
    per_doc = np.bincount(owner, minlength=docs)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(per_doc) - per_doc, per_doc)
    filters = -(-per_doc // PER_FILTER)
    base = np.cumsum(filters) - filters
    bits = np.zeros((int(filters.sum()), FILTER_BITS), bool)
    row = base[owner] + nth // PER_FILTER
    for i in range(HASHES):
        bits[row, ((hashes >> np.uint64(11 * i)) & np.uint64(FILTER_BITS - 1)).astype(np.int64)] = True
    packed = np.packbits(bits, axis=1)
    return [packed[b : b + f] for b, f in zip(base, filters, strict=True)]


_ONES = np.array([bin(i).count("1") for i in range(256)], np.int64)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Normalised bit overlap of two digests, 0 to 1; two empty ones are alike, an empty and another are not."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    if a.shape == b.shape and (a == b).all():
        return 1.0
    na, nb = _ONES[a].sum(1), _ONES[b].sum(1)
    if (len(a), int(na.sum())) > (len(b), int(nb.sum())):
        a, b, na, nb = b, a, nb, na
    total = 0.0
    for row, ones in zip(a, na, strict=True):
        both = _ONES[row & b].sum(1)
        most = np.minimum(ones, nb)
        chance = ones * nb / FILTER_BITS
        floor = chance + CHANCE * (most - chance)
        score = np.where(both > floor, (both - floor) / np.maximum(most - floor, 1e-9), 0.0)
        total += float(np.clip(score, 0, 1).max())
    return total / len(a)


def encoded(filters: np.ndarray) -> str:
    return base64.b64encode(filters.tobytes()).decode()


def decoded(text: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(text), np.uint8).reshape(-1, FILTER_BITS // 8)


def fingerprint_documents(docs: DataFrame, ranks: np.ndarray | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fingerprint) of every whole text; null counts as empty, whose fingerprint is the empty string."""
    shared = docs.sparkSession.sparkContext.broadcast(fit_ranks(docs, text) if ranks is None else ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush(held: list) -> pa.RecordBatch:
            found = fingerprints([x[1] for x in held], shared.value)
            return pa.RecordBatch.from_arrays([pa.array([x[0] for x in held], pa.int64()), pa.array([encoded(f) for f in found], pa.string())], ["doc_id", "fingerprint"])

        held, size = [], 0
        for batch in sliced(batches):
            for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held.append((i, (t or "").encode("utf-8", "surrogatepass")))
                size += len(held[-1][1])
                if size >= BATCH_BYTES:
                    yield flush(held)
                    held, size = [], 0
        if held:
            yield flush(held)

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


def _edited(text: str, following: str) -> str:
    n = len(text) // 3
    return text[: len(text) - n] + following[:n]


def _in_order(docs: DataFrame) -> DataFrame:
    """Documents by descending doc_id in buckets, each with a copy of the first document after it.

    Bucket bounds are quantiles of doc_id, so buckets are even; at most MOST_BUCKETS bounds
    and border ids come to the driver.  A null doc_id sorts last; rows that repeat one
    follow each other by text.
    """
    n = docs.count()
    rank = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    docs = docs.withColumn("place", rank)
    count = min(MOST_BUCKETS, max(1, -(-n // BUCKET_DOCS)))
    bounds = []
    if count > 1:
        shares = [i / count for i in range(1, count)]
        bounds = sorted(set(docs.agg(F.percentile_approx("place", shares, 100_000)).first()[0]))
    bucket = _buckets(bounds)(F.col("place")) if bounds else F.lit(0)
    docs = docs.withColumn("bucket", bucket.cast("int"))
    tops = sorted((r.bucket, r.top) for r in docs.groupBy("bucket").agg(F.max("place").alias("top")).collect())
    after = {tops[(i + 1) % len(tops)][0]: b for i, (b, _) in enumerate(tops)}
    spark = docs.sparkSession
    guests = [(b, top, after[b]) for b, top in tops]
    if not guests:
        return docs.withColumn("guest", F.lit(False))
    table = spark.createDataFrame(guests, "bucket int, top long, before int")
    first = docs.join(F.broadcast(table), (docs.bucket == table.bucket) & (docs.place == table.top))
    # where a top id repeats, the first by text is the neighbour
    first = first.groupBy("before").agg(F.min_by(F.struct("doc_id", "text", "place"), F.coalesce("text", F.lit(""))).alias("x"))
    first = first.select("x.doc_id", "x.text", "x.place", F.col("before").alias("bucket"), F.lit(True).alias("guest"))
    return docs.withColumn("guest", F.lit(False)).unionByName(first)


def _buckets(bounds: list[int]):
    """Bucket of an id, the largest ids in bucket 0; the sorted bounds are bounded by MOST_BUCKETS."""
    edges = np.array(bounds, np.int64)

    @F.pandas_udf("int")
    def bucket(place: pd.Series) -> pd.Series:
        return pd.Series(len(edges) - np.searchsorted(edges, place.to_numpy()), dtype="int32")

    return bucket


def edited_and_next(docs: DataFrame, ranks: np.ndarray | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprints of every document and of its edited text, and how alike they and its successor's are.

    Successor: the next document by descending doc_id, after the last the first.  Edited: the last
    third of the code points gives way to as many first ones of the successor.  A null text is
    empty; a single document succeeds itself.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(fit_ranks(rows) if ranks is None else ranks)
    dealt = _in_order(rows)
    columns = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []  # (bucket, doc_id, text, guest)
        size = 0

        def flush(rows: list) -> pa.RecordBatch:
            pairs = [(a, b) for a, b in zip(rows, rows[1:], strict=False) if a[0] == b[0] and not a[3]]
            edits = [_edited(a[2], b[2]).encode("utf-8", "surrogatepass") for a, b in pairs]
            plain = [x[2].encode("utf-8", "surrogatepass") for x in rows]
            found = fingerprints(plain + edits, shared.value)
            own = {id(x): f for x, f in zip(rows, found, strict=False)}
            out = []
            for (a, b), e, f in zip(pairs, edits, found[len(rows) :], strict=True):
                mine = own[id(a)]
                out.append((a[1], len(a[2]), hashlib.sha256(e).hexdigest(), encoded(mine), encoded(f), likeness(mine, f), likeness(mine, own[id(b)])))
            cols = list(zip(*out, strict=True)) or [()] * 7
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], columns)

        for batch in sliced(batches):
            for b, i, t, g in zip(*(batch.column(c).to_pylist() for c in range(4)), strict=True):
                held.append((b, i, t or "", g))
                size += len(held[-1][2])
                if size >= BATCH_BYTES:
                    yield flush(held)
                    held, size = held[-1:], 0
        if len(held) > 1:
            yield flush(held)

    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    placed = dealt.repartition("bucket").sortWithinPartitions("bucket", "guest", F.col("place").desc(), "text")
    return placed.select("bucket", "doc_id", "text", "guest").mapInArrow(run, schema)


def op4_document_fingerprints(spark, sf_dir: str) -> DataFrame:
    """Fingerprints of every document and of its edited text."""
    return edited_and_next(spark.read.parquet(f"{sf_dir}/documents.parquet"))
