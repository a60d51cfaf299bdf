"""Near-duplicate vectors by cross-polytope hashing after fast Hadamard rotations.

A vector is rotated by three rounds of random signs and a fast Hadamard
transform; the signed axis that it lies closest to is one hash out of 2 * d.
`k` hashes make a bucket; `tables` buckets are kept for each vector, and every
vector also probes the buckets in which one hash is replaced by its second
closest axis.  A pair is a candidate where one's own bucket is among the
other's own or probed ones; candidates are verified by cosine in double precision.

`k` follows from the number of vectors, so that buckets of unrelated vectors stay
small at any size, and `tables` from the chance to agree at the threshold, measured for the dimension at hand, so that the
chance to miss a pair at the threshold stays below MISS.

Buckets hold numbers and SKETCH_BITS signs of two more rotations, not vectors.  Large buckets are dealt into blocks by a hash, and
every two blocks of a bucket are one unit of work.  A first pass over units keeps the members whose signs are likely
for a pair at the threshold; these alone bring their vectors to the second, which ends in counts and a
spanning forest, never in a list of pairs.  A pair is counted in the first bucket of all that it
shares, so no distinct over pairs is needed.  Equal vectors are one class, and classes have numbers of their own, so rows
that repeat a vec_id with different vectors are vectors by themselves.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import cut, join_heavy, sliced
from tristream.llm.components import connected_components

THRESHOLD = 0.95
BUCKET, BLOCK = 64, 256
MISS = 1e-5
SKETCH_BITS, LOST = 128, 1e-8
#: Heavy buckets that may be broadcast.
BROADCAST_BUCKETS = 200_000


def hash_shape(n: int, dimension: int, threshold: float = THRESHOLD) -> tuple[int, int]:
    """(hashes a bucket, tables) for n vectors."""
    sides = 2 * padded(dimension)
    k = min(4, max(1, math.ceil(math.log(max(1, n / BUCKET)) / math.log(sides))))
    return k, max(1, math.ceil(math.log(MISS) / math.log(1 - agreement(dimension, k, threshold))))


@functools.cache
def agreement(dimension: int, k: int, threshold: float, pairs: int = 4000) -> float:
    """Chance that two vectors at the threshold share a bucket of a table when probes count, less three standard errors; drawn by a fixed seed."""
    if dimension < 2 or threshold >= 1:
        return 1 - MISS
    rng = np.random.default_rng(1)
    x = rng.normal(size=(pairs, dimension))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    z = rng.normal(size=x.shape)
    z -= (z * x).sum(1, keepdims=True) * x
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    y = threshold * x + math.sqrt(1 - threshold**2) * z
    (a, p), (b, q) = axis_codes(x, k, 2), axis_codes(y, k, 2)
    hit = ((a == b) | (p == b[:, :, None]).any(2) | (q == a[:, :, None]).any(2)).mean()
    return float(np.clip(hit - 3 * math.sqrt(hit * (1 - hit) / pairs), MISS, 1 - MISS))


def sketch_limit(threshold: float, bits: int = SKETCH_BITS, lost: float = LOST) -> int:
    """Most signs in which a pair at the threshold differs, but for a chance of `lost`."""
    p = math.acos(max(-1.0, min(1.0, threshold))) / math.pi
    left = 1.0
    for m in range(bits):
        left -= math.comb(bits, m) * p**m * (1 - p) ** (bits - m)
        if left <= lost:
            return m
    return bits


def padded(d: int) -> int:
    return 1 << max(1, (d - 1).bit_length())


def hadamard(x: np.ndarray) -> np.ndarray:
    """Fast transform of the rows; their length is a power of two."""
    n, d = x.shape
    step = 1
    while step < d:
        x = x.reshape(n, d // (2 * step), 2, step)
        x = np.stack([x[:, :, 0] + x[:, :, 1], x[:, :, 0] - x[:, :, 1]], axis=2).reshape(n, d)
        step *= 2
    return x / math.sqrt(d)


def unit(v: list | None) -> np.ndarray | None:
    """The direction of a vector; None if it is null, empty, zero or holds a null or non-finite component."""
    if not v or None in v:
        return None
    x = np.asarray(v, np.float64)
    if not np.isfinite(x).all() or not (top := np.abs(x).max()):
        return None
    x = x / top
    return x / np.sqrt((x * x).sum())


def sketches(x: np.ndarray, seed: int = 23) -> np.ndarray:
    """SKETCH_BITS signs of rotated unit vectors as two longs each."""
    d = padded(x.shape[1])
    wide = np.zeros((len(x), d))
    wide[:, : x.shape[1]] = x
    rng = np.random.default_rng(seed)
    signs: list[np.ndarray] = []
    while sum(s.shape[1] for s in signs) < SKETCH_BITS:
        y = wide
        for _ in range(3):
            y = hadamard(y * rng.choice((-1.0, 1.0), d))
        signs.append(y[:, :SKETCH_BITS] > 0)
    return np.packbits(np.concatenate(signs, axis=1)[:, :SKETCH_BITS], axis=1).view(np.int64)


def axis_codes(x: np.ndarray, k: int, tables: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Own codes (n, tables) and probed codes (n, tables, k) of unit vectors."""
    n, d0 = x.shape
    d = padded(d0)
    wide = np.zeros((n, d))
    wide[:, :d0] = x
    rng = np.random.default_rng(seed)
    own, probes = np.zeros((n, tables), np.int64), np.zeros((n, tables, k), np.int64)
    for t in range(tables):
        first, second = [], []
        for _ in range(k):
            y = wide
            for _ in range(3):
                y = hadamard(y * rng.choice((-1.0, 1.0), d))
            size = np.abs(y)
            rows, best = np.arange(n), size.argmax(1)
            first.append(2 * best + (y[rows, best] < 0))
            size[rows, best] = -1
            next_best = size.argmax(1)
            second.append(2 * next_best + (y[rows, next_best] < 0))
        for j in range(k):
            own[:, t] = own[:, t] * (2 * d) + first[j]
        for p in range(k):
            for j in range(k):
                probes[:, t, p] = probes[:, t, p] * (2 * d) + (second[j] if j == p else first[j])
    return own, probes


def _keys(vectors: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            units = [unit(v) for v in batch.column(2).to_pylist()]
            data = [None if u is None else u.tobytes() for u in units]
            keys = [None if x is None else xxhash.xxh3_128_hexdigest(x) for x in data]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(keys, pa.string()), pa.array(data, pa.binary())], ["row", "vec_id", "key", "unit"])

    return vectors.mapInArrow(run, "row long, vec_id long, key string, unit binary")


CODED = "rep long, copies long, dim int, unit binary, s1 long, s2 long, codes array<long>"


def _coded(reps: DataFrame, k: int, tables: int) -> DataFrame:
    """Vectors (rep, unit, copies) with their signs and, table by table, the codes of their own and probed buckets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in sliced(batches):
            rows = list(zip(*(whole.column(i).to_pylist() for i in range(3)), strict=True))
            for dim in {len(r[1]) for r in rows}:
                some = [r for r in rows if len(r[1]) == dim]
                x = np.stack([np.frombuffer(r[1], np.float64) for r in some])
                own, probes = axis_codes(x, k, tables)
                codes = np.concatenate([own[:, :, None], probes], axis=2).reshape(len(some), -1)
                signs = sketches(x)
                columns = [
                    pa.array([r[0] for r in some], pa.int64()), pa.array([r[2] for r in some], pa.int64()), pa.array([dim // 8] * len(some), pa.int32()),
                    pa.array([r[1] for r in some], pa.binary()), pa.array(signs[:, 0]), pa.array(signs[:, 1]), pa.array(list(codes), pa.list_(pa.int64())),
                ]
                yield pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in CODED.split(", ")])

    return reps.select("rep", "unit", "copies").mapInArrow(run, CODED)


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of the rows of each unit (dim, at, code, i, j) with two or more, in partitions sorted by these."""

    def edges(t: pa.Table) -> np.ndarray:
        new = np.zeros(len(t), bool)
        new[0] = True
        for c in UNIT:
            x = t[c].to_numpy()
            new[1:] |= x[1:] != x[:-1]
        return np.append(np.flatnonzero(new), len(t))

    rest: pa.Table | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        t = t if rest is None else pa.concat_tables([rest, t])
        at = edges(t)
        for a, b in zip(at[:-2], at[1:-1], strict=True):
            if b - a > 1:
                yield t.slice(a, b - a)
        rest = t.slice(at[-2])
    if rest is not None and len(rest) > 1:
        yield rest


UNIT = ("dim", "at", "code", "i", "j")


def _likely(t: pa.Table, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Places (x, y) of the pairs of a unit, each once, one of whose own bucket it is and whose signs differ in `limit` at most."""
    own, side, rep = t["own"].to_numpy(), t["side"].to_numpy(), t["rep"].to_numpy()
    none = np.zeros(0, np.int64)
    if not own.any():
        return none, none
    left, right = (np.flatnonzero(side == 0), np.flatnonzero(side == 1)) if side.any() else (np.arange(len(t)),) * 2
    differ = np.zeros((len(left), len(right)), np.uint8)
    for c in ("s1", "s2"):
        s = t[c].to_numpy()
        differ += np.bitwise_count(s[left].view(np.uint64)[:, None] ^ s[right].view(np.uint64)[None, :])
    near = (differ <= limit) & (own[left][:, None] | own[right][None, :])
    x, y = np.nonzero(near)
    x, y = left[x], right[y]
    keep = rep[x] != rep[y] if side.any() else rep[x] < rep[y]
    return x[keep], y[keep]


def _promising(limit: int):
    """Only those rows of each unit that are in a likely pair."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _grouped(batches):
            x, y = _likely(t, limit)
            if len(x):
                yield from t.take(pa.array(np.unique(np.concatenate([x, y])))).combine_chunks().to_batches()

    return run


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least member of each one's component, by hooking and pointer jumping."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        after = root.copy()
        np.minimum.at(after, root[a], low)
        np.minimum.at(after, root[b], low)
        after = np.minimum(after, after[after])
        if (after == root).all():
            return root
        root = after


def _compare(threshold: float, k: int, tables: int, limit: int):
    """Counts and spanning links of every unit, whose rows have their vectors and codes."""

    def block(t: pa.Table) -> tuple | None:
        a, b = _likely(t, limit)
        if not len(a):
            return None
        rep, copies, at = t["rep"].to_numpy(), t["copies"].to_numpy(), int(t["at"][0].as_py())
        unit = np.stack([np.frombuffer(u, np.float64) for u in t["unit"].to_pylist()])
        names, inverse = np.unique(rep, return_inverse=True)
        links, i, j = np.zeros(len(names)), [], []
        for cut_at in range(0, len(a), 1 << 16):  # so many pairs at a time
            p, q = a[cut_at : cut_at + (1 << 16)], b[cut_at : cut_at + (1 << 16)]
            close = np.einsum("nd,nd->n", unit[p], unit[q]) >= threshold
            i.append(p[close])
            j.append(q[close])
        i, j = np.concatenate(i), np.concatenate(j)
        if not len(i):
            return None
        codes = np.array(t["codes"].to_pylist(), np.int64).reshape(-1, tables, k + 1)
        here, keep = int(t["code"][0].as_py()), []
        for cut_at in range(0, len(i), 1 << 14):
            # the first bucket that both share: the earliest table, then the least code in it
            ci, cj = codes[i[cut_at : cut_at + (1 << 14)]], codes[j[cut_at : cut_at + (1 << 14)]]
            never = np.int64(1 << 62)
            mine = np.where((cj == ci[:, :, :1]).any(2), ci[:, :, 0], never)
            theirs = np.where((ci == cj[:, :, :1]).any(2), cj[:, :, 0], never)
            shared = np.minimum(mine, theirs)
            first = (shared < never).argmax(1)
            keep.append((first == at) & (shared[np.arange(len(ci)), first] == here))
        keep = np.concatenate(keep)
        i, j = i[keep], j[keep]
        if not len(i):
            return None
        x, y = inverse[i], inverse[j]
        links = np.bincount(x, copies[j], len(names)) + np.bincount(y, copies[i], len(names))
        root = _roots(len(names), x, y)
        hit = np.flatnonzero(links)
        return names[hit], links[hit].astype(np.int64), names[root[hit]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _grouped(batches):
            if (found := block(t)) is not None:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in found], ["rep", "n", "root"])

    return run


def _dealt(coded: DataFrame, k: int) -> DataFrame:
    """(dim, at, code, i, j, side, own, rep, s1, s2): own and probed buckets, those above BLOCK rows as pairs of blocks."""
    slots = coded.select("rep", "dim", "s1", "s2", F.posexplode("codes").alias("slot", "code"))
    entries = cut(slots.select("dim", F.expr(f"slot div {k + 1}").cast("int").alias("at"), "code", (F.col("slot") % (k + 1) == 0).alias("own"), "rep", "s1", "s2"))
    keys = ["dim", "at", "code"]
    sizes = entries.groupBy(*keys).agg(F.count("*").alias("n"), F.max("own").alias("owned")).where(F.col("n") > 1)
    large = cut(sizes.where(F.col("n") > BLOCK).select(*keys, F.when(F.col("owned"), F.ceil(F.col("n") / BLOCK)).otherwise(0).cast("int").alias("blocks")))
    side = F.broadcast(large) if large.count() <= BROADCAST_BUCKETS else large
    blocks = F.coalesce("blocks", F.lit(1))
    e = entries.join(side, keys, "left").withColumn("mine", F.when(blocks > 0, F.pmod(F.xxhash64("rep"), F.greatest(blocks, F.lit(1)))).cast("int"))
    e = e.where(blocks > 0).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    return e.select(*keys, F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), (F.col("mine") > F.col("other")).cast("int").alias("side"), "own", "rep", "s1", "s2")


def near_vectors(
    vectors: DataFrame, threshold: float = THRESHOLD, shape: tuple[int, int] | None = None,
    vec_id: str = "vec_id", embedding: str = "embedding",
) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per input row.

    n_links: other vectors with a cosine of at least `threshold` that were found, equal ones
    included; component_id: least vec_id reachable by links.  Vectors that are null, empty, zero or hold
    a null or non-finite component link with nothing, and so do vectors of different length or
    without a vec_id.  Rows that repeat a vec_id are vectors by themselves, each with the links of its own vector.  An empty table gives an empty result; other columns are not read.
    """
    rows = vectors.select(F.monotonically_increasing_id().alias("row"), F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).alias("embedding"))
    keyed = cut(_keys(rows))
    valid = keyed.where("key IS NOT NULL AND vec_id IS NOT NULL")
    classes = cut(valid.groupBy("key").agg(F.min("row").alias("rep"), F.min("vec_id").alias("low"), F.count("*").alias("copies")))
    n = classes.count()
    dimension = (valid.agg(F.max(F.length("unit"))).first()[0] or 8) // 8
    k, tables = shape or hash_shape(n, dimension, threshold)
    limit = sketch_limit(threshold)
    reps = valid.select(F.col("row").alias("rep"), "unit").join(classes.select("rep", "copies"), "rep")
    coded = cut(_coded(reps, k, tables))
    dealt = _dealt(coded, k)
    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in dealt.schema.fields)
    some = cut(dealt.repartition(*UNIT).sortWithinPartitions(*UNIT).mapInArrow(_promising(limit), kinds))
    whole = some.join(coded.select("rep", "copies", "unit", "codes"), "rep")
    found = cut(whole.repartition(*UNIT).sortWithinPartitions(*UNIT).mapInArrow(_compare(threshold, k, tables, limit), "rep long, n long, root long"))
    linked = found.groupBy("rep").agg(F.sum("n").alias("n"))
    labels = connected_components(found.select("rep", "root"), "rep", "root").withColumnRenamed("node", "rep")
    final = classes.join(linked, "rep", "left").join(labels, "rep", "left")
    final = cut(final.select("key", "low", "copies", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("part")))
    groups = cut(final.groupBy("part").agg(F.min("low").alias("component_id"), F.count("*").alias("members")))
    final = cut(join_heavy(final, groups, "part", "members", n).select("key", "copies", "n_links", "component_id"))
    out = join_heavy(valid.select("vec_id", "key"), final, "key", "copies", valid.count()).select("vec_id", "n_links", "component_id")
    alone = keyed.where("key IS NULL OR vec_id IS NULL").select(
        "vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")
    )
    return out.union(alone).select("*", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op2_embedding_near_dedup(spark, sf_dir: str) -> DataFrame:
    """Links and component of every vector."""
    return near_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


ORACLE_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
ok AS (SELECT * FROM v WHERE e IS NOT NULL AND len(e) > 0 AND NOT list_contains(list_transform(e, lambda x: x IS NULL OR NOT isfinite(x)), true)
         AND list_max(list_transform(e, lambda x: abs(x))) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.vec_id <> b.vec_id
      WHERE list_cosine_similarity(a.e, b.e) >= 0.95),
r(a, b) AS (SELECT vec_id, vec_id FROM v UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a),
n AS (SELECT a, count(*) AS n_links FROM l GROUP BY a)
SELECT v.vec_id, coalesce(n.n_links, 0)::BIGINT AS n_links, c.component_id, v.vec_id = c.component_id AS kept
FROM v JOIN c ON c.a = v.vec_id LEFT JOIN n ON n.a = v.vec_id
"""
