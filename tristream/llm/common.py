"""Shared plumbing: tables, the shared work folder, word hashing, size-checked broadcasts."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tristream.sources.tables import driver_kept_small, native_memory_given_back

#: Rows of ids that may be broadcast: 16 MB of longs.  Beyond it the join shuffles.
BROADCAST_IDS = 2_000_000
#: Keys that may hold more than one part in so many of all rows: as many at most, so their facts can be broadcast.
HEAVY_KEYS = 1_000
WORD = re.compile(r"\w+")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def work_dir(spark: SparkSession) -> str:
    """A new folder below spark.checkpoint.dir.

    Where that is unset, a temporary one is set in local mode; on a cluster it is an error, as executors share no local folder.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.conf.get("spark.master", "local").startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="tristream-")
        spark.conf.set("spark.checkpoint.dir", base)
    return f"{base.rstrip('/')}/tristream/{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Write to the shared folder and read back: short lineage that survives lost executors."""
    spark = df.sparkSession
    driver_kept_small(spark)
    path = work_dir(spark)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def keep_ids(df: DataFrame, ids: DataFrame, key: str, n_ids: int, how: str = "left_semi") -> DataFrame:
    """Semi or anti join on an id table: broadcast up to BROADCAST_IDS ids, shuffled beyond."""
    return df.join(F.broadcast(ids) if n_ids <= BROADCAST_IDS else ids, key, how)


def join_heavy(rows: DataFrame, facts: DataFrame, key: str, size: str, total: int) -> DataFrame:
    """Inner join of rows with one fact row a key, with no key's rows in one task.

    `size` counts a key's rows among `total`, so at most HEAVY_KEYS keys hold more than total / HEAVY_KEYS of them: these facts
    are broadcast, and all other keys are joined as they come.  `facts` is read three times and should be a written table.
    """
    bound = max(64, total // HEAVY_KEYS)
    heavy = facts.where(F.col(size) > bound)
    hot = rows.join(F.broadcast(heavy), key)
    cold = rows.join(F.broadcast(heavy.select(key)), key, "left_anti").join(facts.where(F.col(size) <= bound), key)
    return hot.unionByName(cold)


def given_back() -> None:
    """Return memory that this process holds but does not use: a Python worker serves one stage after another and keeps it otherwise."""
    gc.collect()
    if (context := SparkContext._active_spark_context) is not None:  # on the driver, the JVM too: it holds what finished plans left
        context._jvm.System.gc()
        native_memory_given_back(context)
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only glibc has it
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def heaps_given_back(spark: SparkSession) -> None:
    """Return memory that the executors' JVMs hold but do not use, by one small task a core that asks for a collection.

    Otherwise a heap stays as large as the fullest stage made it, beside the Python workers of the next stage.
    """
    cores = spark.sparkContext.defaultParallelism
    spark.range(0, cores, 1, cores).select(F.expr("java_method('java.lang.System', 'gc')")).collect()


def lean(run):
    """A mapInArrow function that gives memory back before its first and after its last batch."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        given_back()
        yield from run(batches)
        given_back()

    return wrapped


def sliced(batches: Iterator[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """Arrow batches in slices, so that only few rows at a time are Python objects."""
    for batch in batches:
        for at in range(0, max(1, batch.num_rows), rows):
            yield batch.slice(at, rows)


class WordHashes(dict):
    """word -> 64-bit hash, remembered for up to `most` words and then begun anew."""

    def __init__(self, most: int = 250_000):
        super().__init__()
        self.most = most

    def __missing__(self, word: str) -> int:
        if len(self) >= self.most:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def word_hashes(text: str | None, memo: WordHashes) -> np.ndarray:
    """Hashes of the lower-cased words of a whole text."""
    words = WORD.findall((text or "").lower())
    return np.fromiter(map(memo.__getitem__, words), np.uint64, len(words))


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x7FB5D329728EA185)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x81DADEF4BC2DD44D)
    x ^= x >> np.uint64(33)
    return x


def shingles(words: np.ndarray, size: int) -> np.ndarray:
    """Hashes of all runs of `size` words; a shorter non-empty text is one shingle."""
    if not len(words):
        return words
    size = min(size, len(words))
    n = len(words) - size + 1
    out = np.zeros(n, np.uint64)
    for i in range(size):
        out = out * np.uint64(0x9E3779B97F4A7C15) + words[i : i + n]
    return mix(out)



def labelled_sample(labels: DataFrame, column: str, most: int, where=None) -> DataFrame:
    """(doc_id, label) of at most about `most` labelled documents, chosen by a hash of the doc_id.

    One row a document: the greatest label where rows repeat it.  Null ids and labels are left out.
    """
    rows = labels.where(F.col("doc_id").isNotNull() & F.col(column).isNotNull())
    if where is not None:
        rows = rows.where(where)
    rows = rows.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(column).cast("int").alias("label"))
    n = rows.count()
    if n > most:
        grain = 1 << 30
        rows = rows.where(F.pmod(F.xxhash64(F.col("doc_id"), F.lit(17)), F.lit(grain)) < int(most / n * grain))
    return rows


def with_target(docs: DataFrame, labels: DataFrame, column: str) -> DataFrame:
    """(doc_id, text, target): target tells documents with a label above 0 in a column, however many there are."""
    ids = labels.where(F.col("doc_id").isNotNull() & (F.col(column) > 0)).select(F.col("doc_id").cast("long").alias("_target_id")).distinct()
    side = F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids
    rows = docs.join(side, docs.doc_id == F.col("_target_id"), "left")
    return rows.select("doc_id", "text", F.col("_target_id").isNotNull().alias("target"))
