"""Quality by importance resampling with hashed n-gram models.

Unigrams and bigrams of words and punctuation are hashed into BUCKETS.  One bag of n-grams is counted over
target text (documents labelled good) and one over all documents; a document's
importance weight is the ratio of its likelihoods under both: the sum of log ratios over its n-grams.  Gumbel noise is
added and the k greatest are kept: a sample without replacement in proportion to the weights.

Log weights grow with length, so length decides much among long documents.  `temper` is for those who want less of it, and off by
default: the log ratio is then the mean over a document's n-grams times at most `temper` n-grams.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tristream.llm.common import WordHashes, cut, mix, sliced, with_target

BUCKETS, SMOOTH = 10_000, 1.0
BINS, EDGE_ROWS = 4096, 100_000
TOKEN = re.compile(r"\w+|[^\w\s]+")


def ngram_buckets(text: str | None, memo: WordHashes) -> np.ndarray:
    """Buckets of the unigrams and bigrams of words and runs of punctuation, case kept."""
    tokens = TOKEN.findall(text or "")
    w = np.fromiter(map(memo.__getitem__, tokens), np.uint64, len(tokens))
    pairs = mix(w[:-1] * np.uint64(0x9E3779B97F4A7C15) + w[1:])
    return (np.concatenate([mix(w), pairs]) % np.uint64(BUCKETS)).astype(np.int64)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    memo, counts = WordHashes(), np.zeros((2, BUCKETS), np.int64)
    for b in sliced(batches):
        for text, target in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            n = np.bincount(ngram_buckets(text, memo), minlength=BUCKETS)
            counts[0] += n
            if target:
                counts[1] += n
    at = np.flatnonzero(counts[0])
    yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(counts[0][at]), pa.array(counts[1][at])], ["bucket", "raw_n", "target_n"])


def fit_ratio(docs: DataFrame) -> np.ndarray:
    """log p(bucket | target) - log p(bucket | all); BUCKETS counts come to the driver, whatever the corpus."""
    rows = docs.select("text", "target").mapInArrow(_count, "bucket int, raw_n long, target_n long")
    counts = np.full((2, BUCKETS), SMOOTH)
    for r in rows.groupBy("bucket").agg(F.sum("raw_n").alias("raw_n"), F.sum("target_n").alias("target_n")).collect():
        counts[:, r.bucket] += r.raw_n, r.target_n
    p = np.log(counts) - np.log(counts.sum(1, keepdims=True))
    return p[1] - p[0]


def log_weights(docs: DataFrame, ratio: np.ndarray, temper: int | None = None) -> DataFrame:
    """(doc_id, noise, log_weight, n_grams) of (doc_id, noise, text); 0 for texts without words, null ones included."""
    shared = docs.sparkSession.sparkContext.broadcast(ratio)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = WordHashes()
        for b in sliced(batches):
            grams = [ngram_buckets(t, memo) for t in b.column(2).to_pylist()]
            n = np.array([len(g) for g in grams], np.int64)
            # sums in whole millionths, the same in any order
            w = np.array([np.rint(shared.value[g] * 1e6).astype(np.int64).sum() for g in grams], np.float64) / 1e6
            if temper is not None:
                w = w / np.maximum(n, 1) * np.minimum(n, temper)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(w), pa.array(n)], ["doc_id", "noise", "log_weight", "n_grams"])

    return docs.select("doc_id", "noise", "text").mapInArrow(run, "doc_id long, noise long, log_weight double, n_grams long")


def place_of_kth(rows: DataFrame, k: int, key: str = "key", ties: tuple = ("doc_id", "noise")) -> tuple | None:
    """(key, ties...) of the k-th greatest row; None if there are no more than k rows.

    Bins narrow down to few rows around it; only bin counts and one row come to the driver.  Rows equal in key and
    ties are counted as one group, and take their place together.
    """
    low, high, n = rows.agg(F.min(key), F.max(key), F.count(key)).first()
    if n <= k:
        return None
    above = 0
    while True:
        width = (high - low) / BINS
        within = rows.where((F.col(key) >= low) & (F.col(key) <= high))
        step = F.least(F.floor((F.col(key) - low) / width), F.lit(BINS - 1)) if width > 0 else F.lit(0)
        bins = sorted(((r.bin, r.n) for r in within.groupBy(step.alias("bin")).agg(F.count("*").alias("n")).collect()), reverse=True)
        for at, size in bins:
            if above + size >= k:
                break
            above += size
        edge = within.where(step == at)
        if size <= EDGE_ROWS or width < 1e-12:
            break
        low, high = edge.agg(F.min(key), F.max(key)).first()
    groups = edge.groupBy(key, *ties).agg(F.count("*").alias("n"))
    order = Window.partitionBy(F.lit(0)).orderBy(F.col(key).desc(), *[F.col(c).asc_nulls_last() for c in ties])
    groups = groups.select(key, *ties, "n", F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))
    return tuple(groups.where((F.col("upto") >= k - above) & (F.col("upto") - F.col("n") < k - above)).first()[:-2])


def importance_sample(
    docs: DataFrame, labels: DataFrame, column: str = "quality", share: float | None = None, seed: int = 3, temper: int | None = None,
    doc_id: str = "doc_id", text: str = "text",
) -> DataFrame:
    """(doc_id, log_weight, gumbel_key, selected), one row per input row.

    Target text: all documents labelled 1.  `share` of the rows are
    selected; by default the share of good ones among labelled documents (all without labels).
    Texts without words weigh 0.  Noise follows from doc_id and text, so rows that repeat an id with different texts have noise of their
    own; rows equal in both are selected together.  A null doc_id comes last among ties.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    if share is None:
        share = labels.where(F.col(column).isNotNull()).agg(F.avg((F.col(column) > 0).cast("double"))).first()[0]
        share = 1.0 if share is None else share
    noise = F.xxhash64(F.lit(seed), F.coalesce("doc_id", F.lit(-1)), F.coalesce("text", F.lit("")))
    weights = log_weights(rows.withColumn("noise", noise), fit_ratio(with_target(rows, labels, column)), temper)
    u = (F.pmod("noise", F.lit(1 << 50)) + 0.5) / float(1 << 50)
    keyed = cut(weights.withColumn("gumbel_key", F.col("log_weight") - F.log(-F.log(u))))
    n = keyed.count()
    k = round(share * n)
    last = place_of_kth(keyed, k, "gumbel_key") if k else None
    if not k:
        chosen = F.lit(False)
    elif last is None:
        chosen = F.lit(True)
    else:
        key, doc, own = last
        after = F.col("doc_id").isNotNull() if doc is None else F.coalesce(F.col("doc_id") < doc, F.lit(False))
        tie = after | (F.col("doc_id").eqNullSafe(F.lit(doc)) & (F.col("noise") <= own))
        chosen = (F.col("gumbel_key") > key) | ((F.col("gumbel_key") == key) & tie)
    return keyed.select("doc_id", "log_weight", "gumbel_key", chosen.alias("selected"))


def op6_importance_resampling(spark, sf_dir: str) -> DataFrame:
    """Importance weight of every document, and whether the sample holds it."""
    return importance_sample(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
