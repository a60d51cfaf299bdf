"""Distinct-edge estimates from the sampler's own buckets."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tristream.functions.probability import PER_BUCKET
from tristream.operators.prefix import running_sums


def change_log(timeline: DataFrame, k: int, by: tuple = ()) -> DataFrame:
    """(by..., t, q_before, n_hat): each rise of a bucket's level, the chance of a rise before it, the estimate after it.

    The chance of a rise is the mean of 2^-level over buckets, 1 at first, so each rise adds its inverse.
    Both are running sums over rises, the second of a column that needs the first.
    """
    log = rises_before(timeline, k, by).withColumn("step", 1 / F.col("q_before"))
    return running_sums(log, "t", {"n_hat": "step"}, by).select(*by, "t", "q_before", "n_hat")


def rises_before(timeline: DataFrame, k: int | Column, by: tuple = ()) -> DataFrame:
    """(by..., t, q_before): each rise of a bucket's level, and the chance of a rise before it; k is a number or one of the columns `by`."""
    rises = timeline.where("level > prev_level").select(*by, F.col("t_in").alias("t"), "level", "prev_level")
    dq = (F.pow(F.lit(2.0), -F.col("level")) - F.pow(F.lit(2.0), -F.col("prev_level"))) / k
    log = running_sums(rises.withColumn("dq", dq), "t", {"fallen": "dq"}, by, before=True)
    return log.select(*by, "t", (1 + F.col("fallen")).alias("q_before"))


def martingale(timeline: DataFrame, k: int | Column, by: tuple = ()) -> DataFrame:
    """The estimate at the end (by...: per group): n_hat, and the variance of it that the log implies.

    The sum of inverses needs q before each rise but no running total of it.
    """
    log = rises_before(timeline, k, by)
    agg = log.groupBy(*by).agg(
        F.sum(1 / F.col("q_before")).alias("n_hat"),
        F.sum((1 - F.col("q_before")) / (F.col("q_before") * F.col("q_before"))).alias("s"),
        F.min("q_before").alias("q_min"),
    )
    # the least chance counts 1 / q_min for the wait that has not ended, in place of its own term
    variance = F.col("s") - (1 - F.col("q_min")) / (F.col("q_min") * F.col("q_min")) + 1 / F.col("q_min")
    return agg.select(*by, "n_hat", variance.alias("variance"))


def harmonic(sample: DataFrame, k: int, by: tuple = ()) -> DataFrame:
    """Estimate from levels alone: order-free, so samples of several sites can be merged first.

    The usual bias constant of register-based counts; linear counting while many buckets are empty.
    """
    constant = 0.7213 / (1 + 1.079 / k)
    agg = (sample.groupBy(*by) if by else sample.groupBy()).agg(F.coalesce(F.sum(F.pow(F.lit(2.0), -F.col("level"))), F.lit(0.0)).alias("s"), F.count("*").alias("c"))
    raw = F.lit(constant * k * k) / (F.col("s") + (k - F.col("c")))
    linear = F.lit(float(k)) * F.log(F.lit(float(k)) / (k - F.col("c")))
    return agg.select(*by, F.when((raw <= 2.5 * k) & (F.col("c") < k), linear).otherwise(raw).alias("n_hat"), F.col("c").alias("nonempty"))


def bottom_k_distinct(sample: DataFrame, k: int) -> DataFrame:
    """(k - 1) / r_k from the k-th least rank; the exact count while the sample is not full."""
    full = F.lit(float(k - 1)) / (F.max("rank") / float(1 << 60))
    return sample.agg(F.when(F.count("*") >= k, full).otherwise(F.count("*").cast("double")).alias("n_hat"))


def predicted_sd(k: int) -> float:
    """Relative spread of the martingale estimate for 128 buckets or more."""
    return math.sqrt(1 / (PER_BUCKET * k))
