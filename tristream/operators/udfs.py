"""Forms of the operators in Python functions, each next to a native one that it must agree with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.functions.hashing import hash60


def bloom_positions(facts: DataFrame, bits: int, hashes: int) -> DataFrame:
    """(lo, hi, positions): Bloom positions by double hashing of one native hash, in a vectorised function."""

    @F.pandas_udf("array<long>")
    def positions(h: pd.Series) -> pd.Series:
        x = h.to_numpy(np.int64)
        one, two = x & 0x3FFFFFFF, (x >> 30) | 1
        return pd.Series(list((one[:, None] + np.arange(hashes)[None, :] * two[:, None]) % bits))

    return facts.select("lo", "hi", positions(hash60(F.col("lo"), F.col("hi"), seed=101)).alias("positions"))


def bloom_positions_native(facts: DataFrame, bits: int, hashes: int) -> DataFrame:
    h = hash60(F.col("lo"), F.col("hi"), seed=101)
    one, two = h.bitwiseAND(F.lit(0x3FFFFFFF)), F.shiftright(h, 30).bitwiseOR(F.lit(1))
    return facts.select("lo", "hi", F.array(*[F.pmod(one + j * two, F.lit(bits)) for j in range(hashes)]).alias("positions"))


def grouped_records(hashed: DataFrame) -> DataFrame:
    """(bucket, lo, hi, t_in): records of each bucket by a fold over its edges in order."""

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["t_first", "lo", "hi"])
        low = pdf["rank"].cummin().shift(fill_value=np.iinfo(np.int64).max)
        out = pdf[pdf["rank"] < low]
        return out[["bucket", "lo", "hi", "t_first"]].rename(columns={"t_first": "t_in"})

    return hashed.groupBy("bucket").applyInPandas(fold, "bucket int, lo long, hi long, t_in long")


def register_changes(spark) -> None:
    """The table function sampled_changes(table): entries of sorted rows (bucket, rank) that are records, as SQL."""

    @F.udtf(returnType="bucket: int, rank: bigint, nth: int")
    class SampledChanges:
        def __init__(self):
            self.low: dict = {}

        def eval(self, row):
            low, n = self.low.get(row["bucket"], (None, 0))
            if low is None or row["rank"] < low:
                self.low[row["bucket"]] = (row["rank"], n + 1)
                yield row["bucket"], row["rank"], n + 1

    spark.udtf.register("sampled_changes", SampledChanges)


def sampled_changes(hashed: DataFrame) -> DataFrame:
    """(bucket, rank, nth): the same records through the table function, one partition a bucket."""
    spark = hashed.sparkSession
    register_changes(spark)
    hashed.select("bucket", "rank", "t_first", "lo", "hi").createOrReplaceTempView("hashed_edges")
    return spark.sql("SELECT bucket, rank, nth FROM sampled_changes(TABLE(SELECT bucket, rank, t_first FROM hashed_edges) PARTITION BY bucket ORDER BY t_first)")


def levels_by_batches(hashed: DataFrame) -> DataFrame:
    """(lo, hi, level): levels in numpy over Arrow batches."""
    import pyarrow as pa

    def run(batches: Iterator) -> Iterator:
        for b in batches:
            r = b.column(2).to_numpy(zero_copy_only=False)
            bits = np.where(r > 0, np.floor(np.log2(np.maximum(r, 1).astype(np.longdouble))) + 1, 0).astype(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array((61 - bits).astype(np.int32))], ["lo", "hi", "level"])

    return hashed.select("lo", "hi", "rank").mapInArrow(run, "lo long, hi long, level int")
