"""Hash ranks, buckets and levels of edges.

Ranks are 60-bit integers and compare as integers.  ``md5`` gives the same numbers in
any SQL engine; ``xx64`` is the fast one and stays inside generated code.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

RANK_BITS = 60
RANK_SEED, BUCKET_SEED = 1, 2


def hash60(*parts: Column, seed: Column | int, impl: str = "md5") -> Column:
    seed = seed if isinstance(seed, Column) else F.lit(seed)
    if impl == "md5":
        text = F.concat_ws(":", seed.cast("string"), *[p.cast("string") for p in parts])
        return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")
    if impl == "xx64":
        return F.shiftrightunsigned(F.xxhash64(seed.cast("long"), *parts), 4)
    raise ValueError(f"unknown hash {impl!r}")


def edge_rank(lo: Column, hi: Column, seed: Column | int = RANK_SEED, impl: str = "md5") -> Column:
    """Uniform rank of an edge; the ends come in canonical order, so direction does not matter."""
    return hash60(lo, hi, seed=seed, impl=impl)


def edge_bucket(lo: Column, hi: Column, k: Column | int, seed: Column | int = BUCKET_SEED, impl: str = "md5") -> Column:
    """Bucket 0 to k - 1, independent of the rank."""
    return F.pmod(hash60(lo, hi, seed=seed, impl=impl), F.lit(k) if isinstance(k, int) else k).cast("int")


def level_of(rank: Column, offset: int = 1) -> Column:
    """Geometric level of a rank: leading zeros of its 60 bits, plus `offset`.

    With offset 1 a rank exceeds level g with a chance of 2^-g, which the distinct-count estimate needs;
    offset 0 is kept to show that it halves that estimate.
    """
    bits = F.when(rank == 0, F.lit(0)).otherwise(F.length(F.bin(rank)))
    return (F.lit(RANK_BITS + offset) - bits).cast("int")


def threshold(p: float) -> int:
    """Ranks below it make up a share p."""
    return int(round(p * (1 << RANK_BITS)))
