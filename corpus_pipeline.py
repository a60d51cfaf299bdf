"""Corpus pipeline: toxicity, near duplicates, secrets, mixing, encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; its result is written as
Parquet and read again as the next stage's documents.  All but the last return
the columns of `documents`.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tristream.llm.bpe import stage_encode
from tristream.llm.common import cut
from tristream.llm.minhash import stage_dedup
from tristream.llm.mixing import stage_mix
from tristream.llm.secrets import stage_secrets
from tristream.llm.toxicity import stage_toxicity
from tristream.sources.tables import driver_given_back

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def _lean(stage: Stage) -> Stage:
    """The stage, begun on a driver that holds nothing of the stages before."""

    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        driver_given_back(spark)
        return stage(spark, docs, sf_dir)

    return run


STAGES = [
    ("toxicity", _lean(stage_toxicity)),
    ("minhash_near_dedup", _lean(stage_dedup)),
    ("secret_scan", _lean(stage_secrets)),
    ("mix_sources", _lean(stage_mix)),
    ("bpe_encode", _lean(stage_encode)),
]

#: The stages are not expressible in SQL (trees, sampling hashes, a forest, byte-pair merges).
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole `documents` table."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = cut(stage(spark, docs, sf_dir))
    return docs
