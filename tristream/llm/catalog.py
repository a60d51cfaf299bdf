"""Queries and oracle SQL of the training-data operators."""

from __future__ import annotations

import importlib

#: query name -> module; each module has a function of the query's name and may have ORACLE_SQL.
MODULES = {
    "op1_minhash_near_dedup": "minhash",
    "op2_embedding_near_dedup": "crosspoly",
    "op3_bpe_round_trip": "bpe",
    "op4_document_fingerprints": "fingerprint",
    "op5_secret_scan": "secrets",
    "op6_importance_resampling": "resample",
    "op7_cross_entropy_difference": "xent",
    "op8_mix_sources": "mixing",
    "op9_toxicity": "toxicity",
    "op10_token_counts": "attribution",
}


def _module(name: str):
    return importlib.import_module(f"tristream.llm.{MODULES[name]}")


def queries() -> dict:
    return {name: getattr(_module(name), name) for name in MODULES}


def oracle_sql() -> dict:
    return {name: sql for name in MODULES if (sql := getattr(_module(name), "ORACLE_SQL", None))}
