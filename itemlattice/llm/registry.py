"""All queries of this subpackage and their SQL."""

from __future__ import annotations

import importlib

MODULES = ("chat_format", "exact_dedup", "token_files", "shard_store", "source_mix", "simhash_dedup", "byte_bpe", "quality_cnn", "multiset_hash", "language_id")


def collect(kind: str) -> dict:
    found: dict = {}
    for name in MODULES:
        found |= getattr(importlib.import_module(f"itemlattice.llm.{name}"), kind)
    return found
