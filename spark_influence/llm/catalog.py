"""Queries and SQL of the corpus operators."""

from __future__ import annotations

from . import bpe, licenses, line_dedup, mixing, ngram_join, quality_classifier, quality_rules, shard, topk, warc

MODULES = (quality_classifier, bpe, shard, mixing, ngram_join, line_dedup, licenses, warc, quality_rules, topk)


def queries() -> dict:
    return {name: f for m in MODULES for name, f in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: q for m in MODULES for name, q in m.ORACLES.items()}
