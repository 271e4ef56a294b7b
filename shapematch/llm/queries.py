"""The queries of this folder and the pipeline, by name, and their SQL."""

from __future__ import annotations

import corpus_pipeline

from . import bpe, debruijn, hnsw, lines, mixing, ngram_join, quality_cnn, rules, secrets, token_counts

_MODULES = [quality_cnn, hnsw, mixing, debruijn, rules, secrets, token_counts, bpe, lines, ngram_join]

QUERIES = {name: f for m in _MODULES for name, f in m.QUERIES.items()} | {"pipeline": corpus_pipeline.run}
ORACLES = {name: sql for m in _MODULES for name, sql in getattr(m, "ORACLES", {}).items()}
