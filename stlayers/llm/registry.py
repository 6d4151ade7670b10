"""The queries of the training-data operators and the SQL they are held against."""

from __future__ import annotations

from . import bpe, embedding_dedup, jaccard, language, line_dedup, mixing, pii, quality, suffix_dedup, toxicity

MODULES = (line_dedup, mixing, pii, embedding_dedup, toxicity, suffix_dedup, jaccard, language, bpe, quality)
QUERIES = {k: q for m in MODULES for k, q in m.QUERIES.items()}
ORACLES = {k: s for m in MODULES for k, s in getattr(m, "ORACLE", {}).items()}
