"""All corpus queries and their SQL."""

from __future__ import annotations

import corpus_pipeline
from progression.llm import archives, backoff, lines, mixing, phrases, pseudonyms, quality, secrets, similar, tokens

MODULES = (backoff, secrets, lines, tokens, archives, pseudonyms, mixing, similar, quality, phrases)
QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()} | {"pipeline": corpus_pipeline.run}
ORACLES = {k: v for m in MODULES for k, v in m.ORACLES.items()} | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
