"""Queries of this subpackage, and SQL where SQL can express them."""

from __future__ import annotations

from .bpe import op4_byte_bpe
from .embedding_dedup import op10_embedding_dedup
from .language import op3_language_id
from .ngram_join import op8_ngram_jaccard_join
from .packing import op5_best_fit_packing
from .pii import op7_pii
from .quality import op1_quality_rules
from .sharding import op9_sharding, op9_sql
from .token_counts import op6_token_counts
from .token_files import op2_token_files

QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_token_files, op3_language_id, op4_byte_bpe, op5_best_fit_packing, op6_token_counts, op7_pii, op8_ngram_jaccard_join, op9_sharding, op10_embedding_dedup)}
ORACLES: dict[str, str] = {"op9_sharding": op9_sql()}
