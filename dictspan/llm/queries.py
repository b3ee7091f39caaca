"""Queries and SQL of the corpus operators, for ``__spark_entry__.py``."""

from __future__ import annotations

from dictspan.llm.decontaminate import op2_decontaminate
from dictspan.llm.embeddings import op4_embedding_near_dedup
from dictspan.llm.langid import op9_language_id
from dictspan.llm.licenses import op6_license_scan
from dictspan.llm.lm_score import op8_lm_score
from dictspan.llm.mixing import op10_mix_sources
from dictspan.llm.pii import op5_pii
from dictspan.llm.simhash import op1_simhash_near_dedup
from dictspan.llm.substrings import op7_substring_dedup
from dictspan.llm.toxicity import op3_toxicity


def queries() -> dict:
    found = [op1_simhash_near_dedup, op2_decontaminate, op3_toxicity, op4_embedding_near_dedup, op5_pii, op6_license_scan, op7_substring_dedup, op8_lm_score, op9_language_id, op10_mix_sources]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {}
