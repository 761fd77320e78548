"""Registry of the training-data queries and their DuckDB oracles."""

from __future__ import annotations

from clustertune.llm import byte_bpe, decontaminate, ngram_join, pseudonyms, quality_rules, rans_store, repeats, sentence_spans, shuffle, token_counts

QUERIES = {
    "op1_rans_tokens": rans_store.query,
    "op2_hypergeometric_shuffle": shuffle.query,
    "op3_token_counts": token_counts.query,
    "op4_sentence_spans": sentence_spans.query,
    "op5_ngram_join": ngram_join.query,
    "op6_byte_bpe": byte_bpe.query,
    "op7_repeats": repeats.query,
    "op8_decontamination": decontaminate.query,
    "op9_quality_rules": quality_rules.query,
    "op10_pseudonyms": pseudonyms.query,
}
ORACLES = {"op5_ngram_join": ngram_join.ORACLE_SQL, "op4_sentence_spans": sentence_spans.ORACLE_SQL, "op8_decontamination": decontaminate.ORACLE_SQL, "op9_quality_rules": quality_rules.ORACLE_SQL}
