"""Corpus pipeline: quality rules, n-gram Jaccard join, benchmark decontamination, pseudonyms, byte-level BPE.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; ``run`` writes each stage's result as
Parquet to the shared folder and reads it back as the next stage's input.
"""

from __future__ import annotations

from clustertune.llm import byte_bpe, decontaminate, ngram_join, pseudonyms, quality_rules
from clustertune.llm.common import saved

KEPT_PIECES = 100_000  # the stages share their executors' memory, so the last one's workers remember little


def keep_good(spark, docs, sf_dir):
    """Documents that the current policy of the rule ledger accepts."""
    return quality_rules.apply_policy(docs)


def keep_one_of_each_group(spark, docs, sf_dir):
    """Of each group of near duplicates one document: the one with the least id, null ids last; a repeated row once."""
    return ngram_join.one_of_each(docs)


def keep_uncontaminated(spark, docs, sf_dir):
    """Documents without a benchmark window."""
    return decontaminate.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pseudonymise(spark, docs, sf_dir):
    """Documents with personal numbers, dates, addresses and keys replaced."""
    return pseudonyms.rewrite(docs)


def tokens(spark, docs, sf_dir):
    """Per document: doc_id, n_tokens and the digests of its ids and of what they decode to."""
    from clustertune import _tokenizer_assets

    return byte_bpe.digests(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN, keep=KEPT_PIECES)


STAGES = [
    ("quality rules", keep_good),
    ("n-gram Jaccard join", keep_one_of_each_group),
    ("benchmark decontamination", keep_uncontaminated),
    ("pseudonyms", pseudonymise),
    ("byte-level BPE", tokens),
]

#: The pseudonyms and the tokens are beyond SQL; tests/llm/test_pipeline.py holds run() against a brute-force version.
ORACLE_SQL = None


def run(spark, sf_dir):
    """The stages applied to ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        docs = out if i == len(STAGES) - 1 else saved(out, f"stage{i + 1}")
    return docs
