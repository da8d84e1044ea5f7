"""op2: tokens of all documents under a unigram vocabulary."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from focusmatch.llm.q_token_files import tokenizer_file
from focusmatch.llm.token_counts import token_counts


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document: see :func:`token_counts` for nulls, repeats and ties."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return token_counts(docs, tokenizer_file("piece_bpe_32k.model"))


QUERIES = {"op2_token_counts": op2_token_counts}
