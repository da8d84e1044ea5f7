"""op7: ids of all documents through seekable token files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm.token_files import token_files


def tokenizer_file(name: str) -> str:
    from focusmatch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every document as the files give them back: a null or empty text has its end id alone, equal ids go by a hash of
    their text, null ids come last, repeated rows are documents each, no rows give none."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    read = token_files(docs, tokenizer_file("word_bpe_49k.json"))
    return read.select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


QUERIES = {"op7_token_files": op7_token_files}
