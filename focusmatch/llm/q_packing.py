"""op1: all documents packed into sequences of at most 1024 tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm.packing import cut_pieces, pack
from focusmatch.llm.q_token_files import tokenizer_file
from focusmatch.runtime import materialise


def pack_documents(docs: DataFrame, length: int = 1024) -> DataFrame:
    """``doc_id, piece, start, length, ids_crc32, sequence_id, offset`` of every piece.

    A null or empty text is one piece of its end id; repeated rows and null ids are
    documents of their own; a text of any length is cut into pieces; no rows give
    none; further columns are left out.
    """
    pieces = cut_pieces(docs, tokenizer_file("byte_bpe_50k.json"), tokenizer_file("byte_bpe_50k.tiktoken"), length)
    # the row number is part of the written table, so it stays what it is
    pieces = pieces.select("doc_id", "piece", "start", "length", F.crc32("ids").alias("ids_crc32")).withColumn("uid", F.monotonically_increasing_id())
    pieces = materialise(pieces, "pieces")
    whole = pieces.where(F.col("length") == length).withColumns({"sequence_id": F.col("uid"), "offset": F.lit(0).cast("long")})
    rest = pieces.where(F.col("length") < length)
    packed = rest.join(pack(rest, length), "uid")
    return whole.unionByName(packed).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed: see :func:`pack_documents`."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


QUERIES = {"op1_best_fit_packing": op1_best_fit_packing}
