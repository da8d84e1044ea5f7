"""op6: secrets of all documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm.secrets import KINDS, joined, secret_spans


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and spans of every document: see :func:`focusmatch.llm.secrets.secret_spans` for nulls, repeats and long texts."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = secret_spans(docs)
    kinds = F.col("base.kind")
    counts = {f"n_{name}": (F.size("base") - F.size(F.array_remove(kinds, k))).cast("long") for k, name in enumerate(KINDS[:3])}
    return found.select("doc_id", *[c.alias(n) for n, c in counts.items()], F.sha2(joined("base"), 256).alias("base_sha256"), joined("spans").alias("spans"))


QUERIES = {"op6_secret_scan": op6_secret_scan}
