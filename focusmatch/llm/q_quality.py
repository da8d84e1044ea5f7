"""op10: quality scores of all documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm.quality import held_out, score_documents, train

ACCEPT = 0.7


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of every document; null and empty texts, repeated rows and null ids (never held out) have scores like any other."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = score_documents(docs, model)
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= ACCEPT).cast("int").alias("predicted"))


QUERIES = {"op10_quality_classifier": op10_quality_classifier}
