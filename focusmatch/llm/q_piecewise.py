"""op9: fingerprints of all documents and of their edited texts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from focusmatch.llm.piecewise import edited_fingerprints, likeness


def op9_piecewise_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a document, nulls and copies included: see :func:`edited_fingerprints` for order, ties and empty tables.

    Signatures are bounded whatever the text, so the likenesses cost a bounded time a row.
    """
    found = edited_fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    own = found["fingerprint"]
    near = {"near_edited": likeness(own, found["edited_fingerprint"]), "near_next": likeness(own, found["next_fingerprint"])}
    return found.withColumns(near).select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")


QUERIES = {"op9_piecewise_fingerprints": op9_piecewise_fingerprints}
