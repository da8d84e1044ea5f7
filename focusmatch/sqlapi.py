"""SQL surface: functions as SQL expressions and the frames of a run as views."""

from __future__ import annotations

from pyspark.sql import SparkSession

from focusmatch.model import Ontology
from focusmatch.operators.matchers import Steps

#: Bodies in built-in functions, so the optimiser sees through them.
FUNCTIONS = {
    "edit_distance": ("a STRING, b STRING", "DOUBLE", "CASE WHEN greatest(length(a), length(b)) = 0 THEN 0D ELSE levenshtein(a, b) / greatest(length(a), length(b)) END"),
    "edit_similarity": ("a STRING, b STRING", "DOUBLE", "CASE WHEN greatest(length(a), length(b)) = 0 THEN 1D ELSE 1 / (1 + levenshtein(a, b) / greatest(length(a), length(b))) END"),
    "gauss": ("x DOUBLE, sigma DOUBLE", "DOUBLE", "exp(-(x / sigma) * (x / sigma))"),
    "f1_score": ("p DOUBLE, r DOUBLE", "DOUBLE", "CASE WHEN p > 0 AND r > 0 THEN 2 / (1 / r + 1 / p) ELSE 0D END"),
}


def register(spark: SparkSession) -> list[str]:
    """Create the functions for this session."""
    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    return list(FUNCTIONS)


def publish(big: Ontology, steps: Steps | None = None, alignment=None) -> None:
    """Register ``concepts, relations, candidates, relevance, focus_concepts, alignment`` as views."""
    big.concepts.createOrReplaceTempView("concepts")
    big.relations.createOrReplaceTempView("relations")
    if steps is not None:
        steps.candidates.createOrReplaceTempView("candidates")
        steps.relevance.createOrReplaceTempView("relevance")
        steps.focus.createOrReplaceTempView("focus_concepts")
    if alignment is not None:
        alignment.createOrReplaceTempView("alignment")
