"""Step 2b: the connected parts of what was kept that look like the small ontology."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from focusmatch.operators.graph import connected_pieces, induced, piece_degrees
from focusmatch.runtime import materialise


def degree_gate(stats: DataFrame, small_degrees: DataFrame, tau: float | None) -> DataFrame:
    """Pieces whose average degree is within tau of the small ontology's; None keeps all.

    ``small_degrees``: ``task, d_small``, one row a task.
    """
    if tau is None:
        return stats
    gap = F.round(F.abs(F.col("degree") - F.col("d_small")), 9)
    return stats.join(F.broadcast(small_degrees), "task").where(gap <= tau).drop("d_small")


def small_degrees(concepts: DataFrame, relations: DataFrame) -> DataFrame:
    """``task, d_small`` of every task's small ontology."""
    v = concepts.groupBy("task").agg(F.count("*").alias("v"))
    e = relations.groupBy("task").agg(F.count("*").alias("e"))
    return v.join(e, "task", "left").select("task", (F.coalesce("e", F.lit(0)) / F.col("v")).alias("d_small"))


def pieces_of(retained: DataFrame, relations: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Pieces (``task, concept_id, piece_id``), the relations inside them, and figures of each piece."""
    inside = materialise(induced(relations, retained, ("task",)), "inside")
    pieces = materialise(connected_pieces(retained, inside, ("task",)), "pieces")
    return pieces, inside, piece_degrees(pieces, inside, ("task",))


def build_focus(retained: DataFrame, relations: DataFrame, degrees: DataFrame, tau: float | None) -> tuple[DataFrame, DataFrame]:
    """Union of the surviving pieces: ``task, concept_id`` and the relations among them."""
    pieces, inside, stats = pieces_of(retained, relations)
    kept = degree_gate(stats, degrees, tau).select("task", "piece_id")
    focus = materialise(pieces.join(kept, ["task", "piece_id"]).select("task", "concept_id"), "focus")
    return focus, induced(inside, focus, ("task",))
