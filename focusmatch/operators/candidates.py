"""Step 1: large-side concepts that resemble the small ontology as a whole."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

#: Decimals kept of sums before they meet a threshold, so that the order of adding cannot decide.
PLACES = 9


def quantised(x: Column) -> Column:
    return F.round(x, PLACES)


def scores_against(pairs: DataFrame, normalise: bool = True) -> DataFrame:
    """``task, concept_id, s``: sum of a concept's pair similarities, over the task's largest if normalised.

    Concepts without a pair have no row; their score is 0.  Partial sums are taken
    before the shuffle.
    """
    raw = pairs.groupBy("task", F.col("big_id").alias("concept_id")).agg(quantised(F.sum("s")).alias("s"))
    if not normalise:
        return raw
    top = raw.groupBy("task").agg(F.max("s").alias("top"))
    return raw.join(F.broadcast(top), "task").select("task", "concept_id", quantised(F.col("s") / F.col("top")).alias("s"))  # one row a task


def select_candidates(scores: DataFrame, beta: float) -> DataFrame:
    return scores.where(F.col("s") > beta)


def candidates(big: DataFrame, small: DataFrame, alpha: float, beta: float = 0.0, normalise: bool = True, scorer: str = "edit") -> DataFrame:
    """The whole step in one call: large concepts (``big_id, label``) whose score against the small ones (``task, small_id, label``) exceeds beta."""
    from focusmatch.operators.pairs import pair_similarity

    return select_candidates(scores_against(pair_similarity(big, small, alpha, scorer), normalise), beta)


def fold_scores(big: DataFrame, small: DataFrame, alpha: float) -> DataFrame:
    """Scores of one task without any exchange: each large-side row folds over the small labels, sent as one array.

    ``concept_id, s`` for all rows of ``big`` (``big_id, label``), 0 where nothing
    resembles; for small sides of a counted size.
    """
    from focusmatch.functions.similarity import edit_similarity

    labels = small.agg(F.array_sort(F.collect_list("label")).alias("labels"))  # the small ontology
    rows = big.crossJoin(F.broadcast(labels))

    def add(total: Column, label: Column) -> Column:
        s = edit_similarity(F.col("label"), label)
        return total + F.when(s > alpha, s).otherwise(F.lit(0.0))

    return rows.select(F.col("big_id").alias("concept_id"), quantised(F.aggregate("labels", F.lit(0.0), add)).alias("s"))
