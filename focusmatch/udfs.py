"""Extension points in Python, for what built-in functions do not express."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, functions as F


def vectorised_scorer(score: Callable[[pd.Series, pd.Series], pd.Series]) -> Callable[[Column, Column], Column]:
    """A scorer for ``pair_similarity`` from a function of two series, sent in Arrow batches."""

    @F.pandas_udf("double")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return score(a, b)

    return run


def per_piece(scores: DataFrame, pieces: DataFrame, matcher: Callable[[pd.DataFrame], pd.DataFrame]) -> DataFrame:
    """Run a function of one piece's rows (``task, piece_id, small_id, big_id, s``) on every piece on its own.

    Pieces of a focus are small and share no relation, so a piece fits a task.
    """
    rows = scores.join(pieces.select("task", F.col("concept_id").alias("big_id"), "piece_id"), ["task", "big_id"])
    return rows.groupBy("task", "piece_id").applyInPandas(lambda df: matcher(df)[["task", "small_id", "big_id", "s"]], "task string, small_id string, big_id string, s double")


def custom_total(fold: Callable[[pd.Series], float]) -> Callable[[Column], Column]:
    """An aggregate of pair similarities in place of their sum."""

    @F.pandas_udf("double")
    def run(s: pd.Series) -> float:
        return fold(s)

    return run


@F.udtf(returnType="gram: string, at: int")
class Grams:
    """Table function: the q-grams of a text with their places."""

    def eval(self, text: str, q: int):
        if text is not None:
            for k in range(max(1, len(text) - q + 1)):
                yield text[k : k + q], k
