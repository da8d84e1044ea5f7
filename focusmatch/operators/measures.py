"""Accuracy, size and time measures."""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, functions as F

from focusmatch.functions.similarity import f1


def accuracy(found: DataFrame, gold: DataFrame, scope: str = "sampled") -> DataFrame:
    """``task, n_found, n_right, n_gold, precision, recall, f1`` of every task in gold.

    The gold is a sample: with ``sampled`` only found pairs of small concepts in the
    gold count; with ``all`` every found pair does.  Nothing found: precision 0.
    """
    pairs = found.select("task", "small_id", "big_id").distinct()
    g = gold.select("task", "small_id", "big_id").distinct()
    if scope == "sampled":
        pairs = pairs.join(g.select("task", "small_id").distinct(), ["task", "small_id"], "left_semi")
    n_found = pairs.groupBy("task").agg(F.count("*").alias("n_found"))
    n_right = pairs.join(g, ["task", "small_id", "big_id"], "left_semi").groupBy("task").agg(F.count("*").alias("n_right"))
    rows = g.groupBy("task").agg(F.count("*").alias("n_gold")).join(n_found, "task", "left").join(n_right, "task", "left").na.fill(0, ["n_found", "n_right"])
    rows = rows.withColumns({"precision": F.when(F.col("n_found") > 0, F.col("n_right") / F.col("n_found")).otherwise(0.0), "recall": F.col("n_right") / F.col("n_gold")})
    return rows.select("task", "n_found", "n_right", "n_gold", "precision", "recall", f1(F.col("precision"), F.col("recall")).alias("f1"))


def overall(per_task: DataFrame, by: Iterable[str] = ()) -> DataFrame:
    """Precision and recall averaged with each task's gold matches as weight, and their F1."""
    weigh = lambda c: F.sum(F.col("n_gold") * F.col(c)) / F.sum("n_gold")
    rows = per_task.groupBy(*by).agg(weigh("precision").alias("precision"), weigh("recall").alias("recall"))
    return rows.withColumn("f1", f1(F.col("precision"), F.col("recall")))


def focus_ratio(focus: DataFrame, n_big: int) -> DataFrame:
    """``task, n_focus, ratio`` to the number of large-side concepts."""
    return focus.groupBy("task").agg(F.count("*").alias("n_focus")).withColumn("ratio", F.col("n_focus") / F.lit(n_big))


def gold_coverage(gold: DataFrame, stage: DataFrame, name: str) -> DataFrame:
    """``task, stage, kept, n_gold``: gold targets still there after a step (``task, concept_id``)."""
    g = gold.select("task", F.col("big_id").alias("concept_id")).distinct()
    kept = g.join(stage.select("task", "concept_id").distinct(), ["task", "concept_id"], "left_semi").groupBy("task").agg(F.count("*").alias("kept"))
    rows = g.groupBy("task").agg(F.count("*").alias("n_gold")).join(kept, "task", "left").na.fill(0, ["kept"])
    return rows.select("task", F.lit(name).alias("stage"), "kept", "n_gold")


def step_share(times: DataFrame, by: Iterable[str] = ()) -> DataFrame:
    """Share of step 2 in the total, as mean of ratios and as ratio of means; ``step2, total``."""
    return times.groupBy(*by).agg(F.avg(F.col("step2") / F.col("total")).alias("mean_of_ratios"), (F.sum("step2") / F.sum("total")).alias("ratio_of_means"))


class StepTimer:
    """Wall-clock seconds of steps, each forced by writing to nowhere."""

    def __init__(self):
        self.seconds: dict[str, float] = {}

    def run(self, name: str, make) -> DataFrame:
        began = time.time()
        df = make()
        if isinstance(df, DataFrame):
            df.write.format("noop").mode("overwrite").save()
        self.seconds[name] = self.seconds.get(name, 0.0) + time.time() - began
        return df
