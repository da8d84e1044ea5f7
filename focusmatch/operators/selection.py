"""From scores to matches: ``task, small_id, big_id, score, rank``."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from focusmatch.runtime import materialise

PLACES = 9
#: Pairs that one task goes through in order.
AT_ONCE = 100_000


def ranked(scores: DataFrame, by: str = "small_id", other: str = "big_id") -> DataFrame:
    """Pairs with their rank among those of the same ``by``; ties go to the smaller id."""
    order = Window.partitionBy("task", by).orderBy(F.desc("score"), other)
    return scores.select("task", "small_id", "big_id", F.round("s", PLACES).alias("score")).withColumn("rank", F.row_number().over(order))


def select_matches(scores: DataFrame, how: str = "best", threshold: float = 0.0, delta: float = 0.0, k: int = 1) -> DataFrame:
    """``best``: each small concept's best; ``top``: its k best; ``threshold``: all above; ``best_threshold``: the best if
    above; ``delta``: all within delta of the best; ``mutual``: best for both; ``one_to_one``: greedy by score;
    ``stable``: no two concepts prefer each other to what they got."""
    rows = ranked(scores)
    if how == "best":
        return rows.where("rank = 1")
    if how == "top":
        return rows.where(F.col("rank") <= k)
    if how == "threshold":
        return rows.where(F.col("score") > threshold)
    if how == "best_threshold":
        return rows.where((F.col("rank") == 1) & (F.col("score") > threshold))
    if how == "delta":
        top = F.max("score").over(Window.partitionBy("task", "small_id"))
        return rows.withColumn("top", top).where(F.round(F.col("top") - F.col("score"), PLACES) <= delta).drop("top")
    if how == "mutual":
        theirs = ranked(scores, "big_id", "small_id").where("rank = 1").select("task", "small_id", "big_id")
        return rows.where("rank = 1").join(theirs, ["task", "small_id", "big_id"])
    if how in ("one_to_one", "stable"):
        return _rounds(scores)
    raise ValueError(how)


def _rounds(scores: DataFrame) -> DataFrame:
    """Pairs that are best for both sides are matched and taken out, until none is left.

    With one order of pairs for both sides this is the greedy choice by score and
    also the stable one.  Each round takes out at least half of the pairs or, where preferences make a
    chain, few of them: once ``AT_ONCE`` pairs or fewer are left one task goes through
    them in that order, which chooses the same.
    """
    left = materialise(ranked(scores).drop("rank"), "left")
    out = None
    while True:
        if left.limit(AT_ONCE + 1).count() <= AT_ONCE:
            rest = left.coalesce(1).sortWithinPartitions(F.desc("score"), "small_id", "big_id").mapInArrow(_greedy, "task string, small_id string, big_id string, score double, rank int")
            return rest if out is None else out.unionByName(rest)
        mine = Window.partitionBy("task", "small_id").orderBy(F.desc("score"), "small_id", "big_id")
        theirs = Window.partitionBy("task", "big_id").orderBy(F.desc("score"), "small_id", "big_id")
        both = left.withColumns({"x": F.row_number().over(mine), "y": F.row_number().over(theirs)}).where("x = 1 and y = 1")
        got = materialise(both.select("task", "small_id", "big_id", "score", F.lit(1).alias("rank")), "got")
        if not got.limit(1).count():
            return got if out is None else out
        out = got if out is None else out.unionByName(got)
        left = left.join(got.select("task", "small_id"), ["task", "small_id"], "left_anti").join(got.select("task", "big_id"), ["task", "big_id"], "left_anti")
        left = materialise(left, "left")


def _greedy(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of pairs in order, those whose concepts are both still free."""
    taken: set[tuple] = set()
    for batch in batches:
        task, a, b, _ = (c.to_pylist() for c in batch.select(["task", "small_id", "big_id", "score"]).columns)
        keep = []
        for t, x, y in zip(task, a, b):
            free = ("small", t, x) not in taken and ("big", t, y) not in taken
            if free:
                taken |= {("small", t, x), ("big", t, y)}
            keep.append(free)
        got = batch.select(["task", "small_id", "big_id", "score"]).filter(pa.array(keep, pa.bool_()))
        yield got.append_column("rank", pa.array([1] * got.num_rows, pa.int32()))
