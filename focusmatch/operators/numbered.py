"""Graphs by number: nodes are counted through, and workers hold who is beside whom as arrays."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, functions as F

from focusmatch.runtime import materialise

#: Most directed edges that workers hold as arrays, eight bytes each for both ways.
HELD = 16_000_000


def numbered(nodes: DataFrame, *order: str) -> tuple[DataFrame, int]:
    """``nodes`` with ``no``, from 0 on in the order of the columns, and their number."""
    rows = materialise(nodes.orderBy(*order).withColumn("_at", F.monotonically_increasing_id()), "nodes")
    part = F.shiftright("_at", 33).cast("int")
    sizes = {r.part: r.n for r in rows.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect()}
    before = np.cumsum([0] + [sizes.get(k, 0) for k in range(max(sizes, default=0) + 1)]).tolist()
    no = F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)) + F.get(F.array(*[F.lit(x) for x in before]), part)
    return rows.withColumn("no", no.cast("int")).drop("_at"), before[-1]


def columns(df: DataFrame) -> list[np.ndarray]:
    """The columns of a frame of numbers, in the driver."""
    return [c.to_numpy() for c in df.toArrow().columns]


def beside(a: np.ndarray, b: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Where each node's part starts, n + 1 places, and every node's ``b`` after the other."""
    starts = np.zeros(n + 1, np.int32)
    np.cumsum(np.bincount(a, minlength=n), out=starts[1:])
    return starts, b[np.argsort(a, kind="stable")].astype(np.int32)


def reached(starts: np.ndarray, others: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What stands beside the nodes, one after the other, and how many beside each."""
    first, sizes = starts[nodes], starts[nodes + 1] - starts[nodes]
    if len(nodes) < 64:
        return np.concatenate([others[x : x + k] for x, k in zip(first.tolist(), sizes.tolist())] or [others[:0]]), sizes
    places = np.arange(int(sizes.sum())) + np.repeat(first - (np.cumsum(sizes, dtype=np.int64) - sizes), sizes)
    return others[places], sizes
