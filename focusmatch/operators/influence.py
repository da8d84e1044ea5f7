"""Step 2a: scores radiate over the graph with a Gaussian decay."""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from focusmatch.functions.similarity import gauss
from focusmatch.operators import numbered as N
from focusmatch.operators.candidates import quantised
from focusmatch.operators.graph import neighbourhood
from focusmatch.runtime import materialise

#: Most scores (tasks by lenders) that workers hold.
HELD_SCORES = 10_000_000


def influences(scores: DataFrame, near: DataFrame, sigma: float = 1.0) -> DataFrame:
    """``task, i, j, phi``: what j lends to i, s_j decayed by their distance; ``near``: ``task, a, b, dist``."""
    lent = near.join(scores.select("task", F.col("concept_id").alias("b"), "s"), ["task", "b"])
    return lent.select("task", F.col("a").alias("i"), F.col("b").alias("j"), (F.col("s") * gauss(F.col("dist"), sigma=sigma)).alias("phi"))


def total_influence(phi: DataFrame) -> DataFrame:
    return phi.groupBy("task", F.col("i").alias("concept_id")).agg(quantised(F.sum("phi")).alias("phi"))


def total_within(candidates: DataFrame, scores: DataFrame, edges: DataFrame, radius: int, sigma: float = 1.0) -> DataFrame:
    """``task, concept_id, phi``: :func:`total_influence` of what the scores lend to candidates at distance 1..radius.

    ``edges``: undirected ``a, b``, written.  Pairs grow with the square of what shares a
    neighbour, so they are not made: workers hold the graph by number, and each source adds up
    at once, for all its tasks, what it reaches.  A graph of more than ``HELD`` edges, and scores
    beyond ``HELD_SCORES``, go by the table of pairs.
    """
    lent = materialise(scores.select("task", F.col("concept_id").alias("v"), F.col("s").cast("double").alias("s")), "lent")
    tasks = sorted(r.task for r in lent.select("task").distinct().collect())
    lenders, many = N.numbered(lent.select("v").distinct(), "v")
    if radius < 1 or not many or many * len(tasks) > HELD_SCORES or edges.count() > N.HELD:
        near = neighbourhood(edges, radius, candidates.select("task", F.col("concept_id").alias("a")), scores.select("task", F.col("concept_id").alias("b")), ("task",))
        return total_influence(influences(scores, near, sigma))
    nodes, n = N.numbered(edges.select(F.col("a").alias("v")).distinct(), "v")
    nodes = nodes.join(lenders.withColumnRenamed("no", "lender"), "v", "left").withColumn("lender", F.coalesce("lender", F.lit(-1)))
    end = lambda c: nodes.select(F.col("v").alias(c), F.col("no").alias(f"{c}_no"))
    a, b = N.columns(edges.join(end("a"), "a").join(end("b"), "b").select("a_no", "b_no"))
    lender = np.full(n, -1, np.int32)
    lender.put(*N.columns(nodes.where("lender >= 0").select("no", "lender")))
    lends = lender[b] >= 0
    at = F.array_position(F.array(*[F.lit(t) for t in tasks]), F.col("task")).cast("int") - 1
    t, j, s = N.columns(lent.join(lenders, "v").select(at.alias("t"), "no", "s"))
    weight = np.zeros((len(tasks), many))
    np.add.at(weight, (t, j), s)
    decay = [math.exp(-((d / sigma) ** 2)) for d in range(radius + 1)]
    held = edges.sparkSession.sparkContext.broadcast((N.beside(a, b, n), N.beside(a[lends], lender[b[lends]], n), lender, tasks, weight, decay))
    own = candidates.select("task", F.col("concept_id").alias("v")).join(nodes, "v").groupBy("v", "no").agg(F.collect_set("task").alias("tasks"))  # a source's tasks
    dealt = own.repartition(max(64, int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "no")
    found = dealt.mapInArrow(lambda batches: _sums(batches, held.value), "task string, concept_id string, phi double")
    return found.withColumn("phi", quantised(F.col("phi")))


def _sums(batches: Iterable[pa.RecordBatch], held: tuple) -> Iterator[pa.RecordBatch]:
    """What every source of ``v, no, tasks`` is lent in each of its tasks."""
    graph, last, lender, tasks, weight, decay = held
    row, radius = {t: k for k, t in enumerate(tasks)}, len(decay) - 1
    part, seen = np.zeros(weight.shape[1]), np.zeros(len(lender), bool)  # the decay at each lender, where the source has been
    for batch in batches:
        out: list[tuple] = []
        for v, no, mine in zip(*(batch.column(c).to_pylist() for c in ("v", "no", "tasks"))):
            levels = [np.array([no])]
            seen[no] = True
            for _ in range(radius - 1):
                new = N.reached(*graph, levels[-1])[0]
                new = np.unique(new[~seen[new]]) if len(levels) > 1 else new
                seen[new] = True
                levels.append(new)
            met = [N.reached(*last, levels[-1])[0]]  # the last step goes to lenders only; nearer ones it meets are put right
            part[met[0]] = decay[radius]
            for d in range(radius - 1, -1, -1):
                here = lender[levels[d]]
                here = here[here >= 0]
                part[here] = decay[d] if d else 0.0
                met.append(here)
            for level in levels:
                seen[level] = False
            met = np.concatenate(met)
            rows = [row[t] for t in mine if t in row]
            if len(met) * 8 < len(part):
                met = np.unique(met)
                lent = weight[np.ix_(rows, met)]
                sums, some = lent @ part[met], (lent * part[met] != 0).any(axis=1)
            else:
                sums = np.array([weight[k] @ part for k in rows])
                some = sums != 0
            out += [(tasks[k], v, float(x)) for k, x, y in zip(rows, sums, some) if y]
            part[met] = 0.0
        yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], kind) for k, kind in enumerate((pa.string(), pa.string(), pa.float64()))], ["task", "concept_id", "phi"])


def relevance(candidates: DataFrame, total: DataFrame, normalise: bool = True) -> DataFrame:
    """``task, concept_id, s, phi, r``: score times influence, over the task's largest if normalised; 0 without influence."""
    both = candidates.join(total, ["task", "concept_id"], "left").withColumn("phi", F.coalesce("phi", F.lit(0.0)))
    raw = both.withColumn("r", quantised(F.col("s") * F.col("phi")))
    if not normalise:
        return raw.select("task", "concept_id", "s", "phi", "r")
    top = raw.groupBy("task").agg(F.max("r").alias("top"))
    scaled = F.when(F.col("top") > 0, quantised(F.col("r") / F.col("top"))).otherwise(0.0)
    return raw.join(F.broadcast(top), "task").select("task", "concept_id", "s", "phi", scaled.alias("r"))  # one row a task


def retain_relevant(rel: DataFrame, gamma: float) -> DataFrame:
    """Concepts whose relevance is not below gamma."""
    return rel.where(F.col("r") >= gamma)
