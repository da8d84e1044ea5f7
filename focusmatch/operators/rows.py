"""Propagation by rows of the score matrix: a small concept's scores are arrays over the large side's numbers.

The messages are those of the factored form.  Scores move once a round, to their new small
concept, before they spread along the large side's relations, which workers hold as arrays;
what they spread to is added up in place, so neither an exchange nor a table holds it but
as the new scores, ten bytes each.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from focusmatch.operators import numbered as N
from focusmatch.runtime import drop_table, materialise

#: Numbers that one row of the table covers, so that 16 bits tell its places.
BLOCK = 1 << 16
#: Most relations of the small sides that workers hold.
SMALL = 500_000
#: Decimals of selection (see ``selection.PLACES``): scores that differ by less may come out equal.
NEAR = 2e-9
ROW = pa.schema([("task", pa.string()), ("small_id", pa.string()), ("way", pa.int32()), ("rel", pa.int32()), ("block", pa.int32()), ("at", pa.binary()), ("s", pa.binary()), ("most", pa.float64()), ("total", pa.float64())])
FRAME = "task string, small_id string, way int, rel int, block int, at binary, s binary, most double, total double"
KEPT, FORWARD, BACK = 0, 1, 2


def flood_rows(small_rel: DataFrame, big_rel: DataFrame, initial: DataFrame, rounds: int, normalise: bool = True, best: bool = False) -> DataFrame | None:
    """``task, small_id, big_id, s`` after so many rounds, over the task's largest score each round; None where a side is too large to be held.

    With ``best`` the answer has of each small concept only what can be its best once scores are rounded.
    """
    spark = small_rel.sparkSession
    own = ["task"] if "task" in big_rel.columns else []
    a = small_rel.select("task", "src", "dst", "rel").distinct().limit(SMALL + 1).toArrow().to_pylist()
    rels = sorted({r["rel"] for r in a})
    b = materialise(big_rel.where(F.col("rel").isin(rels)).select(*own, "src", "dst", "rel").distinct(), "big_rel")
    if len(a) > SMALL or 2 * b.count() > N.HELD:
        drop_table(b)
        return None
    ends = [x.select(*own, F.col(c).alias("big_id")) for x, c in ((b, "src"), (b, "dst"), (initial, "big_id"))]
    nodes, n = N.numbered(ends[0].unionByName(ends[1]).unionByName(ends[2]).distinct(), *own, "big_id")
    end = lambda c: nodes.select(*own, F.col("big_id").alias(c), F.col("no").alias(f"{c}_no"))
    which = F.array_position(F.array(*[F.lit(r) for r in rels]), F.col("rel")).cast("int") - 1 if rels else F.lit(0)
    src, dst, rel = N.columns(b.join(end("src"), [*own, "src"]).join(end("dst"), [*own, "dst"]).select("src_no", "dst_no", which.alias("rel")))
    drop_table(b)
    of = [rel == k for k in range(len(rels))]
    spans = {r.task: (r.low, r.high + 1) for r in nodes.groupBy("task").agg(F.min("no").alias("low"), F.max("no").alias("high")).collect()} if own else {}
    out, into = defaultdict(list), defaultdict(list)
    for r in a:
        out[r["task"], r["src"]].append((rels.index(r["rel"]), r["dst"]))
        into[r["task"], r["dst"]].append((rels.index(r["rel"]), r["src"]))
    held = spark.sparkContext.broadcast(([N.beside(src[k], dst[k], n) for k in of], [N.beside(dst[k], src[k], n) for k in of], dict(out), dict(into), spans, (0, n)))

    start = initial.select("task", "small_id", "big_id", F.col("s").cast("double").alias("s")).where("s <> 0").join(nodes, [*(own or []), "big_id"])
    start = start.select("task", "small_id", "no", "s").repartition("task", "small_id").sortWithinPartitions("task", "small_id", "no")
    scores = materialise(start.mapInArrow(_packed, FRAME), "rows")
    top: dict[str, float] = {}
    for turn in range(rounds):
        figures = scores.groupBy("task").agg(F.max("most").alias("most"), F.sum("total").alias("total")).collect()
        # no score of the round exceeds what a pair keeps, the mean that comes back and all that goes forward
        bound = {r.task: (r.total + 2 * r.most) / top.get(r.task, 1.0) for r in figures} if best and turn == rounds - 1 else None
        sent = scores.mapInArrow(lambda batches, top=top: _sent(batches, held.value, top), FRAME).repartition("task", "small_id").sortWithinPartitions("task", "small_id")
        old, scores = scores, materialise(sent.mapInArrow(lambda batches, bound=bound: _added(batches, held.value, bound), FRAME), "rows")
        drop_table(old)
        if normalise:
            top = {r.task: r.top for r in scores.groupBy("task").agg(F.max("most").alias("top")).collect()}
    plain = scores.mapInArrow(lambda batches, top=top: _plain(batches, top), "task string, small_id string, no int, s double")
    return plain.join(nodes, [*own, "no"]).select("task", "small_id", "big_id", "s")


def _row(task: str, small: str, way: int, rel: int, block: int, at: np.ndarray, s: np.ndarray) -> dict:
    return {"task": task, "small_id": small, "way": way, "rel": rel, "block": block, "at": (at - block).astype(np.uint16).tobytes(), "s": s.tobytes(), "most": float(s.max()), "total": float(s.sum())}


def _batches(rows: Iterator[dict]) -> Iterator[pa.RecordBatch]:
    """Record batches that end at some megabytes."""
    held, size = [], 0
    for r in rows:
        held.append(r)
        size += len(r["at"]) + len(r["s"]) + 100
        if size > 4_000_000:
            yield pa.RecordBatch.from_pylist(held, ROW)
            held, size = [], 0
    if held:
        yield pa.RecordBatch.from_pylist(held, ROW)


def _blocks(task: str, small: str, at: np.ndarray, s: np.ndarray) -> Iterator[dict]:
    """Rows of one small concept's scores at rising numbers."""
    cuts = np.searchsorted(at, np.arange(0, at[-1] + BLOCK + 1, BLOCK)) if len(at) else []
    for k in range(len(cuts) - 1):
        if cuts[k] < cuts[k + 1]:
            yield _row(task, small, KEPT, -1, k * BLOCK, at[cuts[k] : cuts[k + 1]], s[cuts[k] : cuts[k + 1]])


def _packed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs in the order of task, small concept and number as rows of the table; what a batch ends goes on in another row."""

    def rows() -> Iterator[dict]:
        for batch in batches:
            task, small = batch.column("task"), batch.column("small_id")
            at, s = batch.column("no").to_numpy().astype(np.int64), batch.column("s").to_numpy()
            new = [np.asarray(c.slice(1).to_numpy(zero_copy_only=False) != c.slice(0, len(c) - 1).to_numpy(zero_copy_only=False)) for c in (task, small)]
            cuts = [0, *(np.flatnonzero(new[0] | new[1]) + 1).tolist(), batch.num_rows] if batch.num_rows else []
            for x, y in zip(cuts, cuts[1:]):
                yield from _blocks(task[x].as_py(), small[x].as_py(), at[x:y], s[x:y])

    return _batches(rows())


def _unpacked(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple]:
    for batch in batches:
        names = zip(*(batch.column(c).to_pylist() for c in ("task", "small_id", "way", "rel", "block")))
        for (task, small, way, rel, block), at, s in zip(names, batch.column("at"), batch.column("s")):
            yield task, small, way, rel, block, np.frombuffer(at.as_buffer(), np.uint16).astype(np.int64) + block, np.frombuffer(s.as_buffer())


def _degrees(starts: np.ndarray, at: np.ndarray) -> np.ndarray:
    return starts[at + 1] - starts[at]


def _outs(forward: list, relations: list, at: np.ndarray) -> np.ndarray:
    """Neighbours of a small concept (its ``relations`` out) with each of the numbers: the sum over labels of both out-degrees' product."""
    n = np.zeros(len(at), np.int64)
    for rel, k in Counter(rel for rel, _ in relations).items():
        n += k * _degrees(forward[rel][0], at).astype(np.int64)
    return n


def _sent(batches: Iterable[pa.RecordBatch], held: tuple, top: dict[str, float]) -> Iterator[pa.RecordBatch]:
    """The scores, and they again at every small concept they move to, where the large side has relations of the label."""
    forward, back, out, into, _, _ = held

    def rows() -> Iterator[dict]:
        for task, small, _, _, block, at, s in _unpacked(batches):
            s = s / top.get(task, 1.0)
            yield _row(task, small, KEPT, -1, block, at, s)
            if outs := out.get((task, small)):
                n = _outs(forward, outs, at)
                yield from moved(task, outs, FORWARD, forward, block, at, s / np.maximum(n, 1))
            if ins := into.get((task, small)):
                yield from moved(task, ins, BACK, back, block, at, s)

    def moved(task: str, relations: list, way: int, graph: list, block: int, at: np.ndarray, s: np.ndarray) -> Iterator[dict]:
        for rel in sorted({rel for rel, _ in relations}):
            some = _degrees(graph[rel][0], at) > 0
            if some.any():
                whole = _row(task, "", way, rel, block, at[some], s[some])
                for other, to in relations:
                    if other == rel:
                        yield whole | {"small_id": to}

    return _batches(rows())


def _spread(graph: tuple, sums: np.ndarray, low: int, total: np.ndarray) -> None:
    """Add to ``total`` what goes from each number along the relations; both from ``low`` on."""
    some = np.flatnonzero(sums)
    sizes = np.cumsum(_degrees(graph[0], some + low), dtype=np.int64)
    cuts = [0, *np.searchsorted(sizes, np.arange(1 << 20, sizes[-1] if len(sizes) else 0, 1 << 20)).tolist(), len(some)]
    for x, y in zip(cuts, cuts[1:]):
        if x < y:
            to, each = N.reached(*graph, some[x:y] + low)
            np.add.at(total, to - low, np.repeat(sums[some[x:y]], each))


def _added(batches: Iterable[pa.RecordBatch], held: tuple, bound: dict[str, float] | None) -> Iterator[pa.RecordBatch]:
    """New scores of each small concept, of which all rows come one after the other."""
    forward, back, out, _, spans, every = held

    def done(task: str, small: str, sums: dict) -> Iterator[dict]:
        low, high = spans.get(task, every)
        total = sums.pop((KEPT, -1), None)
        total = np.zeros(high - low) if total is None else total
        returned = None
        for (way, rel), x in sums.items():
            if way == FORWARD:
                _spread(forward[rel], x, low, total)
            else:
                returned = np.zeros(high - low) if returned is None else returned
                _spread(back[rel], x, low, returned)
        if returned is not None:
            some = np.flatnonzero(returned)
            total[some] += returned[some] / _outs(forward, out[task, small], some + low)
        some = np.flatnonzero(total)
        if bound is not None and len(some):
            some = np.flatnonzero(total >= total[some].max() - NEAR * bound[task])
            some = some[total[some] != 0]
        yield from _blocks(task, small, some + low, total[some])

    def rows() -> Iterator[dict]:
        now, sums = None, {}
        for task, small, way, rel, _, at, s in _unpacked(batches):
            if (task, small) != now:
                if now:
                    yield from done(*now, sums)
                now, sums = (task, small), {}
                low, high = spans.get(task, every)
            if (way, rel) not in sums:
                sums[way, rel] = np.zeros(high - low)
            np.add.at(sums[way, rel], at - low, s)
        if now:
            yield from done(*now, sums)

    return _batches(rows())


def _plain(batches: Iterable[pa.RecordBatch], top: dict[str, float]) -> Iterator[pa.RecordBatch]:
    """A row for every score."""
    for task, small, _, _, _, at, s in _unpacked(batches):
        n = len(at)
        yield pa.RecordBatch.from_arrays([pa.array([task] * n, pa.string()), pa.array([small] * n, pa.string()), pa.array(at.astype(np.int32)), pa.array(s / top.get(task, 1.0))], ["task", "small_id", "no", "s"])
