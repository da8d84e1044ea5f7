"""Exact top-k search: tiles of queries and candidates, multiplied as matrices.

Vectors are packed into blocks of rows, blocks of queries into groups and blocks of
candidates into shards.  Every group meets every shard in one cell of a grid; in
a cell every block of queries meets every block of candidates in a tile, one
matrix product, of which each query keeps its k best.  A cell gives one list a query, and
the lists of the shards merge in a tree of fixed fan-in, so no task ever holds more
than that many lists of a query.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from focusmatch.runtime import materialise

#: Largest sum that doubles add up without rounding.
EXACT = 1 << 53
TOP = "query_id long, lists long, ids array<long>, scores array<long>"


def pack_blocks(vectors: DataFrame, rows: int, id_col: str, values_col: str) -> DataFrame:
    """Blocks of at most ``rows`` vectors: ``block, ids, width, data`` (ids and 64-bit components as bytes).

    A shorter vector counts as if zeros followed.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, made, ids, data = TaskContext.get().partitionId(), 0, [], []

        def block() -> pa.RecordBatch:
            width = max(map(len, data))
            m = np.zeros((len(data), width), "<i8")
            for k, v in enumerate(data):
                m[k, : len(v)] = v
            name = (part << 32) + made
            return pa.RecordBatch.from_pydict({"block": [name], "ids": [np.asarray(ids, "<i8").tobytes()], "width": pa.array([width], pa.int32()), "data": [m.tobytes()]})

        for batch in batches:
            for i, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                ids.append(i)
                data.append(v)
                if len(ids) == rows:
                    yield block()
                    made, ids, data = made + 1, [], []
        if ids:
            yield block()

    return vectors.select(F.col(id_col).cast("long"), values_col).mapInArrow(run, "block long, ids binary, width int, data binary")


def products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact integer inner products of all rows of a with all rows of b; an error if one does not fit 64 bits."""
    width = min(a.shape[1], b.shape[1])
    a, b = a[:, :width], b[:, :width]
    if not width:
        return np.zeros((len(a), len(b)), np.int64)
    largest = int(max(-int(a.min()), int(a.max()))) * int(max(-int(b.min()), int(b.max()))) * width
    if largest < EXACT:
        return (a.astype(np.float64) @ b.astype(np.float64).T).astype(np.int64)
    if largest < 1 << 63:
        return a @ b.T
    exact = a.astype(object) @ b.astype(object).T
    if exact.max() >= 1 << 63 or exact.min() < -(1 << 63):
        raise OverflowError("an inner product does not fit 64 bits, so it has no place among the scores")
    return exact.astype(np.int64)


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k highest scores, ties to smaller ids."""
    if len(ids) > k:
        floor = np.partition(scores, len(scores) - k)[len(scores) - k]
        keep = scores >= floor
        ids, scores = ids[keep], scores[keep]
    order = np.lexsort((ids, ~scores))[:k]
    return ids[order], scores[order]


def _rows(blob: bytes, ids: bytes, width: int) -> tuple[np.ndarray, np.ndarray]:
    names = np.frombuffer(ids, "<i8")
    return names, np.frombuffer(blob, "<i8").reshape(len(names), width)


def top_k(queries: DataFrame, candidates: DataFrame, k: int, id_col: str = "vec_id", values_col: str = "values", block: int = 2048, fan_in: int = 16, group: int = 8, shard: int = 32) -> DataFrame:
    """``query_id, rank, id, score``: each query's k best among all candidates but its own id.

    Values are arrays of longs without nulls; a shorter one counts as if zeros followed,
    and a score beyond 64 bits is an error.  Queries with no candidate give no row.
    Repeated candidates are candidates each.  Of queries that share an id the one
    with the least array counts.  No queries or candidates give no rows; further columns are left out.

    A group is ``group`` blocks of queries, held by a task; a shard is ``shard`` blocks
    of candidates, which pass by one at a time.
    """
    one = queries.groupBy(id_col).agg(F.min(values_col).alias(values_col))
    q_blocks = materialise(pack_blocks(one, block, id_col, values_col), "queries")
    c_blocks = materialise(pack_blocks(candidates, block, id_col, values_col), "shards")
    groups, shards = (max(1, -(-df.count() // per)) for df, per in ((q_blocks, group), (c_blocks, shard)))
    mine = lambda n: F.pmod(F.xxhash64("block"), F.lit(n)).cast("int")
    all_of = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    cells = q_blocks.select(mine(groups).alias("g"), all_of(shards).alias("s"), F.lit(0).alias("role"), "*").unionByName(
        c_blocks.select(all_of(groups).alias("g"), mine(shards).alias("s"), F.lit(1).alias("role"), "*")
    )
    cells = cells.repartition("g", "s").sortWithinPartitions("g", "s", "role", "block")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, asked, held = None, [], {}
        for batch in batches:
            for at in range(batch.num_rows):
                g, s, role, _, ids, width, data = (c[0].as_py() for c in batch.slice(at, 1).columns)
                if cell != (g, s):
                    yield from _lists(held)
                    cell, asked, held = (g, s), [], {}
                if not role:
                    asked.append(_rows(data, ids, width))
                    continue
                ci, c = _rows(data, ids, width)
                for qi, q in asked:
                    for low in range(0, len(qi), 256):
                        scores = products(q[low : low + 256], c)
                        for name, score in zip(qi[low : low + 256].tolist(), scores):
                            own = ci != name
                            top = best(ci[own], score[own], k)
                            if name in held:
                                a, b = held[name]
                                top = best(np.concatenate([a, top[0]]), np.concatenate([b, top[1]]), k)
                            held[name] = top
        yield from _lists(held)

    lists, most = materialise(cells.mapInArrow(run, TOP), "lists"), shards
    while most > 1:
        # lists of a query are told apart by what they hold; equal ones may meet in one group
        merged = lists.withColumn("group", F.pmod(F.xxhash64("ids", "scores", "lists"), F.lit(-(-most // fan_in))))
        pairs = F.flatten(F.collect_list(F.transform(F.arrays_zip("ids", "scores"), lambda x: F.struct(F.bitwise_not(x["scores"]).alias("down"), x["ids"].alias("id")))))
        one = merged.groupBy("query_id", "group").agg(F.slice(F.sort_array(pairs), 1, k).alias("best"), F.sum("lists").alias("lists"))
        lists = materialise(one.select("query_id", "lists", F.col("best.id").alias("ids"), F.transform("best.down", lambda x: F.bitwise_not(x)).alias("scores")), "lists")
        most = -(-most // fan_in)
    found = lists.select("query_id", F.posexplode(F.arrays_zip("ids", "scores")).alias("at", "x"))
    return found.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("x.ids").alias("id"), F.col("x.scores").alias("score"))


def _lists(held: dict) -> Iterator[pa.RecordBatch]:
    rows = [(name, 1, a.tolist(), b.tolist()) for name, (a, b) in held.items() if len(a)]
    kinds = [pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64())]
    for at in range(0, len(rows), 4096):
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[at : at + 4096]), kinds)], ["query_id", "lists", "ids", "scores"])


def quantised(vectors: DataFrame, id_col: str = "vec_id", embedding_col: str = "embedding", scale: int = 256) -> DataFrame:
    """``vec_id, values``: floor(scale * component) as longs; null ids and vectors that are null or hold null, NaN or infinite components are left out.

    A finite component whose floor does not fit 64 bits is an error.
    """
    x = F.col(embedding_col).cast("array<double>")
    fine = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf")))
    whole = lambda v: F.when(F.abs(v * scale) < float(1 << 63), F.floor(v * scale)).otherwise(F.raise_error(F.lit("a component does not fit 64 bits")).cast("long"))
    return vectors.where(F.col(id_col).isNotNull() & x.isNotNull() & fine).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, whole).alias("values"))
