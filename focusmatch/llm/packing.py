"""Best-fit packing of token pieces into fixed-size sequences, in bulk-synchronous rounds.

One round: the pieces still to place and the open gaps are sorted together by
size over ranges, largest first, and every partition is swept once.  A piece
takes the smallest gap seen so far that holds it (its successor in size); what
is left of the gap goes back into the sweep.  Pieces that found no gap in their
own partition take gaps left over by partitions of larger sizes, the k-th such
piece the k-th such gap, nearest sizes first; the ranks come from counts per
partition alone.  Then the gaps are updated, and where no gap is large enough for
some pieces the first of them by size open new sequences, as many as these pieces
need at the least.  So rounds go on, at every size of the input, until no piece
is left.  Pieces larger than half a sequence open one each before the first round.
"""

from __future__ import annotations

import bisect
from collections import defaultdict
from functools import reduce
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from focusmatch.llm.tokens import RankEncoder, shared
from focusmatch.runtime import materialise

PIECES = "doc_id long, piece int, start long, length long, ids binary"
SWEPT = "kind string, uid long, seq long, size int, at int, part int, rank long"
#: Rows a sweep's task is meant to take; the driver gets a few figures of each such part of the input.
PER_TASK = 100_000
#: Texts that a Python worker holds as strings at once.
AT_ONCE = 256


def cut_pieces(docs: DataFrame, tokenizer_path: str, ranks_path: str, length: int = 1024, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Token pieces of every document: ``doc_id, piece, start, length, ids``.

    A document is the ids of its whole text (null: empty), then ``end_id``.  One
    of more than ``length`` ids is cut so that only the first piece may be
    shorter.  Repeated rows are documents of their own.
    """
    fields = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = shared(RankEncoder, tokenizer_path, ranks_path).encode
        tail = np.asarray([end_id], "<u4")
        out, held = [], 0
        for part in (batch.slice(k, AT_ONCE) for batch in batches for k in range(0, batch.num_rows, AT_ONCE)):
            for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                ids = np.concatenate([encode(text), tail])
                start, end = 0, len(ids) % length or length
                for piece in range(-(-len(ids) // length)):
                    out.append((doc_id, piece, start, end - start, ids[start:end].tobytes()))
                    start, end = end, end + length
                held += 4 * len(ids)
                if held > 1 << 21 or len(out) > 8192:
                    yield _batch(out, PIECES)
                    out, held = [], 0
        if out:
            yield _batch(out, PIECES)

    return fields.mapInArrow(cut, PIECES)


def _batch(rows: list[tuple], schema: str) -> pa.RecordBatch:
    kinds = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "string": pa.string()}
    names, types = zip(*(x.split() for x in schema.split(", ")))
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, t in zip(zip(*rows), types)], list(names))


class _Gaps:
    """Open gaps by size; the smallest that holds a piece in logarithmic time."""

    def __init__(self):
        self.sizes: list[int] = []
        self.of: dict[int, list[int]] = {}

    def put(self, seq: int, size: int) -> None:
        if size <= 0:
            return
        if size not in self.of:
            self.of[size] = []
            bisect.insort(self.sizes, size)
        self.of[size].append(seq)

    def take(self, size: int) -> tuple[int, int] | None:
        k = bisect.bisect_left(self.sizes, size)
        if k == len(self.sizes):
            return None
        found = self.sizes[k]
        seq = self.of[found].pop()
        if not self.of[found]:
            del self.of[found]
            self.sizes.pop(k)
        return seq, found


def _sweep(length: int):
    """Sweep of one partition, sizes descending, gaps before pieces of their size.

    Gives ``placed`` (piece, sequence, offset), ``piece`` and ``gap`` left over, each
    ranked in the order in which later partitions, or earlier gaps, take them.
    What is left of a gap may be less than pieces of later partitions: ``rest``.
    """

    def sweep(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, gaps, out, left, size = TaskContext.get().partitionId(), _Gaps(), [], 0, 0
        for batch in batches:
            for is_piece, uid, size in zip(*(batch.column(k).to_pylist() for k in range(3))):
                if not is_piece:
                    gaps.put(uid, size)
                    continue
                found = gaps.take(size)
                if found is None:
                    out.append(("piece", uid, None, size, None, part, left))
                    left += 1
                else:
                    out.append(("placed", uid, found[0], size, length - found[1], part, 0))
                    gaps.put(found[0], found[1] - size)
                if len(out) >= 8192:
                    yield _batch(out, SWEPT)
                    out = []
        rank, least = 0, size
        for size in gaps.sizes:
            for seq in gaps.of[size]:
                out.append(("gap" if size >= least else "rest", None, seq, size, None, part, rank))
                rank += size >= least
                if len(out) >= 8192:
                    yield _batch(out, SWEPT)
                    out = []
        if out:
            yield _batch(out, SWEPT)

    return sweep


def match_ranks(pieces: dict[int, tuple[int, int]], gaps: dict[int, tuple[int, int]]) -> list[tuple[int, int, int, int, int, int]]:
    """Which left-over gaps go to which left-over pieces, from figures per partition.

    ``pieces``: partition -> (number, largest size); ``gaps``: partition -> (number,
    smallest size); partitions are numbered from the largest sizes down, so every
    gap of an earlier one holds every piece of a later one.  A gap that surely holds
    m of the pieces takes m.  Rows: partition of the pieces, first and last rank,
    partition of the gaps, its first rank, m.
    """
    stack: list[list[int]] = []
    plan = []
    for part in sorted(pieces.keys() | gaps.keys()):
        done, (wanted, largest) = 0, pieces.get(part, (0, 1))
        while done < wanted and stack:
            source, used, held, smallest = stack[-1]
            each = max(1, smallest // largest)
            n = min(wanted - done, (held - used) * each)
            plan.append((part, done, done + n - 1, source, used, each))
            done += n
            stack[-1][1] += -(-n // each)
            if stack[-1][1] == held:
                stack.pop()
        if part in gaps:
            stack.append([part, 0, *gaps[part]])
    return plan


def openings(sizes: list[tuple[int, int]], length: int) -> int:
    """Sequences that pieces of these (size, number) need at the least, were they alone.

    Either their sum asks for them, or for some j more than j of the larger ones never share a sequence.
    """
    total, above, most = 0, 0, 0
    for size, n in sorted(sizes, reverse=True):
        total += size * n
        above += n
        most = max(most, -(-above // (length // size)))
    return max(most, -(-total // length))


def pack(pieces: DataFrame, length: int = 1024, uid: str = "uid", size: str = "length") -> DataFrame:
    """Place every piece (``uid`` unique, 1 <= ``size`` <= ``length``) in a sequence.

    Returns ``uid, sequence_id, offset``: offsets of a sequence run gapless from 0.
    Sequences bear the uid of the piece that opened them.  Equal sizes go by uid.
    No pieces give no rows; further columns are left out.
    """
    items = pieces.select(F.col(uid).alias("uid"), F.col(size).cast("int").alias("size"))
    opens = F.col("size") * 2 > length
    placed = [items.where(opens).select("uid", F.col("uid").alias("seq"), F.lit(0).alias("at"))]
    state = materialise(
        items.where(~opens).select(F.lit(1).alias("is_piece"), "uid", "size").unionByName(
            items.where(opens & (F.col("size") < length)).select(F.lit(0).alias("is_piece"), "uid", (length - F.col("size")).alias("size"))
        ),
        "pack",
    )
    histogram = _histogram(state)
    while histogram[1]:
        least = min(histogram[1])
        rows = sum(histogram[1].values()) + sum(n for s, n in histogram[0].items() if s >= least)
        order = [F.desc("size"), F.asc("is_piece"), F.asc("uid")]
        useful = state.where((F.col("is_piece") == 1) | (F.col("size") >= least))
        ranged = useful.repartitionByRange(max(2, rows // PER_TASK), *order).sortWithinPartitions(*order)
        swept = materialise(ranged.mapInArrow(_sweep(length), SWEPT), "pack")
        figures: dict[str, dict[int, tuple[int, int]]] = defaultdict(dict)
        for r in swept.where("kind in ('piece', 'gap')").groupBy("kind", "part").agg(F.count("*").alias("n"), F.min("size").alias("low"), F.max("size").alias("high")).collect():
            figures[r.kind][r.part] = (r.n, r.high if r.kind == "piece" else r.low)
        after, left = _apply(swept, figures, length)
        placed += [swept.where("kind = 'placed'").select("uid", "seq", "at"), after.where("kind = 'placed'").select("uid", "seq", "at")]
        state, opened, histogram = _open_new(after, left, length)
        placed.append(opened)
    out = reduce(DataFrame.unionByName, placed)
    return out.select("uid", F.col("seq").alias("sequence_id"), F.col("at").cast("long").alias("offset"))


def _histogram(state: DataFrame) -> dict[int, dict[int, int]]:
    """Number of gaps (0) and of pieces (1) by size: sizes are whole numbers up to the length of a sequence."""
    out: dict[int, dict[int, int]] = {0: {}, 1: {}}
    for r in state.groupBy("is_piece", "size").count().collect():
        out[r.is_piece][r.size] = r["count"]
    return out


def _apply(swept: DataFrame, figures: dict[str, dict[int, tuple[int, int]]], length: int) -> tuple[DataFrame, list[tuple[int, int, int]]]:
    """Match what the sweep left across partitions.

    Returns rows of pieces, gaps and placed pieces, and (partition, first rank, end) of the pieces that are still left.
    """
    spark = swept.sparkSession
    matched = match_ranks(figures["piece"], figures["gap"])
    done: dict[int, int] = defaultdict(int)
    used: dict[int, int] = defaultdict(int)
    for part, low, high, source, first, each in matched:
        done[part] = max(done[part], high + 1)
        used[source] = max(used[source], first + -(-(high - low + 1) // each))
    # a few rows a partition of ``PER_TASK`` rows
    plan = F.broadcast(spark.createDataFrame(matched, "part int, low long, high long, gap_part int, first long, each long"))
    taken = F.broadcast(spark.createDataFrame([("piece", k, v) for k, v in done.items()] + [("gap", k, v) for k, v in used.items()], "kind string, part int, taken long"))
    wanted = swept.where("kind = 'piece'").join(plan, "part").where("rank between low and high")
    wanted = wanted.select("uid", "size", F.col("gap_part").alias("part"), F.expr("first + (rank - low) div each").alias("rank"))
    spare = swept.where("kind = 'gap'").select("part", "rank", "seq", F.col("size").alias("gap"))
    in_gap = Window.partitionBy("seq").orderBy("uid")  # at most length rows
    filled = spare.join(wanted, ["part", "rank"]).withColumn("upto", F.sum("size").over(in_gap)).withColumn(
        "all", F.sum("size").over(Window.partitionBy("seq"))
    )
    filled = filled.select(
        F.lit("placed").alias("kind"), "uid", "seq", "size", (length - F.col("gap") + F.col("upto") - F.col("size")).cast("int").alias("at"),
        F.when(F.col("upto") == F.col("all"), F.col("gap") - F.col("all")).cast("int").alias("rest"), F.lit(None).cast("int").alias("part"), F.lit(None).cast("long").alias("rank"),
    )
    idle = swept.where("kind <> 'placed'").join(taken, ["kind", "part"], "left").where("rank >= coalesce(taken, 0)")
    idle = idle.select("kind", "uid", "seq", "size", "at", F.lit(None).cast("int").alias("rest"), "part", "rank")
    left = [(part, done[part], n) for part, (n, _) in sorted(figures["piece"].items()) if done[part] < n]
    return materialise(filled.unionByName(idle), "pack"), left


def _open_new(after: DataFrame, left: list[tuple[int, int, int]], length: int) -> tuple[DataFrame, DataFrame, dict[int, dict[int, int]]]:
    """State of the next round, the pieces that open sequences, and the state's histogram.

    Pieces larger than every gap open as many sequences as they need at the least: the
    first of all left pieces by size, then uid.  That order is the one of partitions
    and ranks, so the last of them is known by its partition and rank alone.
    """
    state = after.where("kind = 'piece'").select(F.lit(1).alias("is_piece"), "uid", "size", "part", "rank").unionByName(
        after.where("kind in ('gap', 'rest') or rest > 0").select(F.lit(0).alias("is_piece"), F.col("seq").alias("uid"), F.coalesce("rest", "size").alias("size"), "part", "rank")
    )
    histogram = _histogram(state)
    widest = max(histogram[0], default=0)
    wanted = openings([(s, n) for s, n in histogram[1].items() if s > widest], length)
    opens, still = F.lit(False), wanted
    for part, first, end in left:
        if still <= 0:
            break
        last = min(end, first + still)
        opens, still = (F.col("part") < part) | ((F.col("part") == part) & (F.col("rank") < last)), still - (last - first)
    opens = (F.col("is_piece") == 1) & opens
    for size in sorted(histogram[1], reverse=True):  # the same pieces, by size
        n = min(wanted, histogram[1][size])
        wanted -= n
        histogram[1][size] -= n
        if n and size < length:
            histogram[0][length - size] = histogram[0].get(length - size, 0) + n
    histogram[1] = {s: n for s, n in histogram[1].items() if n}
    opened = state.where(opens)
    after_open = state.where(~opens).select("is_piece", "uid", "size").unionByName(opened.select(F.lit(0).alias("is_piece"), "uid", (length - F.col("size")).alias("size")).where("size > 0"))
    return after_open, opened.select("uid", F.col("uid").alias("seq"), F.lit(0).alias("at")), histogram
