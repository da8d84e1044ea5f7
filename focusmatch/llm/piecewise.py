"""Context-triggered piecewise hashing.

A rolling hash of the last seven bytes decides where a text is cut, so an edit
moves only the cuts near it.  A cut falls where the hash's lowest bits are all
ones; the block size is two to the number of these bits.  Of places that follow
each other by less than an eighth of the block only the first counts, so a text
that repeats itself has no more letters than any other of its length.  Each chunk
gives one letter, and a fingerprint holds the letters at a block size that fits the
text's length and at twice that.  Fingerprints are compared by edit distance where
they have a block size in common.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from focusmatch.runtime import materialise

WINDOW = 7
#: Letters a signature is meant to have at its block size.
LETTERS = 64
#: How often the block is halved at most where a text has few cuts.
HALVINGS = 2
#: Part of the block that parts two cuts at least; with ``HALVINGS`` it bounds a signature at 2 ** HALVINGS * LETTERS * APART letters and one.
APART = 8
#: Bytes whose rolling hashes are held at once.
PIECE = 1 << 20
#: Bytes of text a range of documents is meant to have.
RANGE = 1 << 26
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
#: Common run of letters without which two signatures count as unlike (half the shorter one, if that is less).
COMMON = 5
_POWERS = [pow(0x9E3779B1, k + 1, 1 << 32) for k in range(WINDOW)]


def rolling(data: np.ndarray) -> np.ndarray:
    """Hash of the last seven bytes at each place, zeros standing before the first."""
    out = np.zeros(len(data), np.uint32)
    for k, power in enumerate(_POWERS[: len(data)]):
        out[k:] += (data[: len(data) - k].astype(np.uint32) + np.uint32(1)) * np.uint32(power)
    out ^= out >> np.uint32(15)
    out *= np.uint32(0x85EBCA6B)
    return out ^ (out >> np.uint32(13))


def cut_places(text: bytes, levels: range) -> dict[int, list[int]]:
    """Ends of chunks at each number of bits in ``levels``, the text's own end left out.

    A place counts if no other place of its level is less than ``max(1, block //
    APART)`` before it.  Hashes are held for a piece of the text at a time.
    """
    data = np.frombuffer(text, np.uint8)
    found: dict[int, list[np.ndarray]] = {bits: [] for bits in levels}
    last = {bits: -len(text) - (1 << bits) for bits in levels}
    for at in range(0, len(data), PIECE):
        before = min(at, WINDOW - 1)
        marks = rolling(data[at - before : at + PIECE])[before:]
        raw = np.arange(len(marks))
        for bits in levels:
            ones = (1 << bits) - 1
            raw = raw[(marks[raw] & ones) == ones]  # a coarser level's places are among the finer one's
            if len(raw):
                places = raw + at
                gaps = np.diff(places, prepend=last[bits])
                last[bits] = int(places[-1])
                found[bits].append(places[gaps >= max(1, (1 << bits) // APART)] + 1)
    return {bits: [int(x) for part in parts for x in part if x != len(text)] for bits, parts in found.items()}


def fingerprint(text: bytes) -> str:
    """``block:letters:letters at twice the block``; an empty text has no letters.

    The block is the least power of two with ``LETTERS`` blocks or fewer to the text,
    halved up to ``HALVINGS`` times while there are fewer than half of ``LETTERS`` cuts.
    """
    high = 0
    while (LETTERS << high) < len(text):
        high += 1
    low = max(0, high - HALVINGS)
    cuts = cut_places(text, range(low, high + 2))
    bits = next((b for b in range(high, low, -1) if len(cuts[b]) >= LETTERS // 2), low)
    return f"{1 << bits}:{_letters(text, cuts[bits])}:{_letters(text, cuts[bits + 1])}"


def _letters(text: bytes, ends: list[int]) -> str:
    if not text:
        return ""
    view, at, out = memoryview(text), 0, []
    for end in [*ends, len(text)]:
        out.append(ALPHABET[zlib.crc32(view[at:end]) & 63])
        at = end
    return "".join(out)


def likeness(a: Column, b: Column) -> Column:
    """Likeness of two fingerprints from 0 to 1; 1 for equal ones, 0 without a block size in common or a common run.

    Otherwise one less the edit distance over the longer signature, the better of
    the block sizes they share.
    """
    pa_, pb = F.split(a, ":"), F.split(b, ":")
    size_a, size_b = F.get(pa_, 0).cast("long"), F.get(pb, 0).cast("long")

    def of(x: Column, y: Column) -> Column:
        run = F.greatest(F.lit(1), F.least(F.lit(COMMON), (F.least(F.length(x), F.length(y)) / 2).cast("int")))

        def grams(s: Column) -> Column:
            return F.transform(F.sequence(F.lit(1), F.greatest(F.length(s) - run + 1, F.lit(1))), lambda k: F.substr(s, k, run))

        alike = 1 - F.levenshtein(x, y) / F.greatest(F.length(x), F.length(y))
        return F.when((F.length(x) > 0) & (F.length(y) > 0) & F.arrays_overlap(grams(x), grams(y)), alike).otherwise(F.lit(0.0))

    one_a, two_a, one_b, two_b = F.get(pa_, 1), F.get(pa_, 2), F.get(pb, 1), F.get(pb, 2)
    return (
        F.when(a == b, F.lit(1.0))
        .when(size_a == size_b, F.greatest(of(one_a, one_b), of(two_a, two_b)))
        .when(size_a == 2 * size_b, of(one_a, two_b))
        .when(size_b == 2 * size_a, of(two_a, one_b))
        .otherwise(F.lit(0.0))
    )


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, fingerprint`` of every whole text (null: empty); repeated rows each have theirs, no rows give none."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = [fingerprint(t.as_py() or b"") for t in batch.column(1).cast(pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints, pa.string())], ["doc_id", "fingerprint"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


EDITED = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, next_fingerprint string"
DONE, FIRST, LAST = 0, 1, 2
SWEPT = f"part int, role int, text string, {EDITED}"


def _edited(doc_id: int | None, text: str, mark: str, following: str, following_mark: str) -> tuple:
    k = len(text) // 3
    edited = (text[: len(text) - k] + following[:k]).encode()
    return doc_id, len(text), hashlib.sha256(edited).hexdigest(), mark, fingerprint(edited), following_mark


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text (null: empty), of its edited form and of the next text.

    The next document is that with the next smaller id; after the last comes the
    first.  Null ids are smallest, equal ids go by a hash of their text, and rows
    equal in both follow each other in any order, which leaves the answer as it is.  The
    edited text has its last third (rounded down, code points) replaced by the
    first as many of the next text.  A document that is alone follows itself; no rows
    give none; further columns are left out.

    Rows are dealt out by ranges of ids, as many as the bytes of all texts ask for, and
    neighbours meet in one task.  The first and the last document of each range are
    written with their texts, and a join of these two rows a range settles the rest.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumns({"tie": F.xxhash64("text"), "row": F.monotonically_increasing_id()})
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), size // RANGE + 1)
    order = [F.desc_nulls_last("doc_id"), F.desc("tie"), F.desc("row")]  # the row parts ids and texts that come too often for one range
    dealt = rows.repartitionByRange(ranges, *order).sortWithinPartitions(*order).select("doc_id", "text")

    def sweep(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, out, held, size = TaskContext.get().partitionId(), [], None, 0
        for batch in batches:
            for doc_id, text in zip(*(c.to_pylist() for c in batch.columns)):
                mark = fingerprint(text.encode())
                if held is None:
                    out.append((part, FIRST, text, doc_id, len(text), None, mark, None, None))
                else:
                    out.append((part, DONE, None, *_edited(*held, text, mark)))
                held = doc_id, text, mark
                if len(out) >= 2048:
                    yield _frame(out, SWEPT)
                    out = []
        if held is not None:
            out.append((part, LAST, held[1], held[0], len(held[1]), None, held[2], None, None))
        if out:
            yield _frame(out, SWEPT)

    swept = materialise(dealt.mapInArrow(sweep, SWEPT), "swept")
    by_part = Window.orderBy("part")  # one number a range
    heads = swept.where(F.col("role") == FIRST)
    turns = heads.select("part", F.coalesce(F.lead("part").over(by_part), F.min("part").over(Window.partitionBy())).alias("next"))
    ends = swept.where(F.col("role") == LAST).join(turns, "part")
    meeting = ends.join(heads.select(F.col("part").alias("next"), F.col("text").alias("following"), F.col("fingerprint").alias("following_mark")), "next")

    def meet(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(batch.num_rows):  # whole texts: one pair at a time
                yield _frame([_edited(*(c[0].as_py() for c in batch.slice(at, 1).columns))], EDITED)

    return swept.where(F.col("role") == DONE).drop("part", "role", "text").unionByName(meeting.select("doc_id", "text", "fingerprint", "following", "following_mark").mapInArrow(meet, EDITED))


def _frame(rows: list[tuple], schema: str) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "long": pa.int64(), "string": pa.string()}
    names, types = zip(*(x.split() for x in schema.split(", ")))
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, t in zip(zip(*rows), types)], list(names))
