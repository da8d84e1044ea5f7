"""Token ids of documents in seekable zstandard files.

A file is a row of independent zstandard frames, each holding the ids of whole
documents as little-endian unsigned 32-bit integers, then a skippable frame with
the document index, then the public seek table of the seekable zstandard format
(compressed size, decompressed size and checksum of every frame).  A reader
fetches the tail of a file and decompresses only the frames it needs.
"""

from __future__ import annotations

import struct
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, functions as F

from focusmatch.llm.tokens import WordEndEncoder, shared
from focusmatch.runtime import fresh_path, materialise

# fixed values of the seekable format
SKIPPABLE = 0x184D2A50
SEEK_SKIPPABLE = 0x184D2A5E
SEEKABLE = 0x8F92EAB1
#: Set in the descriptor byte when every entry has a checksum.
CHECKED = 0x80

FRAME_BYTES = 1 << 18


def frame_check(raw: bytes) -> int:
    """Least 32 bits of XXH64, the checksum of the format."""
    import xxhash

    return xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF


class TokenFileWriter:
    """Appends documents to a binary stream; memory holds one frame and the index."""

    def __init__(self, out, frame_bytes: int = FRAME_BYTES, level: int = 1):
        import zstandard

        self.out, self.frame_bytes = out, frame_bytes
        self.zstd = zstandard.ZstdCompressor(level=level)
        self.waiting: list[bytes] = []
        self.held = 0
        self.table: list[tuple[int, int, int]] = []
        self.ids: list[int] = []
        self.known: list[bool] = []
        self.counts: list[int] = []

    def add(self, doc_id: int | None, raw: bytes) -> None:
        self.ids.append(doc_id or 0)
        self.known.append(doc_id is not None)
        self.counts.append(len(raw) // 4)
        self.waiting.append(raw)
        self.held += len(raw)
        if self.held >= self.frame_bytes:
            self._flush()

    def _flush(self) -> None:
        raw = b"".join(self.waiting)
        if raw:
            packed = self.zstd.compress(raw)
            self.out.write(packed)
            self.table.append((len(packed), len(raw), frame_check(raw)))
        self.waiting, self.held = [], 0

    def close(self) -> None:
        self._flush()
        index = self.zstd.compress(
            np.asarray(self.ids, "<i8").tobytes() + np.asarray(self.known, "u1").tobytes() + np.asarray(self.counts, "<u8").tobytes()
        )
        body = struct.pack("<Q", len(self.ids)) + index
        self.out.write(struct.pack("<II", SKIPPABLE, len(body)) + body)
        self.table.append((len(body) + 8, 0, frame_check(b"")))
        seek = b"".join(struct.pack("<III", *x) for x in self.table) + struct.pack("<IBI", len(self.table), CHECKED, SEEKABLE)
        self.out.write(struct.pack("<II", SEEK_SKIPPABLE, len(seek)) + seek)


class TokenFileReader:
    """Random access to a token file through its seek table."""

    def __init__(self, source):
        import zstandard

        self.source, self.zstd = source, zstandard.ZstdDecompressor()
        size = source.size()
        frames, flags, magic = struct.unpack("<IBI", self._at(size - 9, 9))
        if magic != SEEKABLE or not flags & CHECKED:
            raise ValueError("not a token file")
        seek = self._at(size - 9 - 12 * frames, 12 * frames)
        self.table = list(struct.iter_unpack("<III", seek))
        self.packed = np.concatenate([[0], np.cumsum([x[0] for x in self.table], dtype=np.int64)])
        self.plain = np.concatenate([[0], np.cumsum([x[1] for x in self.table[:-1]], dtype=np.int64)])
        body = self._at(int(self.packed[-2]) + 8, self.table[-1][0] - 8)
        (docs,) = struct.unpack("<Q", body[:8])
        index = self.zstd.decompress(body[8:], max_output_size=max(1, 17 * docs))
        self.ids = np.frombuffer(index, "<i8", docs)
        self.known = np.frombuffer(index, "u1", docs, 8 * docs).astype(bool)
        self.counts = np.frombuffer(index, "<u8", docs, 9 * docs).astype(np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.counts)])

    def _at(self, offset: int, length: int) -> bytes:
        self.source.seek(offset)
        return self.source.read(length)

    def frame(self, k: int) -> bytes:
        size, plain, check = self.table[k]
        raw = self.zstd.decompress(self._at(int(self.packed[k]), size), max_output_size=plain)
        if len(raw) != plain or frame_check(raw) != check:
            raise ValueError(f"frame {k} is damaged")
        return raw

    def document(self, row: int) -> np.ndarray:
        """Ids of the row-th document, from its frames alone."""
        a, b = int(self.starts[row]) * 4, int(self.starts[row + 1]) * 4
        if a == b:
            return np.empty(0, "<u4")
        first = int(np.searchsorted(self.plain, a, side="right")) - 1
        last = int(np.searchsorted(self.plain, b, side="left"))
        raw = b"".join(self.frame(k) for k in range(first, last))
        skip = a - int(self.plain[first])
        return np.frombuffer(raw, "<u4", (b - a) // 4, skip)

    def documents(self) -> Iterator[tuple[int | None, bytes]]:
        """Every document in file order; memory holds one frame."""
        row = 0
        for k in range(len(self.table) - 1):
            raw, at = self.frame(k), 0
            end = int(self.plain[k]) + len(raw)
            while row < len(self.counts) and int(self.starts[row + 1]) * 4 <= end:
                size = int(self.counts[row]) * 4
                if size == 0 and int(self.starts[row]) * 4 == end:
                    break
                yield (int(self.ids[row]) if self.known[row] else None), raw[at : at + size]
                at += size
                row += 1
        for rest in range(row, len(self.counts)):  # empty documents after the last frame
            yield (int(self.ids[rest]) if self.known[rest] else None), b""


def _open(uri: str):
    return pafs.FileSystem.from_uri(uri)


MANIFEST = "path string, part int, docs long, tokens long"


def write_token_files(docs: DataFrame, tokenizer_path: str, folder: str, end_id: int | None = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode every text and write one file per range of ids; returns the manifest.

    Ids ascend within a file and from file to file, nulls last; equal ids stay
    next to each other, ordered by a hash of the text.  A null text is empty; with ``end_id``
    every document ends in that id, so even an empty one has a token.
    A task writes under a name of its own, so a repeated task spoils nothing and
    the manifest names the copy that counts.
    """
    fields = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    order = [F.asc_nulls_last("doc_id"), F.xxhash64("text")]
    ordered = fields.repartitionByRange(*order).sortWithinPartitions(*order)

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encode = shared(WordEndEncoder, tokenizer_path).encode
        tail = np.asarray([] if end_id is None else [end_id], "<u4").tobytes()
        part = TaskContext.get().partitionId()
        writer = stream = None
        docs_n = tokens_n = 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()):
                if writer is None:
                    files, root = _open(folder)
                    files.create_dir(root, recursive=True)
                    name = f"part-{part:06d}-{uuid.uuid4().hex}.tok.zst"
                    stream = files.open_output_stream(f"{root}/{name}", compression=None)
                    writer = TokenFileWriter(stream)
                raw = encode(text).tobytes() + tail
                writer.add(doc_id, raw)
                docs_n += 1
                tokens_n += len(raw) // 4
        if writer is not None:
            writer.close()
            stream.close()
            yield pa.RecordBatch.from_pydict({"path": [f"{folder}/{name}"], "part": pa.array([part], pa.int32()), "docs": [docs_n], "tokens": [tokens_n]})

    return materialise(ordered.mapInArrow(write, MANIFEST), "manifest")


def read_token_files(manifest: DataFrame) -> DataFrame:
    """Every document of the files: ``doc_id, start, n_tokens, ids`` (``ids`` as bytes).

    ``start`` counts the ids of all documents before it.  The manifest has one
    row per file, so its running sum is taken on the driver.
    """
    spark, rows, base = manifest.sparkSession, [], 0
    for row in manifest.orderBy("part").collect():
        rows.append((row.path, base))
        base += row.tokens

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                files, name = _open(path)
                with files.open_input_file(name) as source:
                    out, held = [], 0
                    for doc_id, raw in TokenFileReader(source).documents():
                        out.append((doc_id, start, len(raw) // 4, raw))
                        start += len(raw) // 4
                        held += len(raw)
                        if held > 1 << 22 or len(out) >= 4096:
                            yield _rows(out)
                            out, held = [], 0
                    if out:
                        yield _rows(out)

    files = spark.createDataFrame(rows, "path string, start long")
    return files.repartition(max(1, len(rows)), "path").mapInArrow(read, "doc_id long, start long, n_tokens long, ids binary")


def _rows(out: list[tuple]) -> pa.RecordBatch:
    a, b, c, d = zip(*out)
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array(d, pa.binary())], ["doc_id", "start", "n_tokens", "ids"])


def token_files(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """Write and read back in one go."""
    folder = fresh_path(docs.sparkSession, "tokens")
    return read_token_files(write_token_files(docs, tokenizer_path, folder))


