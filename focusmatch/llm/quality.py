"""Quality classifier by attention-based multiple-instance learning.

A document is a bag of passages.  Every passage is encoded from counts of its
byte triples and of triples of byte kinds, and from how far triples repeat; gated attention learned from document labels weighs the passages,
and the weighted mean of their codes is scored.  Training runs on every passage of a
bounded, balanced sample of the labelled documents; scoring covers all passages of
all documents, a batch of passages at a time.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F, types as T

#: Bytes of a passage, hashed triples a passage is counted by, width of a code and of the attention.
PASSAGE, TRIPLES, CODE, ATTENTION = 512, 512, 32, 16
#: Kinds of bytes: lower, upper, digit, blank, mark, beyond ASCII.
KINDS = 6
FEATURES = TRIPLES + KINDS**3 + 2
#: Least length that counts are scaled by, so that the few triples of a short passage weigh little.
LEAST = 6.0


def _kinds() -> np.ndarray:
    kind = np.full(256, 4, np.uint32)
    kind[128:] = 5
    kind[ord("a") : ord("z") + 1], kind[ord("A") : ord("Z") + 1], kind[ord("0") : ord("9") + 1] = 0, 1, 2
    kind[[9, 10, 11, 12, 13, 32]] = 3
    return kind


KIND_OF = _kinds()


def passage_features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Features of all passages of the texts, and the number of passages of each.

    Passages are consecutive runs of ``PASSAGE`` bytes, the last one shorter; an
    empty text has one passage without triples.  Features are log counts over their
    length, at least ``LEAST``.
    """
    n = np.array([max(1, -(-len(t) // PASSAGE)) for t in texts])
    data = np.frombuffer(b"".join(texts) + b"\0\0", np.uint8).astype(np.uint32)
    sizes = np.array([len(t) for t in texts])
    triple = (data[:-2] * np.uint32(0x9E3779B1) ^ data[1:-1] * np.uint32(0x85EBCA6B) ^ data[2:] * np.uint32(0xC2B2AE35)) if len(data) > 2 else data[:0]
    triple = (triple * np.uint32(0x27D4EB2F)) >> np.uint32(32 - TRIPLES.bit_length() + 1)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    first = np.concatenate([[0], np.cumsum(n)[:-1]])
    within = np.arange(sizes.sum()) - np.repeat(starts, sizes)
    passage = np.repeat(first, sizes) + within // PASSAGE
    inside = within < np.repeat(sizes, sizes) - 2  # no triple reaches into the next text
    row, total = passage[inside], int(n.sum())
    kinds = KIND_OF[data]
    shape = (kinds[:-2] * KINDS + kinds[1:-1]) * KINDS + kinds[2:]
    x = np.zeros((total, FEATURES), np.float32)
    for low, width, code in ((0, TRIPLES, triple), (TRIPLES, KINDS**3, shape)):
        counts = np.bincount(row * width + code[inside], minlength=total * width).reshape(total, width)
        logs = np.log1p(counts.astype(np.float32))
        x[:, low : low + width] = logs / np.maximum(np.linalg.norm(logs, axis=1, keepdims=True), LEAST)
        if not low:  # how many triples differ, and how many there are
            size = counts.sum(axis=1)
            x[:, -2] = np.count_nonzero(counts, axis=1) / np.maximum(np.minimum(size, TRIPLES), 16)
            x[:, -1] = np.log1p(size) / 6
    return x, n


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1)


@dataclass
class AttentionModel:
    """Weights of encoder (w, b), gated attention (v, u, a) and scorer (c, d)."""

    w: np.ndarray
    b: np.ndarray
    v: np.ndarray
    u: np.ndarray
    a: np.ndarray
    c: np.ndarray
    d: np.ndarray

    @classmethod
    def start(cls, seed: int = 11) -> AttentionModel:
        rng = np.random.default_rng(seed)
        r = lambda *s: (rng.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        return cls(r(FEATURES, CODE) * 3, np.zeros(CODE, np.float32), r(CODE, ATTENTION), r(CODE, ATTENTION), r(ATTENTION), r(CODE), np.zeros(1, np.float32))

    def parts(self) -> list[np.ndarray]:
        return [self.w, self.b, self.v, self.u, self.a, self.c, self.d]

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Codes of passages and their attention before normalising."""
        h = np.tanh(x @ self.w + self.b)
        return h, (np.tanh(h @ self.v) * _sigmoid(h @ self.u)) @ self.a

    def score(self, x: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Chance of label 1 of each bag."""
        h, e = self.encode(x)
        at = np.concatenate([[0], np.cumsum(n)[:-1]])
        weight = np.exp(e - np.repeat(np.maximum.reduceat(e, at), n))
        weight /= np.repeat(np.add.reduceat(weight, at), n)
        return _sigmoid(np.add.reduceat(weight[:, None] * h, at) @ self.c + self.d[0])

    def gradients(self, x: np.ndarray, n: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
        """Of the mean log loss, for :meth:`parts`."""
        h, at = np.tanh(x @ self.w + self.b), np.concatenate([[0], np.cumsum(n)[:-1]])
        t, g = np.tanh(h @ self.v), _sigmoid(h @ self.u)
        e = (t * g) @ self.a
        weight = np.exp(e - np.repeat(np.maximum.reduceat(e, at), n))
        weight /= np.repeat(np.add.reduceat(weight, at), n)
        z = np.add.reduceat(weight[:, None] * h, at)
        wrong = ((_sigmoid(z @ self.c + self.d[0]) - y) / len(y)).astype(np.float32)
        dz = np.repeat(wrong[:, None] * self.c, n, axis=0)
        pull = (dz * h).sum(1)
        de = weight * (pull - np.repeat(np.add.reduceat(weight * pull, at), n))
        dt, dg = de[:, None] * g * self.a * (1 - t * t), de[:, None] * t * self.a * g * (1 - g)
        dh = (weight[:, None] * dz + dt @ self.v.T + dg @ self.u.T) * (1 - h * h)
        return [x.T @ dh, dh.sum(0), h.T @ dt, h.T @ dg, (t * g).T @ de, z.T @ wrong, np.array([wrong.sum()])]


def fit(x: np.ndarray, n: np.ndarray, y: np.ndarray, epochs: int = 25, batch: int = 64, rate: float = 0.01, seed: int = 11) -> AttentionModel:
    """Train on bags (passages of bag k follow those of bag k - 1) with Adam."""
    model, rng = AttentionModel.start(seed), np.random.default_rng(seed)
    first = np.concatenate([[0], np.cumsum(n)])
    m1, m2, step = [np.zeros_like(p) for p in model.parts()], [np.zeros_like(p) for p in model.parts()], 0
    for _ in range(epochs if len(y) else 0):
        order = rng.permutation(len(y))
        for at in range(0, len(y), batch):
            bags = order[at : at + batch]
            rows = np.concatenate([np.arange(first[k], first[k + 1]) for k in bags])
            step += 1
            for p, g, a, b in zip(model.parts(), model.gradients(x[rows].astype(np.float32), n[bags], y[bags]), m1, m2):
                a += 0.1 * (g - a)
                b += 0.001 * (g * g - b)
                p -= rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8) + 1e-5 * p
    return model


def held_out(doc_id: str = "doc_id"):
    """Whether labels of a row are kept out of training."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def training_sample(docs: DataFrame, labels: DataFrame, most: int = 1500, passages: int = 30_000) -> DataFrame:
    """``doc_id, text, label`` of the documents to learn from, never held-out rows.

    Of either label the first ``most`` labelled ids by a hash of the id, and of their
    documents in that order as many as have ``passages`` passages together at most.
    Each is taken with its whole text.  A document labelled twice has its larger
    label; of documents that share an id any may be taken.  Null ids and other labels are left out.
    """
    one = labels.where("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("quality")).where(~held_out())
    ids = [one.where(F.col("quality") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most) for label in (0, 1)]
    # 2 * most rows, whatever the corpus
    joined = docs.join(F.broadcast(ids[0].unionByName(ids[1])), "doc_id").select("doc_id", "text", F.col("quality").cast("int").alias("label"))
    joined = joined.withColumn("n", F.greatest(F.lit(1), F.ceil(F.octet_length(F.coalesce("text", F.lit(""))) / PASSAGE)))
    turn = Window.partitionBy("label").orderBy(F.xxhash64("doc_id"), "doc_id", "n")
    first = joined.withColumn("turn", F.row_number().over(turn)).where(F.col("turn") <= most)
    upto = F.sum("n").over(Window.partitionBy("label").orderBy("turn"))  # most rows a label
    return first.withColumn("upto", upto).where(F.col("upto") <= passages).select("doc_id", "text", "label")


def training_bags(docs: DataFrame, labels: DataFrame, most: int = 1500, passages: int = 30_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of every passage, passage counts and labels of :func:`training_sample`.

    The driver thus gets 2 * passages * FEATURES half-size numbers at most.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc_id, text, label in zip(*(c.to_pylist() for c in (batch.column(0), batch.column(1).cast(pa.binary()), batch.column(2)))):
                x, _ = passage_features([text or b""])
                yield pa.RecordBatch.from_pydict({"doc_id": [doc_id], "label": pa.array([label], pa.int32()), "x": [x.astype(np.float16).tobytes()]})

    rows = sorted(training_sample(docs, labels, most, passages).repartition(8).mapInArrow(run, "doc_id long, label int, x binary").collect())
    bags = [np.frombuffer(r.x, np.float16).reshape(-1, FEATURES) for r in rows]
    x = np.concatenate(bags) if bags else np.zeros((0, FEATURES), np.float16)
    return x, np.array([len(b) for b in bags], np.int64), np.array([r.label for r in rows], np.float32)


def train(docs: DataFrame, labels: DataFrame, most: int = 1500, passages: int = 30_000) -> AttentionModel:
    """A model of ``labels.quality``; without usable labels every score is near one half."""
    return fit(*training_bags(docs.select(F.col("doc_id").cast("long"), "text"), labels.select(F.col("doc_id").cast("long"), "quality"), most, passages))


def score_documents(docs: DataFrame, model: AttentionModel, text_col: str = "text", at_once: int = 256) -> DataFrame:
    """Add ``score`` to every row, from its whole text (null: empty).

    A worker takes ``at_once`` texts together; their features take many times their bytes.  A very long text is encoded a piece at a time; only attention sums are held.
    A column of the name is replaced.
    """
    kept = docs.drop("score")
    weights = [p.copy() for p in model.parts()]
    piece = PASSAGE * 2048

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = AttentionModel(*weights)
        for whole in batches:
            at = whole.schema.get_field_index(text_col)
            for low in range(0, whole.num_rows, at_once):
                batch = whole.slice(low, at_once)
                texts = [t or b"" for t in batch.column(at).cast(pa.binary()).to_pylist()]
                scores, some, held = np.zeros(len(texts)), [], 0
                for k, text in enumerate(texts):
                    if len(text) > piece:
                        scores[k] = long_score(own, text, piece)
                        continue
                    some.append(k)
                    held += len(text)
                    if held > piece:
                        scores[some] = own.score(*passage_features([texts[j] for j in some]))
                        some, held = [], 0
                if some:
                    scores[some] = own.score(*passage_features([texts[j] for j in some]))
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores)], [*batch.schema.names, "score"])

    schema = T.StructType([*kept.schema.fields, T.StructField("score", T.DoubleType())])
    return kept.mapInArrow(run, schema)


def long_score(model: AttentionModel, text: bytes, piece: int) -> float:
    """Score of one text by pieces: attention is normalised as the pieces come."""
    top, total, z = -np.inf, 0.0, np.zeros(CODE)
    for at in range(0, len(text), piece):
        h, e = model.encode(passage_features([text[at : at + piece]])[0])
        peak = max(top, float(e.max()))
        weight, shrink = np.exp(e - peak), np.exp(top - peak)
        top, total, z = peak, total * shrink + float(weight.sum()), z * shrink + weight @ h
    return float(_sigmoid(z / total @ model.c + model.d[0]))
