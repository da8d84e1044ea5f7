"""Secrets in texts: fixed patterns, and a battery of randomness tests for all other tokens.

A token's encoding is the smallest alphabet that holds its characters.  The battery
asks of each token how its characters lie to what running text and to what chance
would make of that alphabet, by three statistics: chi-squared against uniform use of
the alphabet, runs in its lower and upper half, and serial correlation of the codes.

Running text is what the corpus has: its pairs of neighbouring characters, counted
over all texts, give each alphabet its letter frequencies, its rate of changes
between halves and its serial correlation.  Under that null each statistic has a
chance to come out as far towards randomness as it did; Fisher's rule combines
the three.  A token too uneven, too clustered or too regular for random characters
is none of the discoveries, whatever its other statistics.  The combined chance
falls with the length, so a long token needs no other proof while a short one
cannot get any.  Over all tokens of the corpus, within bands of length, the step-up
rule for false discoveries then decides.
"""

from __future__ import annotations

import math
import re
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from focusmatch.runtime import materialise

# fixed patterns, one a kind, in the order in which kinds are listed
ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "random")

TOKEN = re.compile(r"[A-Za-z0-9+/_-]{16,}")

# fixed alphabets, smallest first
ALPHABETS = {
    "digits": "0123456789",
    "hex": "0123456789abcdef",
    "HEX": "0123456789ABCDEF",
    "lower": "abcdefghijklmnopqrstuvwxyz",
    "UPPER": "ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567",
    "lower36": "0123456789abcdefghijklmnopqrstuvwxyz",
    "UPPER36": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "base62": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz",
    "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
    "base64url": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_",
}
#: A character's code is its place in its alphabet in ASCII order, so that halves part small letters from most others.
_SETS = [(name, frozenset(a), {c: k for k, c in enumerate(sorted(a))}) for name, a in ALPHABETS.items()]

#: Characters of all alphabets; pairs of neighbours are counted over these.
LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/-_"
WIDE = len(LETTERS)
_CODE = np.full(256, -1, np.int64)
_CODE[np.frombuffer(LETTERS.encode(), np.uint8)] = np.arange(WIDE)
#: Level at which the three tests, taken together, reject randomness.
REJECT = 0.001
#: Bins a factor of e for chances in the corpus-wide histogram.
BINS = 64


def normal_tail(z: float) -> float:
    """Chance of a standard normal value above z."""
    return 0.5 * math.erfc(z / math.sqrt(2))


def gamma_below(shape: float, x: float) -> float:
    """Chance that a gamma value of this shape and scale 1 is at most x."""
    if x <= 0:
        return 0.0
    front = math.exp(min(0.0, shape * math.log(x) - x - math.lgamma(shape)))
    if x < shape + 1:  # series
        term = total = 1 / shape
        k = shape
        while term > total * 1e-12:
            k += 1
            term *= x / k
            total += term
        return min(1.0, total * front)
    b, d = x + 1 - shape, 0.0  # continued fraction of the rest
    c, d = 1e300, 1 / b
    rest = d
    for k in range(1, 1000):
        step = -k * (k - shape)
        b += 2
        d = 1 / (step * d + b or 1e-300)
        c = b + step / c or 1e-300
        rest *= d * c
        if abs(d * c - 1) < 1e-12:
            break
    return max(0.0, 1 - rest * front)


def binomial_tails(n: int, k: int, p: float) -> tuple[float, float]:
    """Chances of at most and of at least k successes in n; exact for short tokens, else normal with half a step."""
    if n <= 0:
        return 1.0, 1.0
    if n <= 400:
        weights = [math.comb(n, j) * p**j * (1 - p) ** (n - j) for j in range(n + 1)]
        return min(1.0, sum(weights[: k + 1])), min(1.0, sum(weights[k:]))
    sd = math.sqrt(n * p * (1 - p)) or 1e-9
    return normal_tail(-(k + 0.5 - n * p) / sd), normal_tail((k - 0.5 - n * p) / sd)


def even_tails(n: int, pairs: int, square: float, cube: float) -> tuple[float, float]:
    """Chances of at most and of at least so many pairs of equal characters among n drawn with these sums of squared and cubed frequencies.

    Chi-squared against uniform use is a linear function of the number of such pairs.  Their
    mean and variance are exact at any length; a gamma distribution with
    these two, taken between the whole numbers, gives the chances.
    """
    all_pairs = n * (n - 1) / 2
    mean = all_pairs * square
    spread = n * (n - 1) * (n - 2) * max(0.0, cube - square * square) + all_pairs * (square - square * square)
    if mean <= 0 or spread <= 0:
        return 1.0, 1.0
    shape, scale = mean * mean / spread, spread / mean
    return gamma_below(shape, (pairs + 0.5) / scale), 1 - gamma_below(shape, (pairs - 0.5) / scale)


def encoding_of(token: str) -> tuple[str, dict[str, int]] | None:
    have = frozenset(token)
    for name, letters, place in _SETS:
        if have <= letters:
            return name, place
    return None


def count_pairs(text: str) -> np.ndarray:
    """How often each character of an alphabet follows each, as ``WIDE * WIDE`` numbers."""
    codes = _CODE[np.frombuffer(text.encode(), np.uint8)]
    inside = (codes[:-1] >= 0) & (codes[1:] >= 0)
    return np.bincount(codes[:-1][inside] * WIDE + codes[1:][inside], minlength=WIDE * WIDE)


class Battery:
    """The tests, for the running text of a corpus (``pairs``, see :func:`count_pairs`)."""

    def __init__(self, pairs: np.ndarray):
        counts = np.asarray(pairs, float).reshape(WIDE, WIDE)
        self.text: dict[str, tuple[float, float, float, float]] = {}
        for name, _, _ in _SETS:
            at = [LETTERS.index(c) for c in sorted(ALPHABETS[name])]
            k = len(at)
            own = counts[np.ix_(at, at)] + 1 / k  # k pairs' worth of even use, lest the unseen be impossible
            own /= own.sum()
            share, code = own.sum(axis=1), np.arange(k)
            other = (code[:, None] * 2 >= k) != (code[None, :] * 2 >= k)
            off = code - share @ code
            power = share @ (off * off)
            serial = float(off @ own @ off / power) if power > 0 else 0.0
            self.text[name] = float((share**2).sum()), float((share**3).sum()), float(own[other].sum()), serial
        self.memo: dict[tuple, float] = {}

    def tests(self, token: str) -> tuple[str, tuple[float, float, float], tuple[float, float, float]] | None:
        """Encoding; chances of uniformity, runs and serial correlation under randomness; the same three under running text.

        Under randomness both ends count against a token, but for uniformity, where only the
        uneven end does.  Under running text the end counts that lies towards randomness; an alphabet that
        text uses evenly proves nothing by uniformity, and that chance is 1.  What lies beyond the value
        usual for random characters counts as that value, so regular tokens do not pass for more than random.
        """
        found = encoding_of(token)
        if found is None:
            return None
        name, place = found
        n, k = len(token), len(place)
        square, cube, changes, serial = self.text[name]
        codes = [place[c] for c in token]
        counts: dict[int, int] = {}
        for c in codes:
            counts[c] = counts.get(c, 0) + 1
        equal = sum(v * (v - 1) // 2 for v in counts.values())
        uneven = even_tails(n, equal, 1 / k, 1 / k / k)[1]
        even = even_tails(n, max(equal, math.floor(n * (n - 1) / 2 / k)), square, cube)[0] if square > 1 / k else 1.0
        up = [c * 2 >= k for c in codes]
        turned = sum(x != y for x, y in zip(up, up[1:]))
        high = (k - (k + 1) // 2) / k
        chance = 2 * high * (1 - high)
        few, many = binomial_tails(n - 1, turned, chance)
        runs = min(1.0, 2 * min(few, many))
        usual = (n - 1) * chance
        if changes < chance:
            text_runs = binomial_tails(n - 1, min(turned, math.ceil(usual)), changes)[1]
        else:
            text_runs = binomial_tails(n - 1, max(turned, math.floor(usual)), changes)[0]
        middle = sum(codes) / n
        off = [c - middle for c in codes]
        power = sum(x * x for x in off)
        lag = sum(x * y for x, y in zip(off, off[1:])) / power if power else 1.0
        z = (lag + 1 / n) * math.sqrt(n)
        near = max(lag, -1 / n) if serial > 0 else min(lag, -1 / n)
        shifted = (near + 1 / n - serial) * math.sqrt(n / max(1e-9, 1 - serial * serial))
        text_serial = normal_tail(-shifted) if serial > 0 else normal_tail(shifted)
        return name, (uneven, runs, min(1.0, 2 * normal_tail(abs(z)))), (even, text_runs, text_serial)

    def chance(self, token: str) -> float:
        """Combined chance of so random a look under running text; 1 where the tests together reject randomness."""
        found = self.tests(token)
        if found is None or 3 * min(found[1]) < REJECT:
            return 1.0
        half = -sum(math.log(max(p, 1e-100)) for p in found[2])
        return min(1.0, math.exp(-half) * (1 + half + half * half / 2))  # Fisher's rule: chi-squared with six degrees

    def bin(self, token: str) -> int:
        if token not in self.memo:
            if len(self.memo) > 100_000:
                self.memo.clear()
            self.memo[token] = math.floor(-math.log(max(self.chance(token), 1e-300)) * BINS)
        return self.memo[token]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed patterns, in code points, in order."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def other_tokens(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    """(start, end) of the tokens outside base spans.

    ``base`` goes by start; a token meets one of the spans that begin before its end
    if the furthest end among them lies beyond its start, so both lists are gone through once.
    """
    out, k, reach = [], 0, 0
    for m in TOKEN.finditer(text):
        start, end = m.span()
        while k < len(base) and base[k][0] < end:
            reach = max(reach, base[k][2])
            k += 1
        if reach <= start:
            out.append((start, end))
    return out


BASE_TYPE, TOKEN_TYPE = "array<struct<start:int,kind:int,end:int>>", "array<struct<start:int,end:int,token:string>>"
_B_ARROW = pa.list_(pa.struct([("start", pa.int32()), ("kind", pa.int32()), ("end", pa.int32())]))
_T_ARROW = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("token", pa.string())]))
#: Texts after which counts of neighbours are written.
COUNTED = 4096


def scan(docs: DataFrame, text_col: str, keep: list[str]) -> DataFrame:
    """``row, base, tokens, pairs``: base spans and other tokens of every whole text (null: empty).

    ``row`` holds the columns in ``keep``.  Rows with ``pairs``, counts of neighbouring
    characters over many texts, stand between the others and have no ``row``.
    """
    fields = {f.name: f for f in docs.schema.fields}
    schema = T.StructType([T.StructField("row", T.StructType([fields[c] for c in keep])), T.StructField("base", T._parse_datatype_string(BASE_TYPE)), T.StructField("tokens", T._parse_datatype_string(TOKEN_TYPE)), T.StructField("pairs", T.BinaryType())])
    names = [f.name for f in schema.fields]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, seen, kind = np.zeros(WIDE * WIDE, np.int64), 0, None
        for batch in batches:
            bases, tokens = [], []
            for text in batch.column(at).to_pylist():
                base = base_spans(text) if text else []
                bases.append([{"start": s, "kind": k, "end": e} for s, k, e in base])
                tokens.append([{"start": s, "end": e, "token": text[s:e]} for s, e in other_tokens(text, base)] if text else [])
                if text:
                    counts += count_pairs(text)
            row = pa.StructArray.from_arrays([batch.column(k) for k in kept], names=keep)
            kind = row.type
            yield pa.RecordBatch.from_arrays([row, pa.array(bases, _B_ARROW), pa.array(tokens, _T_ARROW), pa.nulls(len(row), pa.binary())], names)
            seen += len(row)
            if seen >= COUNTED:
                yield counted(counts, kind)
                counts, seen = np.zeros(WIDE * WIDE, np.int64), 0
        if seen:
            yield counted(counts, kind)

    def counted(counts: np.ndarray, kind: pa.DataType) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.nulls(1, kind), pa.nulls(1, _B_ARROW), pa.nulls(1, _T_ARROW), pa.array([counts.astype("<i8").tobytes()])], names)

    at, kept = docs.columns.index(text_col), [docs.columns.index(c) for c in keep]
    return docs.mapInArrow(run, schema)


def battery_of(scanned: DataFrame) -> Battery:
    """The tests for the running text of all texts scanned; the counts are added up in a tree of tasks of their own."""

    def add(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(WIDE * WIDE, np.int64)
        for batch in batches:
            for blob in batch.column(0).to_pylist():
                total += np.frombuffer(blob, "<i8")
        yield pa.RecordBatch.from_pydict({"pairs": [total.tobytes()]})

    parts = scanned.where("pairs is not null").select("pairs")
    parts = parts.mapInArrow(add, "pairs binary").repartition(16).mapInArrow(add, "pairs binary")
    total = np.zeros(WIDE * WIDE, np.int64)
    for r in parts.collect():  # 16 rows of 34 kB
        total += np.frombuffer(bytes(r.pairs), "<i8")
    return Battery(total)


def discovery_bins(scanned: DataFrame, battery: Battery, rate: float) -> dict[int, int]:
    """Band of length -> least bin that is discovered at the false-discovery ``rate``.

    The chances are counted by bin over all tokens of the corpus, tokens that come again
    counting again; a bin stands for the largest chance in it, so the step-up rule
    errs to the safe side.  No tokens: no bands.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[tuple[int, int], int] = {}
        for batch in batches:
            for token in batch.column(0).to_pylist():
                key = len(token).bit_length(), battery.bin(token)
                found[key] = found.get(key, 0) + 1
        if found:
            yield pa.RecordBatch.from_pydict({"band": pa.array([b for b, _ in found], pa.int32()), "bin": pa.array([b for _, b in found], pa.int32()), "n": list(found.values())})

    tokens = scanned.select(F.explode("tokens.token").alias("token"))
    one = tokens.mapInArrow(run, "band int, bin int, n long").groupBy("band", "bin").agg(F.sum("n").alias("n"))
    counts: dict[int, list[tuple[int, int]]] = {}
    for r in one.collect():  # bands times bins, whatever the corpus
        counts.setdefault(r.band, []).append((r.bin, r.n))
    return {band: b for band, bins in counts.items() if (b := step_up(bins, rate)) is not None}


def step_up(bins: list[tuple[int, int]], rate: float) -> int | None:
    """Least of the (bin, count) whose chance is at most ``rate`` times the share at or beyond it; None if there is none."""
    total, above, out = sum(n for _, n in bins), 0, None
    for b, n in sorted(bins, reverse=True):
        above += n
        if math.exp(-b / BINS) <= rate * above / total:
            out = b
    return out


def with_spans(scanned: DataFrame, rate: float, work: Callable[[pa.RecordBatch, list], pa.RecordBatch], schema) -> DataFrame:
    """Rows that ``work`` makes of scanned rows and their spans, base ones and discovered tokens, by start, then kind."""
    battery = battery_of(scanned)
    least = discovery_bins(scanned, battery, rate)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = []
            for base, tokens in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                found = [(s["start"], s["kind"], s["end"]) for s in base]
                for t in tokens:
                    band = len(t["token"]).bit_length()
                    if band in least and battery.bin(t["token"]) >= least[band]:
                        found.append((t["start"], 3, t["end"]))
                spans.append(sorted(found))
            yield work(batch, spans)

    return scanned.where("pairs is null").select("row", "base", "tokens").mapInArrow(run, schema)


SPANS = f"doc_id long, base {BASE_TYPE}, spans {BASE_TYPE}"


def secret_spans(docs: DataFrame, rate: float = 0.001, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, base, spans`` of every row of ``docs``: the fixed patterns, and all spans with those of kind ``random``.

    A null or empty text has no spans.  Repeated rows have each their own, and their
    tokens count as often in the corpus.  Texts of any length are scanned whole, in time
    in proportion to them.  No rows give none; further columns are left out.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def work(batch: pa.RecordBatch, spans: list) -> pa.RecordBatch:
        listed = pa.array([[{"start": s, "kind": k, "end": e} for s, k, e in x] for x in spans], _B_ARROW)
        return pa.RecordBatch.from_arrays([batch.column(0).field("doc_id"), batch.column(1), listed], ["doc_id", "base", "spans"])

    return with_spans(materialise(scan(rows, "text", ["doc_id"]), "scanned"), rate, work, SPANS)


def joined(spans: str) -> F.Column:
    """Spans as kind:start:end, comma-joined."""
    names = F.array(*map(F.lit, KINDS))
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))))


def redact_documents(docs: DataFrame, mark: str = "<secret>", rate: float = 0.001, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """``docs`` with every span replaced by ``mark``; ``length_col`` then counts the new text.

    Texts are scanned once and written with their base spans and tokens; when the
    corpus-wide thresholds stand, the written rows are read once more and cut.  Rows
    without spans, null and empty texts stay as they are; repeated rows stay
    repeated; no rows give none; all columns stay, whatever their names.
    """
    names = docs.columns

    def work(batch: pa.RecordBatch, spans: list) -> pa.RecordBatch:
        columns = batch.column(0).flatten()
        at = names.index(text_col)
        texts = columns[at].to_pylist()
        touched = [k for k, found in enumerate(spans) if found]
        if touched:
            for k in touched:
                texts[k] = redact(texts[k], [(s, e) for s, _, e in spans[k]], mark)
            columns[at] = pa.array(texts, columns[at].type)
            if length_col in names:
                sizes = columns[names.index(length_col)].to_pylist()
                for k in touched:
                    sizes[k] = len(texts[k])
                columns[names.index(length_col)] = pa.array(sizes, columns[names.index(length_col)].type)
        return pa.RecordBatch.from_arrays(columns, names)

    return with_spans(materialise(scan(docs, text_col, names), "scanned"), rate, work, docs.schema)


def redact(text: str | None, spans: list[tuple[int, int]], mark: str) -> str | None:
    """The text with every union of overlapping spans replaced by ``mark``."""
    if not text or not spans:
        return text
    out, at = [], 0
    for start, end in sorted(spans):
        if start >= at:
            out += [text[at:start], mark]
        at = max(at, end)
    return "".join(out) + text[at:]
