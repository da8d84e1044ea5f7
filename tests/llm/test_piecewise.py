import hashlib
import random
import time
import zlib

import numpy as np

from focusmatch.llm import piecewise as P
from focusmatch.llm.piecewise import edited_fingerprints, fingerprint, fingerprints, likeness, rolling
from focusmatch.llm.q_piecewise import op9_piecewise_fingerprints


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def plain_likeness(a, b):
    if a == b:
        return 1.0
    (sa, a1, a2), (sb, b1, b2) = a.split(":"), b.split(":")
    sa, sb = int(sa), int(sb)

    def of(x, y):
        n = max(1, min(5, min(len(x), len(y)) // 2))
        gx = {x[k : k + n] for k in range(max(1, len(x) - n + 1))}
        gy = {y[k : k + n] for k in range(max(1, len(y) - n + 1))}
        return 1 - edit_distance(x, y) / max(len(x), len(y)) if x and y and gx & gy else 0.0

    if sa == sb:
        return max(of(a1, b1), of(a2, b2))
    return of(a1, b2) if sa == 2 * sb else of(a2, b1) if sb == 2 * sa else 0.0


def plain_fingerprint(text):
    """The definition, byte by byte in plain integers."""
    hashes, place = [], 0
    for place in range(len(text)):
        h = 0
        for k in range(min(7, place + 1)):
            h += (text[place - k] + 1) * pow(0x9E3779B1, k + 1, 1 << 32)
        h &= 0xFFFFFFFF
        h ^= h >> 15
        h = h * 0x85EBCA6B & 0xFFFFFFFF
        hashes.append(h ^ h >> 13)

    def chunks(block):
        out, start, last = [], 0, None
        for i, h in enumerate(hashes):
            if h % block == block - 1:
                if (last is None or i - last >= max(1, block // 8)) and i + 1 < len(text):
                    out.append(text[start : i + 1])
                    start = i + 1
                last = i
        return out + [text[start:]] * bool(text)

    block = 1
    while block * 64 < len(text):
        block *= 2
    least = max(1, block // 4)
    while block > least and len(chunks(block)) - 1 < 32:
        block //= 2
    line = lambda b: "".join(P.ALPHABET[zlib.crc32(c) % 64] for c in chunks(b))
    return f"{block}:{line(block)}:{line(block * 2)}"


def test_fingerprint_against_its_definition(monkeypatch):
    rnd = random.Random(5)
    texts = [b"", b"a", b"aaaaaaaa", b"ab" * 700, "né".encode() * 900, b"a line that comes again\n" * 200, bytes(5000)]
    texts += [bytes(rnd.choices(b"abcdefgh ", k=n)) for n in (7, 40, 64, 65, 129, 700, 4096, 9000)]
    for piece in (P.PIECE, 100):  # hashes in pieces are those of the whole
        monkeypatch.setattr(P, "PIECE", piece)
        for text in texts:
            assert fingerprint(text) == plain_fingerprint(text), text[:40]


def test_long_repetitive_texts(spark):
    n = 5_000_000
    line = "the same line of a form, again and again 0123456789\n"
    rows = [(1, "0" * n), (2, ("a phrase " * (n // 9 + 1))[:n]), (3, (line * (n // len(line) + 1))[:n]), (4, "z" * 40_000), (5, "=" * n)]
    began = time.time()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = edited_fingerprints(docs)
    got = got.select("*", likeness(got.fingerprint, got.edited_fingerprint).alias("x"), likeness(got.fingerprint, got.next_fingerprint).alias("y")).collect()
    assert time.time() - began < 60
    most = P.LETTERS * P.APART * 2**P.HALVINGS + 1
    assert len(got) == 5 and all(len(part) <= most for r in got for part in r.fingerprint.split(":")[1:])
    assert all(0 <= r.x <= 1 and 0 <= r.y <= 1 for r in got)
    for c in range(32, 127):
        assert len(fingerprint(bytes([c]) * 100_000)) < 3 * most


def test_null_and_equal_ids_in_many_ranges(spark):
    rows = [(None, "the same text " * 20)] * 60 + [(7, f"text {k} " * 30) for k in range(60)] + [(k, f"other {k} " * 10) for k in range(100, 130)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = edited_fingerprints(docs).collect()
    assert len(got) == 150
    # the next texts are the same multiset as the texts: everyone follows someone
    assert sorted(r.fingerprint for r in got) == sorted(r.next_fingerprint for r in got)
    assert {r.doc_id: r.next_fingerprint for r in got}[100] in {fingerprint(t.encode()) for i, t in rows if i == 7}


def test_query_against_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    docs = sorted(((r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()), reverse=True)
    got = {r.doc_id: r for r in op9_piecewise_fingerprints(spark, sf).collect()}
    assert len(got) == len(docs)
    edited_mean, next_mean = [], []
    for k, (doc_id, text) in enumerate(docs):
        nxt = docs[(k + 1) % len(docs)][1]
        n = len(text) // 3
        edited = (text[: len(text) - n] + nxt[:n]).encode()
        r = got[doc_id]
        assert r.n_chars == len(text)
        assert r.edited_sha256 == hashlib.sha256(edited).hexdigest()
        assert (r.fingerprint, r.edited_fingerprint) == (fingerprint(text.encode()), fingerprint(edited))
        assert abs(r.near_edited - plain_likeness(r.fingerprint, r.edited_fingerprint)) < 1e-9
        assert abs(r.near_next - plain_likeness(r.fingerprint, fingerprint(nxt.encode()))) < 1e-9
        edited_mean.append(r.near_edited)
        next_mean.append(r.near_next if nxt != text else 0)
    print(np.percentile(edited_mean, [1, 5, 50]), np.percentile(next_mean, [50, 95, 99]))
    assert np.percentile(edited_mean, 2) > 0.4 and np.percentile(next_mean, 95) < 0.2


def test_rolling_sees_seven_bytes():
    rnd = random.Random(1)
    a = bytes(rnd.randrange(256) for _ in range(300))
    b = bytes(rnd.randrange(256) for _ in range(40)) + a[40:]
    assert (rolling(np.frombuffer(a, np.uint8))[46:] == rolling(np.frombuffer(b, np.uint8))[46:]).all()


def test_one_edit_keeps_most(spark):
    rnd = random.Random(2)
    text = " ".join("".join(rnd.choice("abcdefgh") for _ in range(6)) for _ in range(2000))
    other = text[:5000] + "inserted words" + text[5000:]
    df = spark.createDataFrame([(fingerprint(text.encode()), fingerprint(other.encode()))], "a string, b string")
    assert df.select(likeness(df.a, df.b)).first()[0] > 0.9


def test_nulls_ties_and_empty(spark):
    rows = [(3, "abc" * 10, 1), (3, "xyz" * 10, 1), (1, None, 1), (None, "né" * 3000, 1), (2, "", 1), (3, "abc" * 10, 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, guest int")
    got = edited_fingerprints(docs).collect()
    assert len(got) == 6 and all(r.next_fingerprint for r in got)
    assert sorted(r.n_chars for r in got) == [0, 0, 30, 30, 30, 6000]
    assert edited_fingerprints(docs.limit(0)).collect() == []
    assert len(edited_fingerprints(docs.where("doc_id = 1")).collect()) == 1
    assert {r.fingerprint for r in fingerprints(docs.where("doc_id < 3")).collect()} == {"1::"}
    assert {r.fingerprint for r in edited_fingerprints(docs.where("doc_id = 1").select("doc_id", "text", docs.guest.alias("part"))).collect()} == {"1::"}
