import bisect
import random
import zlib
from collections import defaultdict

import numpy as np
import pytest

from focusmatch.llm import packing
from focusmatch.llm.q_packing import op1_best_fit_packing, pack_documents
from focusmatch.llm.q_token_files import tokenizer_file
from focusmatch.llm.tokens import RankEncoder, load


def best_fit_decreasing(sizes, length=1024):
    gaps, n = [], 0
    for s in sorted(sizes, reverse=True):
        k = bisect.bisect_left(gaps, s)
        if k == len(gaps):
            n += 1
            g = length
        else:
            g = gaps.pop(k)
        bisect.insort(gaps, g - s)
    return n


def check_layout(rows, length=1024):
    by = defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for parts in by.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= length
    return len(by)


@pytest.mark.parametrize("name", ["uniform", "tiny", "third", "one_size", "mixed", "one_row"])
def test_rounds_are_as_good_as_sequential(spark, monkeypatch, name):
    rnd = random.Random(3)
    n = 6000
    sizes = {
        "uniform": lambda: rnd.randint(1, 1024),
        "tiny": lambda: rnd.randint(1, 12),
        "third": lambda: rnd.choice([341, 342, 200, 30]),
        "one_size": lambda: 400,
        "one_row": lambda: 1024,
        "mixed": lambda: rnd.choice([rnd.randint(1, 20), rnd.randint(300, 900), 77]),
    }[name]
    sizes = [sizes() for _ in range(n)]
    monkeypatch.setattr(packing, "PER_TASK", 500)
    df = spark.createDataFrame(list(enumerate(sizes)), "uid long, length long")
    got = df.join(packing.pack(df), "uid").collect()
    assert sorted(r.uid for r in got) == list(range(n))
    used = check_layout(got)
    floor, best = -(-sum(sizes) // 1024), best_fit_decreasing(sizes)
    print(name, used, best, floor)
    assert used <= best * 1.01 + 3


def test_match_ranks():
    # partition 0 has two gaps of 600 and more, partition 1 five pieces of 200 at most
    assert packing.match_ranks({1: (5, 200)}, {0: (2, 600)}) == [(1, 0, 4, 0, 0, 3)]
    assert packing.match_ranks({0: (3, 10)}, {}) == []


def test_openings():
    assert packing.openings([(400, 6000)], 1024) == 3000  # two to a sequence
    assert packing.openings([(512, 4), (10, 3)], 1024) == 3
    assert packing.openings([], 1024) == 0


def test_query(spark, monkeypatch):
    sf = "/root/testdata/sf0.001"
    sweeps = []
    plain = packing._sweep
    monkeypatch.setattr(packing, "_sweep", lambda length: (sweeps.append(1), plain(length))[1])
    got = op1_best_fit_packing(spark, sf).collect()
    assert len(sweeps) >= 2  # small tables go through the rounds as well
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    tok, by = load(tokenizer_file("byte_bpe_50k.json")), defaultdict(list)
    for r in got:
        by[r.doc_id].append(r)
    assert by.keys() == docs.keys()
    sizes = []
    for d, text in docs.items():
        ids = np.asarray(tok.encode(text, add_special_tokens=False).ids + [2], "<u4")
        at = 0
        for k, r in enumerate(sorted(by[d], key=lambda r: r.piece)):
            assert (r.piece, r.start) == (k, at)
            assert r.length == 1024 or k == 0
            assert r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
            sizes.append(r.length)
        assert at == len(ids)
    assert check_layout(got) <= best_fit_decreasing(sizes) + 1


def test_nulls_repeats_and_empty_table(spark):
    rows = [(1, None, 0, 0), (None, "x", 0, 0), (2, "", 0, 0), (2, "", 0, 0), (3, "word " * 40_000, 0, 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, piece int, length int")
    got = pack_documents(docs).collect()
    check_layout(got)
    assert sum(r.length for r in got if r.doc_id != 3) == 5
    assert pack_documents(docs.limit(0)).collect() == []


def test_encoder_loads_the_library_for_odd_texts_alone():
    paths = tokenizer_file("byte_bpe_50k.json"), tokenizer_file("byte_bpe_50k.tiktoken")
    e, library = RankEncoder(*paths), load(paths[0])
    plain = ["It's 7 words,\nnot  8.", "déjà-vu ", "x" * 2000, " " * 499 + "a", "\t\r\n", "a " * 900 + "y" * 1999]
    odd = ["x" * 2001, "a " * 900 + "é" * 3000 + " b", " " * 501 + "a", "你好 a", "a\x1cb", "<|endoftext|>", "\n" * 600]
    for texts in (plain, odd):
        for text in texts:
            assert e.encode(text).tolist() == library.encode(text, add_special_tokens=False).ids
        assert (e._tokenizer is None) == (texts is plain)
