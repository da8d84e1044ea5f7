import math
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent))
from oracle import same

from focusmatch.llm import mixing as M
from focusmatch.llm.q_mixing import ORACLE, op5_source_mixing


def test_query_against_sql(spark):
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        assert same(op5_source_mixing(spark, sf), ORACLE, sf) > 0


def shares_of(spark, tokens):
    rows = [(f"s{k}", i, n) for k, n in enumerate(tokens) for i in range(1)]
    docs = spark.createDataFrame(rows, "source string, doc_id long, n_tokens long")
    return M.source_shares(docs)


def test_exponent_meets_entropy_and_repeats(spark):
    tokens = [1_000_000, 50_000, 20_000, 5_000, 0]
    shares = shares_of(spark, tokens)
    p = [n / sum(tokens) for n in tokens if n]

    def entropy(t):
        w = [x**t for x in p]
        return -sum(x / sum(w) * math.log(x / sum(w)) for x in w)

    t = M.find_exponent(shares, entropy=0.8)
    assert entropy(t) == pytest.approx(0.8 * math.log(4), abs=1e-8)
    t = M.find_exponent(shares, repeats=3.0)
    w = [x**t for x in p]
    assert max(x / sum(w) / y for x, y in zip(w, p)) == pytest.approx(3.0, abs=1e-6)
    assert M.find_exponent(shares, repeats=1000.0) == pytest.approx(0, abs=1e-9)
    assert M.find_exponent(shares, entropy=0.01) == pytest.approx(1, abs=1e-9)
    assert M.find_exponent(shares) == 1.0


def test_quotas_are_met(spark, monkeypatch):
    monkeypatch.setattr(M, "BLOCK_DOCS", 20)
    rows = [(i, "big" if i % 3 else ("small" if i % 2 else None), 1 + i % 50) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, n_tokens long")
    got = M.draw(docs, M.mixing_plan(docs, entropy=1.0, repeats=4.0)).collect()
    assert len(got) == 3000
    drawn, total = {}, sum(r[2] for r in rows)
    for r in got:
        drawn[r.source] = drawn.get(r.source, 0) + r.copies * r.n_tokens
        assert 0 <= r.copies <= 4
    for n in drawn.values():
        assert total / 3 - 60 < n <= total / 3 + 1


def test_cover_leaves_no_document_out(spark):
    rows = [(i, "big" if i % 5 else "small", 1 + i % 50) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, n_tokens long")
    got = M.draw(docs, M.mixing_plan(docs, repeats=1.5, budget=None)).collect()
    assert min(r.copies for r in got) == 1
    small = [r for r in got if r.source == "small"]
    assert sum(r.copies * r.n_tokens for r in small) / sum(r.n_tokens for r in small) == pytest.approx(1.5, abs=0.02)


def test_nulls_and_empty(spark):
    docs = spark.createDataFrame([(1, None, 0, "a"), (None, "x", 5, "a"), (None, "x", 5, "a"), (2, "", 3, "b")], "doc_id long, source string, n_tokens long, block string")
    assert len(M.draw(docs, M.mixing_plan(docs, entropy=0.9)).collect()) == 4
    none = docs.limit(0)
    assert M.draw(none, M.mixing_plan(none, entropy=0.9, repeats=2.0)).collect() == []
    texts = spark.createDataFrame([(None,), ("",), (" a  b\n",), ("x",)], "t string")
    assert [r[0] for r in texts.select(M.word_count(texts.t)).collect()] == [0, 0, 2, 1]


def test_many_sources_give_the_same_draw(spark, monkeypatch):
    rows = [(i, f"s{i % 7}" if i % 3 else None, i % 11) for i in range(500)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, n_tokens long")
    plan = M.mixing_plan(docs, entropy=0.9, repeats=4.0)
    one = sorted(map(tuple, M.draw(docs, plan).collect()), key=repr)
    monkeypatch.setattr(M, "FEW_SOURCES", 2)
    assert sorted(map(tuple, M.draw(docs, M.mixing_plan(docs, entropy=0.9, repeats=4.0)).collect()), key=repr) == one and len(one) == 500
