import sys
from pathlib import Path

import numpy as np
import pytest

sys.path.insert(0, str(Path(__file__).parent))
from oracle import same

from focusmatch.llm.q_topk import ORACLE, op4_exact_top_k
from focusmatch.llm.topk import best, products, quantised, top_k


def test_query_against_sql(spark):
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        assert same(op4_exact_top_k(spark, sf), ORACLE, sf) == 50


def test_small_blocks_and_ties(spark):
    rng = np.random.default_rng(0)
    v = rng.integers(-3, 4, (300, 5))
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, values array<long>").repartition(7)
    s = v @ v.T
    for sizes in ({"block": 16, "fan_in": 2, "group": 1, "shard": 2}, {"block": 7, "fan_in": 3, "group": 2, "shard": 1}, {}):
        got = top_k(df.where("vec_id % 10 = 0"), df, 5, **sizes).collect()
        assert len(got) == 150
        for q in range(0, 300, 10):
            want = sorted((-int(s[q, c]), c) for c in range(300) if c != q)[:5]
            assert [(-r.score, r.id) for r in sorted((g for g in got if g.query_id == q), key=lambda g: g.rank)] == want


def test_queries_that_share_an_id(spark):
    q = spark.createDataFrame([(1, [5, 0]), (1, [0, 5]), (1, [0, 5])], "vec_id long, values array<long>")
    c = spark.createDataFrame([(2, [1, 0]), (3, [0, 1]), (1, [9, 9]), (3, [0, 1])], "vec_id long, values array<long>")
    for n in (1, 2, 3):
        got = top_k(q.repartition(n), c, 2).orderBy("rank").collect()
        assert [(r.query_id, r.id, r.score) for r in got] == [(1, 3, 5), (1, 3, 5)]


def test_exactness_of_large_values():
    a = np.array([[2**40, 1], [2**31, 3]])
    with pytest.raises(OverflowError):  # beyond 64 bits
        products(a, a)
    assert products(a[1:], a[1:]).tolist() == [[2**62 + 9]]
    b = np.array([[2**40, 1], [-(2**22), 2**30]])  # the bound is too large, the products are not
    assert products(a[:1], b[1:]).tolist() == [[-(2**62) + 2**30]]
    low, high = -(1 << 63), (1 << 63) - 1
    assert best(np.array([1, 2, 3]), np.array([low, high, 0]), 3)[0].tolist() == [2, 3, 1]
    ids, scores = best(np.array([5, 3, 9]), np.array([1, 1, 1]), 2)
    assert ids.tolist() == [3, 5]


def test_nulls_and_empty(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 2.0], 1), (50, None, 1), (None, [1.0], 1), (1, [nan, 1.0], 1), (2, [inf], 1), (3, [None, 1.0], 1), (4, [0.5], 1), (5, [], 1), (4, [0.5], 1)]
    v = quantised(spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int"))
    got = top_k(v.where("vec_id % 50 = 0"), v, 5).orderBy("rank").collect()
    assert [(r.query_id, r.id, r.score) for r in got] == [(0, 4, 32768), (0, 4, 32768), (0, 5, 0)]
    assert top_k(v.limit(0), v, 5).collect() == []
    assert top_k(v.where("vec_id = 0"), v.limit(0), 5).collect() == []
