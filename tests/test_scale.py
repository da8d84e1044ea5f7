"""Ways that larger tables take, against those of small ones and the SQL."""

import random

import pyarrow as pa

from focusmatch import queries as Q
from focusmatch.operators import flooding as P, graph as G, influence as I, matchers as M, numbered as N, pairs as S, rows as R
from focusmatch.operators.selection import select_matches
from focusmatch.operators.walk import walk
from focusmatch.runtime import materialise
from tests.compare import same

SF = "/root/testdata/sf0.001"
SMALL = [(t, f"a{i}", f"a{(i * k + 1) % 7}", r) for t in ("x", "y") for i in range(6) for k, r in ((2, "n"), (3, "p"))]
BIG = [(f"b{i}", f"b{(i * k + 3) % 23}", r) for i in range(20) for k, r in ((2, "n"), (5, "p"), (7, "q"))]
BASE = [(t, f"a{i}", f"b{(i * 5 + k) % 25}", 0.5 + k / 10) for t in ("x", "y", "z") for i in range(7) for k in range(3)]


def test_influence_is_added_up_without_a_table_of_pairs(spark, monkeypatch):
    rnd = random.Random(3)
    ends = [(f"n{rnd.randint(0, 60)}", f"n{int(rnd.paretovariate(0.5)) % 60}") for _ in range(90)]
    edges = materialise(G.undirected(spark.createDataFrame(ends, "src string, dst string")), "und")
    scores = spark.createDataFrame([(t, f"n{k}", rnd.randint(1, 99) / 100) for t in "xyz" for k in range(64) if rnd.random() < 0.5], "task string, concept_id string, s double")
    sources = scores.where("s > 0.2")
    want = {}
    for r in (1, 2, 3):
        near = G.neighbourhood(edges, r, sources.select("task", sources.concept_id.alias("a")), scores.select("task", scores.concept_id.alias("b")), ("task",))
        want[r] = {tuple(x) for x in I.total_influence(I.influences(scores, near)).collect()}
    pairs = spark.createDataFrame([("t", f"n{k}", "x", 0.9) for k in range(60)], "task string, big_id string, small_id string, s double")
    small = M.Small(spark.createDataFrame([("t", "x", "l", "en")], "task string, small_id string, label string, lang string"), spark.createDataFrame([], "task string, src string, dst string, rel string"))
    big = M.Ontology(spark.createDataFrame([("n0", "l")], "concept_id string, label string"), spark.createDataFrame([(*e, "r") for e in ends], "src string, dst string, rel string"), "big")

    def never(*_):
        raise AssertionError("a table of pairs")

    monkeypatch.setattr(G, "neighbourhood", never)
    monkeypatch.setattr(I, "neighbourhood", never)
    assert M.find_focus(small, big, M.Settings(tau=None), pairs).relevance.where("phi > 0").count() > 30
    for r in want:
        assert {tuple(x) for x in I.total_within(sources, scores, edges, r).collect()} == want[r] and len(want[r]) > 30


def test_labels_of_one_beginning_are_found_along_a_tree(spark):
    of = lambda k: f"Supplier#{k:09d}"
    small = spark.createDataFrame([("t", f"s{k}", of(k) if k % 4 else of(k).replace("#0", "#", 1)) for k in range(150)], "task string, small_id string, label string")
    big = spark.createDataFrame([(f"b{k}", of(k * 7)) for k in range(200)] + [(f"c{k}", f"Customer#{k:09d}") for k in range(50)] + [("e", ""), ("n", None)], "big_id string, label string")
    found = [{(r.big_label, r.small_label): r.s for r in S.label_pairs(big, small, 0.8, strategy=way).collect()} for way in ("auto", "parts", "nested")]
    assert found[0] == found[1] == found[2] and len(found[0]) > 20_000
    assert "ops" in S.label_pairs(big, small, 0.8).columns  # each pair was met once
    rows = S.pair_similarity(big, small, 0.8)
    assert rows.count() == rows.distinct().count() == len(found[0])
    met = {tuple(x.values()) for b in walk([pa.record_batch({"big_label": ["", "ab", "abcd"]})], ["", "ab", "abd"], 0.5) for x in b.to_pylist()}
    assert met == {("", "", 0), ("ab", "ab", 0), ("ab", "abd", 1), ("abcd", "abd", 1), ("abcd", "ab", 2)}


def test_rows_of_scores_send_what_pairs_send(spark, monkeypatch):
    small, base = spark.createDataFrame(SMALL, "task string, src string, dst string, rel string"), spark.createDataFrame(BASE, "task string, small_id string, big_id string, s double")
    shared = spark.createDataFrame(BIG, "src string, dst string, rel string")
    own = shared.crossJoin(spark.createDataFrame([("x",), ("y",)], "task string")).where("not (task = 'y' and src = 'b3')")

    def run(big, **how):
        found = P.flood(small, big, base, 3, layout="factored", **how)
        best = select_matches(P.flood(small, big, base, 3, layout="factored", best=True, **how), "best")
        return {(r.task, r.small_id, r.big_id): round(r.s, 9) for r in found.collect()}, sorted(map(tuple, best.select("task", "small_id", "big_id", "score").collect()))

    ways = [(big, how) for big in (shared, own) for how in ({}, {"normalise": "none"})]
    by_rows = [run(big, **how) for big, how in ways]
    few = P.flood(small, shared, base, 3, layout="factored", best=True).count()
    assert few < len(by_rows[0][0]) / 4  # what cannot be a best is not given out
    monkeypatch.setattr(P, "flood_rows", lambda *_: None)
    assert [run(big, **how) for big, how in ways] == by_rows and len(by_rows[0][0]) > 100


def test_rows_of_several_blocks(monkeypatch):
    import numpy as np

    monkeypatch.setattr(R, "BLOCK", 7)
    graph = N.beside(np.array([1, 1, 9, 20]), np.array([2, 30, 9, 1]), 40)
    back = N.beside(np.array([2, 30, 9, 1]), np.array([1, 1, 9, 20]), 40)
    held = [graph], [back], {("t", "u"): [(0, "v")]}, {("t", "v"): [(0, "u")]}, {}, (0, 40)
    rows = pa.record_batch({"task": ["t"] * 4, "small_id": ["u", "u", "u", "v"], "no": pa.array([1, 9, 20, 30], pa.int32()), "s": [0.5, 1.0, 0.25, 0.8]})
    sent = pa.Table.from_batches(R._sent(R._packed([rows]), held, {})).sort_by("small_id").to_batches()
    got = {(r["small_id"], int(no)): s for b in R._plain(R._added(sent, held, None), {}) for r, no, s in ((x, x["no"], x["s"]) for x in b.to_pylist())}
    assert got == {("u", 1): 0.5 + 0.8 / 2, ("u", 9): 1.0, ("u", 20): 0.25, ("v", 2): 0.25, ("v", 30): 0.8 + 0.25, ("v", 9): 1.0, ("v", 1): 0.25}


def test_warehouse_match_by_the_ways_of_large_tables(spark, monkeypatch):
    monkeypatch.setattr(S, "CROWDED", 1)
    monkeypatch.setattr(P, "BY_ROWS", 0)
    Q.forget()
    assert same(Q.QUERIES["match_focused_flood_wh"](spark, SF), Q.ORACLES["match_focused_flood_wh"], SF) > 0


def test_full_propagation_gives_out_few_scores(spark, monkeypatch):
    base = spark.createDataFrame(BASE, "task string, small_id string, big_id string, s double")
    small = M.Small(None, spark.createDataFrame(SMALL, "task string, src string, dst string, rel string"))
    big = M.Ontology(None, spark.createDataFrame(BIG, "src string, dst string, rel string"), "big")
    monkeypatch.setattr(M, "starting_pairs", lambda *_: base)
    plain = P.flood(small.relations, big.relations, base, 3, layout="factored")
    seen, select = [], M.select_matches
    monkeypatch.setattr(M, "select_matches", lambda scores, *how: (seen.append(scores), select(scores, *how))[1])
    got = M.full_flood_match(small, big)
    assert sorted(map(tuple, got.select("task", "small_id", "big_id", "score").collect())) == sorted(map(tuple, select(plain, "best").select("task", "small_id", "big_id", "score").collect()))
    assert seen[0].count() < plain.count() / 4
