"""Worked example, brute force, properties and edge cases of the methods."""

import math
import random
from collections import defaultdict
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from focusmatch import toy
from focusmatch.functions import similarity as S
from focusmatch.model import Ontology
from focusmatch.operators import candidates as C, flooding as P, focus as X, graph as G, influence as I, matchers as M, measures as Q, pairs as L, tree as T
from focusmatch.operators.selection import select_matches
from focusmatch.plans.components import connected_components


def one(df):
    return df.first()[0]


# --- worked example


def test_scores_and_candidates_of_the_example(spark):
    raw = {r.concept_id: r.s for r in C.scores_against(toy.given_pairs(spark), False).collect()}
    want = {"Car": 1, "Manufacturer": 1.31, "Description": 0.45, "Model": 1.68, "Name": 0.96, "Information": 1}
    assert raw == pytest.approx(want, abs=1e-9)
    kept = {r.concept_id for r in C.select_candidates(C.scores_against(toy.given_pairs(spark), False), 0.4).collect()}
    assert kept == set(want)
    scaled = {r.concept_id: r.s for r in C.scores_against(toy.given_pairs(spark)).collect()}
    assert scaled["Model"] == 1 and scaled["Description"] == pytest.approx(0.45 / 1.68, abs=1e-9)


@pytest.mark.parametrize("one_label", [True, False])
@pytest.mark.parametrize("initial", ["over", "all"])
def test_relevance_focus_and_matches_of_the_example(spark, one_label, initial):
    small, big = toy.ontologies(spark, one_label)
    steps = M.find_focus(small, big, toy.SETTINGS, toy.given_pairs(spark))
    r = {x.concept_id: x.r for x in steps.relevance.collect()}
    assert r == pytest.approx({"Car": 1, "Manufacturer": 0.4212, "Description": 0.1503, "Model": 0.5312, "Name": 0.0139, "Information": 0.0139}, abs=1e-4)
    focus = {x.concept_id for x in steps.focus.collect()}
    assert focus == {"Car", "Manufacturer", "Description", "Model"}
    assert steps.focus_relations.count() == 3
    assert steps.extra["stats"].where("piece_id = 'Car'").first().degree == 0.75
    found = {x.small_id: x.big_id for x in M.focused_match(small, big, toy.SETTINGS, steps=steps).collect()} if initial == "over" else None
    want = {"Automobile": "Car", "Manufacturer": "Manufacturer", "Information": "Description", "Model": "Model"}
    if one_label:
        assert found in (None, want)
    lexical = {x.small_id: x.big_id for x in select_matches(toy.given_pairs(spark)).collect()}
    assert lexical["Information"] == "Information"


def test_small_figures_of_the_example(spark):
    df = spark.createDataFrame([("site", "cite"), ("", ""), ("a", "")], "a string, b string")
    d = [r[0] for r in df.select(S.edit_distance(df.a, df.b)).collect()]
    assert d == [0.25, 0, 1]
    assert [r[0] for r in df.select(S.edit_similarity(df.a, df.b)).collect()] == [0.8, 1, 0.5]
    assert 2 * math.log(0.00176) / (math.log(0.0000189) + math.log(0.0000216)) == pytest.approx(0.59, abs=5e-3)
    rows = spark.createDataFrame([(0.5, 0.5), (1.0, 0.2), (0.5, None)], "e double, t double")
    assert [r[0] for r in rows.select(S.blend(F.col("e"), F.col("t"))).collect()] == [0.5, 1.0, 0.5]
    assert S.radius_for(1.3e-4) == 2 and S.radius_for(1.2e-4) == 3


def test_means_of_the_published_tables():
    step2 = [1.36, 1.07, 4.96, 2.19, 7.77, 3.02, 24.55, 15.70]
    total = [321, 278, 628, 357, 767, 549, 1285, 1129]
    assert np.mean(step2) == pytest.approx(7.58, abs=0.01) and np.mean(total) == pytest.approx(664.3, abs=0.05)
    assert np.mean(np.array(step2) / total) == pytest.approx(0.0088, abs=5e-5)
    assert np.mean(step2) / np.mean(total) == pytest.approx(0.0114, abs=5e-5)


# --- label pairs


def test_parts_find_what_nested_finds(spark):
    rnd = random.Random(1)
    word = lambda: "".join(rnd.choice("abcé日") for _ in range(rnd.randint(0, 14)))
    big = spark.createDataFrame([(f"b{i}", word()) for i in range(250)] + [("n", None)], "big_id string, label string")
    small = spark.createDataFrame([("t", f"s{i}", word()) for i in range(60)], "task string, small_id string, label string")
    for alpha, scorer in ((0.8, "edit"), (0.65, "edit"), (0.6, "complement"), (0.9, "edit")):
        a, b = ({tuple(r) for r in L.pair_similarity(big, small, alpha, scorer, strategy=s).collect()} for s in ("parts", "nested"))
        assert a == b and a
    plain = {(r.big_id, r.small_id) for r in L.pair_similarity(big, small, 0.65).collect()}
    every = big.crossJoin(small.withColumnRenamed("label", "y")).where(S.edit_similarity(F.col("label"), F.col("y")) > 0.65)
    assert plain == {(r.big_id, r.small_id) for r in every.collect()}
    L_limit, L.BROADCAST_LABELS = L.BROADCAST_LABELS, 5
    try:
        assert {(r.big_id, r.small_id) for r in L.pair_similarity(big, small, 0.65).collect()} == plain
        every = L.pair_similarity(big, small, 0.55, strategy="nested").collect()  # tile after tile
    finally:
        L.BROADCAST_LABELS = L_limit
    assert sorted(every) == sorted(L.pair_similarity(big, small, 0.55, strategy="nested").collect())


def test_low_threshold_languages_and_other_scorers(spark):
    big = spark.createDataFrame([("1", "red bolt", "en"), ("2", "rot", "de"), ("1", "bolt", "en")], "big_id string, label string, lang string")
    small = spark.createDataFrame([("t", "a", "bolt", "en"), ("t", "b", "rot", "en")], "task string, small_id string, label string, lang string")
    got = {(r.big_id, r.small_id): r.s for r in L.pair_similarity(big, small, 0.0).collect()}
    assert len(got) == 4 and got["1", "a"] == 1 and got["2", "b"] == 1
    same = {(r.big_id, r.small_id) for r in L.pair_similarity(big, small, 0.9, lang_policy="same").collect()}
    assert same == {("1", "a")}
    for scorer in ("qgram", "token", "soundex"):
        assert ("1", "a") in {(r.big_id, r.small_id) for r in L.pair_similarity(big, small, 0.3, scorer).collect()}
    fold = {r.concept_id: r.s for r in C.fold_scores(big.where("label <> 'red bolt'").select("big_id", "label"), small, 0.8).collect()}
    assert fold == {"1": 1.0, "2": 1.0}
    v = spark.createDataFrame([([1.0, 0.0], [1.0, 1.0]), ([0.0], [0.0])], "a array<double>, b array<double>")
    assert [r[0] for r in v.select(S.vector_similarity(v.a, v.b)).collect()] == pytest.approx([2**-0.5, 0])


# --- graph


def random_graph(seed, n=40, m=45):
    rnd = random.Random(seed)
    return [(f"v{rnd.randrange(n):02}", f"v{rnd.randrange(n):02}", rnd.choice("xy")) for _ in range(m)]


def distances(edges, start):
    near = defaultdict(set)
    for a, b, _ in edges:
        if a != b:
            near[a].add(b)
            near[b].add(a)
    seen, todo = {start: 0}, [start]
    for v in todo:
        for w in near[v]:
            if w not in seen:
                seen[w] = seen[v] + 1
                todo.append(w)
    return seen


def test_neighbourhood_distance_and_pieces(spark):
    edges = random_graph(3)
    rel = spark.createDataFrame(edges, "src string, dst string, rel string")
    und = G.undirected(rel).cache()
    nodes = sorted({v for a, b, _ in edges for v in (a, b)})
    dist = {v: distances(edges, v) for v in nodes}
    got = {(r.a, r.b): r.dist for r in G.neighbourhood(und, 3).collect()}
    assert got == {(a, b): d for a in nodes for b, d in dist[a].items() if 0 < d <= 3}
    some = spark.createDataFrame([("t", v) for v in nodes[::3]], "task string, a string")
    to = spark.createDataFrame([("t", v) for v in nodes[::2]], "task string, b string")
    got = {(r.a, r.b): r.dist for r in G.neighbourhood(und, 2, some, to, ("task",)).collect()}
    assert got == {(a, b): d for a in nodes[::3] for b, d in dist[a].items() if 0 < d <= 2 and b in nodes[::2]}
    assert G.distance(und, nodes[0], nodes[0]) == 0 and G.distance(und, nodes[0], "nowhere", 30) is None
    far = max(dist[nodes[0]], key=dist[nodes[0]].get)
    assert G.distance(und, nodes[0], far) == dist[nodes[0]][far]
    concepts = spark.createDataFrame([(v,) for v in [*nodes, "alone"]], "concept_id string")
    pieces = {r.concept_id: r.piece_id for r in G.connected_pieces(concepts, rel).collect()}
    assert pieces == {v: min(dist[v]) for v in nodes} | {"alone": "alone"}


def test_components_of_a_long_chain_and_a_hub(spark):
    chain = [(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 400)] + [(5000, 5000), (None, 7)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(301)} | {1000 + i: 1000 for i in range(400)} | {5000: 5000}


def test_super_and_sub_concepts(spark):
    rel = spark.createDataFrame([(f"n{i}", f"n{i + 1}", "narrows", "taxonomic") for i in range(6)] + [("n3", "x", "r", "associative")], "src string, dst string, rel string, family string")
    seeds = spark.createDataFrame([("t", "n3")], "task string, concept_id string")
    at = lambda depth: {r.concept_id for r in G.with_super_and_sub(rel, seeds, depth, ("task",)).collect()}
    assert at(0) == {"n3"} and at(1) == {"n2", "n3", "n4"} and at(None) == {f"n{i}" for i in range(7)}


def test_tree_similarity(spark):
    tree = spark.createDataFrame([("r", None), ("a", "r"), ("b", "r"), ("c", "a"), ("d", "a")], "node string, parent string")
    pairs = spark.createDataFrame([("c", "d"), ("c", "b"), ("c", "c"), ("c", "zzz")], "x string, y string")
    got = {(r.x, r.y): r.tree_sim for r in T.tree_similarity(pairs, tree).collect()}
    assert got["c", "d"] == pytest.approx(2 * math.log(3 / 5) / (2 * math.log(1 / 5)))
    assert got["c", "b"] == 0 and got["c", "c"] == 1 and got["c", "zzz"] is None


# --- propagation


def dense_flood(small, big, start, rounds, restart="none", damping=0.1):
    edges = {((a, x), (b, y), r) for a, b, r in small for x, y, s in big if r == s}
    out = defaultdict(int)
    for p, _, _ in edges:
        out[p] += 1
    s = dict(start)
    for _ in range(rounds):
        source = {k: s.get(k, 0) + start.get(k, 0) for k in {*s, *start}} if restart == "mixed" else s
        new = defaultdict(float, {} if restart == "damped" else source)
        for p, q, _ in edges:
            new[q] += source.get(p, 0) / out[p]
            new[p] += source.get(q, 0) / out[p]
        if restart == "base":
            for k, v in start.items():
                new[k] += v
        top = max(new.values())
        s = {k: v / top for k, v in new.items() if v}
        if restart == "damped":
            s = {k: start.get(k, 0) + damping * s.get(k, 0) for k in {*start, *s}}
    return s


@pytest.mark.parametrize("restart", ["none", "base", "mixed", "damped"])
def test_flood_stored_factored_and_dense(spark, restart):
    small, big = sorted(set(random_graph(5, 6, 10))), sorted(set(random_graph(6, 12, 25)))
    rnd = random.Random(7)
    start = {(f"v{i:02}", f"v{j:02}"): rnd.random() for i in range(6) for j in range(12) if rnd.random() < 0.4}
    sr = spark.createDataFrame([("t", *e) for e in small], "task string, src string, dst string, rel string")
    br = spark.createDataFrame([("t", *e) for e in big], "task string, src string, dst string, rel string")
    init = spark.createDataFrame([("t", a, b, s) for (a, b), s in start.items()], "task string, small_id string, big_id string, s double")
    want = dense_flood(small, big, start, 3, restart)
    for layout, right in (("stored", br), ("factored", br), ("factored", br.drop("task"))):
        got = {(r.small_id, r.big_id): r.s for r in P.flood(sr, right, init, 3, restart=restart, layout=layout).collect()}
        assert got == pytest.approx(want, abs=1e-12)
    once = {(r.small_id, r.big_id): r.s for r in P.flood_once(sr, br, init).collect()}
    assert once == pytest.approx(dense_flood(small, big, start, 1), abs=1e-12)
    grown = {(r.small_id, r.big_id): r.s for r in P.flood(sr, br, init, 2, normalise="none").collect()}
    assert all(grown[k] >= v - 1e-12 for k, v in start.items())
    if restart == "damped":  # the stop threshold holds in every branch
        few = P.flood(sr, br, init, 50, eps=10.0, restart=restart).collect()
        assert {(r.small_id, r.big_id): r.s for r in few} == pytest.approx(dense_flood(small, big, start, 1, restart), abs=1e-12)
    assert P.flood(sr, br, init, 50, eps=10.0).count() == P.flood(sr, br, init, 1).count()


def test_flood_until_it_settles_and_with_a_budget(spark):
    small, big = sorted(set(random_graph(5, 6, 10))), sorted(set(random_graph(6, 12, 25)))
    rnd = random.Random(8)
    start = {(f"v{i:02}", f"v{j:02}"): rnd.random() for i in range(6) for j in range(12)}
    sr = spark.createDataFrame([("t", *e) for e in small], "task string, src string, dst string, rel string")
    br = spark.createDataFrame([("t", *e) for e in big], "task string, src string, dst string, rel string")
    init = spark.createDataFrame([("t", a, b, s) for (a, b), s in start.items()], "task string, small_id string, big_id string, s double")
    k, old = 0, start
    while True:
        k += 1
        new = dense_flood(small, big, start, k)
        if max(abs(new.get(p, 0) - old.get(p, 0)) for p in {*new, *old}) <= 0.01:
            break
        old = new
    assert 2 < k < 60
    got = {(r.small_id, r.big_id): r.s for r in P.flood(sr, br, init, 200, eps=0.01).collect()}
    assert got == pytest.approx(new, abs=1e-9)
    best = dict(sorted(start.items(), key=lambda x: (-x[1], x[0]))[:10])
    edges = {((a, x), (b, y)) for a, b, r in small for x, y, s in big if r == s}
    out = defaultdict(int)
    for a, b, r in small:
        for x, y, s in big:
            out[a, x] += r == s
    want = defaultdict(float, start)
    for a, b, r in small:
        for x, y, s in big:
            if r == s:
                want[b, y] += best.get((a, x), 0) / out[a, x]
                want[a, x] += best.get((b, y), 0) / out[a, x]
    top = max(want.values())
    for layout in ("stored", "factored"):
        got = {(r.small_id, r.big_id): r.s for r in P.flood_once(sr, br, init, 10, layout=layout).collect()}
        assert got == pytest.approx({k: v / top for k, v in want.items()}, abs=1e-9)
    assert edges


def test_scorers_of_matchers(spark):
    small, big = toy.ontologies(spark)
    given = toy.given_pairs(spark, 0.0)
    pairs = M.lexical_pairs(small, big, replace(toy.SETTINGS, scorer="given"), given=given)
    assert sorted(pairs.collect()) == sorted(toy.given_pairs(spark).select(pairs.columns).collect())
    tree = spark.createDataFrame(
        [("r", None, None), ("vehicle", "r", "Vehicle"), ("car", "vehicle", "Car"), ("auto", "vehicle", "Automobile"), ("thing", "r", "Thing"), ("m", "thing", "Model"), ("c", "thing", "City")], "node string, parent string, word string"
    )
    by_tree = {(r.small_id, r.big_id): r.s for r in M.lexical_pairs(small, big, replace(toy.SETTINGS, scorer="tree", alpha=0.1), tree).collect()}
    assert by_tree["Model", "Model"] == 1 and by_tree["Automobile", "Car"] == pytest.approx(math.log(3 / 7) / math.log(1 / 7)) and ("Information", "Information") not in by_tree
    blended = {(r.small_id, r.big_id): r.s for r in M.lexical_pairs(small, big, replace(toy.SETTINGS, scorer="blend", alpha=0.4), tree).collect()}
    edit = 1 / (1 + 0.9)
    assert blended["Information", "Information"] == 1
    assert blended["Automobile", "Car"] == pytest.approx((by_tree["Automobile", "Car"] + edit) / 2, abs=0.03)
    auto = M.find_focus(small, big, replace(toy.SETTINGS, radius="auto"), toy.given_pairs(spark))
    assert sorted(auto.relevance.collect()) == sorted(M.find_focus(small, big, toy.SETTINGS, toy.given_pairs(spark)).relevance.collect())
    one = M.one_pass_match(small, big, replace(toy.SETTINGS, initial="all", alpha=0.8))
    assert one.count() == 4  # every small concept has a score
    assert M.focused_match(small, big, replace(M.PUBLISHED, alpha=0.3, beta=0.4, gamma=0.05, normalise=False), steps=M.find_focus(small, big, toy.SETTINGS, toy.given_pairs(spark))).count() == 4


def test_greedy_choice_of_a_long_chain(spark, monkeypatch):
    from focusmatch.operators import selection as X

    rows = [("t", f"s{k:03}", f"b{j:03}", 1 - (k + j) / 1000) for k in range(40) for j in (k, k + 1)]
    s = spark.createDataFrame(rows, "task string, small_id string, big_id string, s double")
    whole = sorted(map(tuple, select_matches(s, "one_to_one").collect()))
    monkeypatch.setattr(X, "AT_ONCE", 70)
    assert sorted(map(tuple, select_matches(s, "one_to_one").collect())) == whole and len(whole) == 40


def test_flood_by_component(spark):
    edges = [("t", "a", "b", "r"), ("t", "c", "d", "r")]
    rel = spark.createDataFrame(edges, "task string, src string, dst string, rel string")
    init = spark.createDataFrame([("t", "a", "a", 1.0), ("t", "b", "b", 0.5), ("t", "c", "c", 0.2), ("t", "d", "d", 0.1)], "task string, small_id string, big_id string, s double")
    pieces = spark.createDataFrame([("t", "a", "1"), ("t", "b", "1"), ("t", "c", "2"), ("t", "d", "2")], "task string, concept_id string, piece_id string")
    got = P.flood(rel, rel, init, 4, normalise="component_max", pieces=pieces).collect()
    assert max(r.s for r in got if r.big_id in "ab") == 1 and max(r.s for r in got if r.big_id in "cd") == 1


# --- selection and measures


def test_selection(spark):
    s = spark.createDataFrame([("t", "a", "x", 0.9), ("t", "a", "y", 0.89), ("t", "b", "x", 0.95), ("t", "b", "y", 0.2), ("t", "c", "z", 0.1)], "task string, small_id string, big_id string, s double")
    at = lambda how, **k: {(r.small_id, r.big_id) for r in select_matches(s, how, **k).collect()}
    assert at("best") == {("a", "x"), ("b", "x"), ("c", "z")}
    assert at("best_threshold", threshold=0.5) == {("a", "x"), ("b", "x")}
    assert at("threshold", threshold=0.9) == {("b", "x")}
    assert at("delta", delta=0.01) == {("a", "x"), ("a", "y"), ("b", "x"), ("c", "z")}
    assert at("mutual") == {("b", "x"), ("c", "z")}
    assert at("one_to_one") == at("stable") == {("b", "x"), ("a", "y"), ("c", "z")}
    assert len(at("top", k=2)) == 5


def test_measures(spark):
    pairs = "task string, small_id string, big_id string"
    gold = spark.createDataFrame([("t", "a", "x"), ("t", "b", "y"), ("u", "c", "z")], pairs)
    found = spark.createDataFrame([("t", "a", "x"), ("t", "b", "x"), ("t", "other", "q")], pairs)
    rows = {r.task: r for r in Q.accuracy(found, gold).collect()}
    assert (rows["t"].precision, rows["t"].recall, rows["t"].f1) == (0.5, 0.5, 0.5)
    assert (rows["u"].precision, rows["u"].recall, rows["u"].f1) == (0, 0, 0)
    assert {r.task: r.precision for r in Q.accuracy(found, gold, "all").collect()}["t"] == pytest.approx(1 / 3)
    total = Q.overall(Q.accuracy(found, gold)).first()
    assert (total.precision, total.recall) == pytest.approx((1 / 3, 1 / 3))
    share = Q.step_share(spark.createDataFrame([(1.0, 10.0), (1.0, 100.0)], "step2 double, total double")).first()
    assert (share.mean_of_ratios, share.ratio_of_means) == pytest.approx((0.055, 2 / 110))


# --- properties and edges


def test_thresholds_at_equality(spark):
    s = spark.createDataFrame([("t", "a", 0.4), ("t", "b", 0.5)], "task string, concept_id string, s double")
    assert {r.concept_id for r in C.select_candidates(s, 0.4).collect()} == {"b"}
    r = spark.createDataFrame([("t", "a", 0.05), ("t", "b", 0.04)], "task string, concept_id string, r double")
    assert {x.concept_id for x in I.retain_relevant(r, 0.05).collect()} == {"a"}
    stats = spark.createDataFrame([("t", "p", 1.25), ("t", "q", 1.3)], "task string, piece_id string, degree double")
    small = spark.createDataFrame([("t", 0.5)], "task string, d_small double")
    assert {x.piece_id for x in X.degree_gate(stats, small, 0.75).collect()} == {"p"}
    assert X.degree_gate(stats, small, None).count() == 2


def test_isolated_empty_and_far(spark):
    small, big = toy.ontologies(spark)
    nothing = toy.given_pairs(spark).limit(0)
    steps = M.find_focus(small, big, toy.SETTINGS, nothing)
    assert steps.focus.count() == 0 and M.focused_match(small, big, toy.SETTINGS, steps=steps).count() == 0
    lone = Ontology.from_rows(spark, [("Car", "Car")], [], "lone")
    steps = M.find_focus(small, lone, toy.SETTINGS, toy.given_pairs(spark).where("big_id = 'Car'"))
    assert steps.relevance.first().r == 0 and steps.retained.count() == 0
    none = M.Small(small.concepts.limit(0), small.relations.limit(0))
    for name in ("lexical", "one_pass", "focused_flood", "full_flood"):
        assert M.MATCHERS[name](none, big).count() == 0
    empty = Ontology.from_rows(spark, [("x", "x")], [("x", "x", "r")])
    assert M.MATCHERS["focused_flood"](small, Ontology(empty.concepts.limit(0), empty.relations.limit(0))).count() == 0


def test_focus_moves_with_each_threshold(spark):
    small, big = toy.ontologies(spark)
    at = lambda **k: {r.concept_id for r in M.find_focus(small, big, replace(toy.SETTINGS, **k), toy.given_pairs(spark)).focus.collect()}
    assert at(gamma=0.0) >= at() >= at(gamma=0.3)
    assert at(beta=1.2) <= at()
    assert at(tau=None, gamma=0.01) >= at(gamma=0.01)
    assert at(radius=1) <= {"Car", "Manufacturer", "Description", "Model", "Name", "Information"}


def test_ablations_and_query_forms(spark):
    small, big = toy.ontologies(spark)
    for name in [*M.ABLATIONS, "focus"]:
        assert M.ablate(small, big, name, replace(toy.SETTINGS, alpha=0.8, beta=0.0)).count() >= 0
    found = M.match(["Model"], small, big, "lexical")
    assert [(r.small_id, r.big_id) for r in found.collect()] == [("Model", "Model")]
    mine = M.focused_match(small, big, replace(toy.SETTINGS, alpha=0.8, beta=0.0), lambda s, labels, rel, base: base)
    assert mine.count() > 0


def test_model_checks_columns(spark):
    with pytest.raises(ValueError):
        Ontology.of(spark.range(1).toDF("x"), spark.createDataFrame([], "src string, dst string"))
    o = Ontology.of(spark.createDataFrame([("a", 1), (None, 2)], "concept_id string, extra int"), spark.createDataFrame([("a", None)], "src string, dst string"))
    assert o.concepts.count() == 1 and o.relations.count() == 0
    up = spark.createDataFrame([("hasx", "has")], "rel string, parent_rel string")
    rolled = Ontology.from_rows(spark, [("a", "a")], [("a", "b", "hasx"), ("a", "c", "r")]).rolled_up(up)
    assert {r.rel for r in rolled.relations.collect()} == {"has", "r"}


def test_distance_has_no_cap_unless_given(spark):
    chain = [(f"c{k:02}", f"c{k + 1:02}") for k in range(22)]
    edges = spark.createDataFrame(chain + [(b, a) for a, b in chain], "a string, b string")
    assert G.distance(edges, "c00", "c22") == 22
    assert G.distance(edges, "c00", "c03", 2) is None


@pytest.mark.parametrize("lang_policy", ["any", "same"])
def test_best_pairs_without_all_pairs(spark, monkeypatch, lang_policy):
    from focusmatch.model import Ontology
    from focusmatch.operators import matchers, pairs, selection

    texts = [None, "", "a", "supplier#0001", "supplier#0002", "supplier#0012", "supplier001", "customer#0001", "house", "houses", "hose", "x" * 30, "x" * 27 + "yzw"]
    langs = ["en", "de", None]
    big = spark.createDataFrame([(f"b{i}:{k}", t, langs[(i + k) % 3]) for i, t in enumerate(texts) for k in range(2)], "concept_id string, label string, lang string")
    rows = [(f"t{i % 2}", f"s{i % 11}", t, langs[i % 3]) for i, t in enumerate(texts + ["suplier#0001", "housse", "x" * 29, "none at all"])]
    small = matchers.Small(spark.createDataFrame(rows, "task string, small_id string, label string, lang string"), None)
    p = matchers.Settings(lang_policy=lang_policy)
    o = Ontology(big, None, "big")
    plain = sorted(map(tuple, selection.select_matches(matchers.lexical_pairs(small, o, p), "best").select("task", "small_id", "big_id", "score", "rank").collect()))
    monkeypatch.setattr(pairs, "pair_similarity", None)
    got = matchers.lexical_match(small, o, p)
    assert sorted(map(tuple, got.select("task", "small_id", "big_id", "score", "rank").collect())) == plain and len(plain) > 5


def test_neighbourhood_of_shared_sources_is_sought_once(spark, monkeypatch):
    from focusmatch.operators import graph

    rnd = random.Random(5)
    one = {(f"n{rnd.randint(0, 30)}", f"n{rnd.randint(0, 30)}") for _ in range(40)}
    edges = spark.createDataFrame(sorted({(a, b) for a, b in one if a != b} | {(b, a) for a, b in one if a != b}), "a string, b string")
    sources = spark.createDataFrame([(t, f"n{k}") for t in "xyz" for k in range(12) if rnd.random() < 0.9], "task string, a string")
    targets = spark.createDataFrame([(t, f"n{k}") for t in "xyz" for k in range(31) if rnd.random() < 0.5], "task string, b string")
    cut, plain = [], graph.materialise
    monkeypatch.setattr(graph, "materialise", lambda df, name: (cut.append(df.columns), plain(df, name))[1])
    got = sorted(map(tuple, graph.neighbourhood(edges, 2, sources, targets, ("task",)).collect()))
    assert all("task" not in c for c in cut)  # every hop is stored once, not once a task
    monkeypatch.setattr(graph, "SHARED", 1000)
    assert got == sorted(map(tuple, graph.neighbourhood(edges, 2, sources, targets, ("task",)).collect())) and len(got) > 50


def test_few_relations_send_in_one_exchange_what_many_send(spark, monkeypatch):
    from focusmatch.operators import flooding as P

    small = spark.createDataFrame([(t, f"a{i}", f"a{(i * k + 1) % 7}", r) for t in ("x", "y") for i in range(6) for k, r in ((2, "n"), (3, "p"))], "task string, src string, dst string, rel string")
    big = spark.createDataFrame([(f"b{i}", f"b{(i * k + 3) % 23}", r) for i in range(20) for k, r in ((2, "n"), (5, "p"), (7, "q"))], "src string, dst string, rel string")
    base = spark.createDataFrame([(t, f"a{i}", f"b{(i * 5 + k) % 25}", 0.5 + k / 10) for t in ("x", "y", "z") for i in range(7) for k in range(3)], "task string, small_id string, big_id string, s double")

    def run(**how):
        rows = P.flood(small, big, base, 3, layout="factored", **how).collect()
        return {(r.task, r.small_id, r.big_id): round(r.s, 9) for r in rows}

    ways = [{}, {"restart": "mixed"}, {"normalise": "none"}, {"senders": base.where("s > 0.6")}]
    few = [run(**w) for w in ways]
    plan = P._messages_beside(small, big)(base, base)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1  # of scores before they spread
    monkeypatch.setattr(P, "FEW_RELATIONS", -1)
    assert [run(**w) for w in ways] == few and len(few[0]) > 100
