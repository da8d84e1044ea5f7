"""Sources, sinks, SQL surface, Python extension points, streams and relational operators."""

import datetime as dt

import pandas as pd
from pyspark.sql import functions as F

from focusmatch import reports, sqlapi, toy, udfs, workloads as W
from focusmatch.operators import matchers as M, pairs as L, relational as R
from focusmatch.runtime import drop_table, fresh_path
from focusmatch.sources import builders as B, io
from focusmatch.streaming import streams

SF = "/root/testdata/sf0.001"


def test_ontology_round_trips(spark, tmp_path):
    _, big = toy.ontologies(spark)
    for fmt in ("parquet", "orc", "json", "csv"):
        io.write_ontology(big, f"{tmp_path}/{fmt}", fmt)
        back = io.read_ontology(spark, f"{tmp_path}/{fmt}", fmt)
        assert back.concepts.count() == 7 and {tuple(r) for r in back.relations.select("src", "dst").collect()} == set(toy.BIG_EDGES)


def test_triples(spark, tmp_path):
    lines = [
        '<http://x/1> <http://w3/skos#prefLabel> "Stra\\"ße"@de .', "<http://x/1> <http://w3/rdfs#subClassOf> <http://x/2> .", '<http://x/2> <http://w3/rdfs#label> "way" .',
        "<http://x/1> <http://w3/rdfs#seeAlso> <http://x/3> .", "# a comment", "<http://x/1> <http://w3/other> <http://x/9> .",
    ]
    (tmp_path / "t.nt").write_text("\n".join(lines))
    o = io.read_triples(spark, str(tmp_path / "t.nt"))
    assert {(r.concept_id, r.lang) for r in o.concepts.collect()} == {("http://x/1", "de"), ("http://x/2", None)}
    assert {(r.dst, r.rel, r.family) for r in o.relations.collect()} == {("http://x/2", "narrows", "taxonomic"), ("http://x/3", "related", "associative")}


def test_lexicon_edges(spark):
    docs = spark.createDataFrame([(1, "The Straße, théâtre the", "de"), (2, None, "de"), (3, "", None), (4, "then the strasse", "de")], "doc_id long, text string, lang string")
    o = B.documents_lexicon(docs, 1, 1)
    assert {r.concept_id for r in o.concepts.collect()} == {"de:the", "de:strasse", "de:theatre", "de:then"}
    rel = {(r.src, r.dst, r.rel) for r in o.relations.collect()}
    assert ("de:then", "de:the", "narrows") in rel and ("de:theatre", "de:the", "narrows") in rel and ("de:the", "de:strasse", "precedes") in rel
    assert B.documents_lexicon(docs.limit(0)).concepts.count() == 0
    labels = spark.createDataFrame([("a", "abcdef"), ("b", "ab")], "i string, l string")
    assert [r[0] for r in labels.select(B.perturbed(F.col("i"), F.col("l"), 2)).collect()] == ["aabcef", "aa"]


def test_sql_surface(spark):
    sqlapi.register(spark)
    row = spark.sql("select edit_similarity('site', 'cite'), edit_distance('', ''), gauss(1, 1), f1_score(0.5, 0.5), f1_score(0, 1)").first()
    assert [round(float(x), 6) for x in row] == [0.8, 0.0, 0.367879, 0.5, 0.0]
    small, big = toy.ontologies(spark)
    sqlapi.publish(big, M.find_focus(small, big, toy.SETTINGS, toy.given_pairs(spark)))
    assert spark.sql("select count(*) from focus_concepts f join concepts c using (concept_id)").first()[0] == 4


def test_python_extension_points(spark):
    big = spark.createDataFrame([("1", "abc"), ("2", "xyz")], "big_id string, label string")
    small = spark.createDataFrame([("t", "a", "abd")], "task string, small_id string, label string")
    score = udfs.vectorised_scorer(lambda a, b: (a.str[0] == b.str[0]).astype(float))
    assert [r.big_id for r in L.pair_similarity(big, small, 0.5, score).collect()] == ["1"]
    scores = spark.createDataFrame([("t", "a", "1", 0.2), ("t", "b", "1", 0.4)], "task string, small_id string, big_id string, s double")
    pieces = spark.createDataFrame([("t", "1", "p")], "task string, concept_id string, piece_id string")
    out = udfs.per_piece(scores, pieces, lambda df: df.assign(s=df.s / df.s.max())).collect()
    assert {r.small_id: r.s for r in out} == {"a": 0.5, "b": 1.0}
    assert scores.groupBy("big_id").agg(udfs.custom_total(lambda s: float(pd.Series(s).max()))("s").alias("m")).first().m == 0.4
    spark.udtf.register("grams", udfs.Grams)
    assert [r.gram for r in spark.sql("select gram from grams('abcd', 3) order by at").collect()] == ["abc", "bcd"]


def test_streams(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    rows = [(i, t0 + dt.timedelta(minutes=m), u, k) for i, (m, u, k) in enumerate([(0, 1, "view"), (5, 1, "click"), (0, 2, "view"), (90, 1, "view"), (600, 3, "view")])]
    path = str(tmp_path / "events")
    spark.createDataFrame(rows + rows[:2], "event_id long, ts timestamp, user_id long, event_type string").coalesce(1).write.parquet(path)
    events = spark.readStream.schema(spark.read.parquet(path).schema).parquet(path)

    def run(df, name):
        q = df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name).collect()

    assert len(run(streams.deduplicated(events), "dedup")) == 5
    assert {(r.user_id, r.n) for r in run(streams.stream_sessions(streams.deduplicated(events), late=None), "sessions")} >= {(1, 2), (2, 1), (1, 1)}
    assert {(r.user_id, r.src, r.dst) for r in run(streams.windowed_event_graph(events), "graph")} == {(1, "click", "view")}
    docs = spark.createDataFrame([("modell manufacturer", "en")], "text string, lang string")
    docs.write.parquet(str(tmp_path / "docs"))
    small, _ = toy.ontologies(spark)
    lower = small.concepts.withColumn("label", F.lower("label"))
    words = streams.stream_words(spark.readStream.schema(docs.schema).parquet(str(tmp_path / "docs")))
    got = {r.concept_id: r.s for r in run(streams.stream_candidates(words, lower, 0.8, 0.0), "scored")}
    assert got["en:manufacturer"] == 1 and 0.8 < got["en:modell"] < 1
    seen = []
    streams.keep_focus(words, lambda df, n: seen.extend(r.label for r in df.collect()), str(tmp_path / "cp")).awaitTermination()
    assert sorted(seen) == ["manufacturer", "modell"]
    scores = spark.createDataFrame([("t", "a", 0.5), ("t", "b", 0.9), ("u", "a", 0.1)], "task string, concept_id string, s double")
    scores.coalesce(1).write.parquet(str(tmp_path / "scores"))
    spark.createDataFrame([("t", "c", 0.7), ("u", "c", 0.4)], scores.schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "scores"))
    tops = streams.running_top(streams.read_stream(spark, str(tmp_path / "scores"), per_batch=1))
    q = tops.writeStream.format("memory").queryName("tops").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    found = [tuple(r) for r in spark.table("tops").collect()]
    assert max(t for k, t in found if k == "t") == 0.9 and max(t for k, t in found if k == "u") == 0.4


def test_focus_kept_up_to_date(spark, tmp_path):
    chain = [(f"c{k}", f"c{k + 1}", "r") for k in range(8)]
    relations = spark.createDataFrame(chain, "src string, dst string, rel string")
    small = spark.createDataFrame([("t", "x", "alpha"), ("t", "y", "gamma")], "task string, small_id string, label string")
    labels = {f"c{k}": w for k, w in enumerate(["alpha", "gamma", "other", "alpha", "alphas", "none", "gamma", "alpha", "gamma"])}
    keeper = streams.FocusKeeper(spark, str(tmp_path), small, relations)
    batches = [["c0", "c1", "c2"], ["c6", "c7", "c8", "c5"], ["c3", "c4", "c1"]]
    for n, ids in enumerate(batches):
        rows = [(i, "gamma" if i == "c2" else labels[i]) for i in ids]
        keeper.take(spark.createDataFrame(rows, "big_id string, label string"), n)
    keeper.take(spark.createDataFrame([("c2", "other")], "big_id string, label string"), 3)  # its score goes
    again = streams.FocusKeeper(spark, str(tmp_path), small, relations)  # as after a restart
    again.take(spark.createDataFrame([("c0", "none")], "big_id string, label string"), 3)
    assert again.version() == 3
    every = spark.createDataFrame(list(labels.items()), "big_id string, label string")
    scores = streams.stream_candidates(every, small, 0.8, 0.0)
    want = {(r.concept_id): (r.s, r.phi) for r in M.I.relevance(scores, M.I.total_influence(M.I.influences(scores, M.G.neighbourhood(M.G.undirected(relations), 2, scores.selectExpr("task", "concept_id as a"), scores.selectExpr("task", "concept_id as b"), ("task",)))), False).collect()}
    got = {(r.concept_id): (r.s, r.phi) for r in again.relevance().collect()}
    assert got == want and len(got) == 7


def test_times_and_elapsed(spark, monkeypatch):
    monkeypatch.setattr(W, "TASKS", [t for t in W.TASKS if t.name in ("wd_p_en", "wd_p_fr")])
    rows = reports.report_times(spark, SF, ["wd"]).collect()
    assert {r.task for r in rows} == {"wd_p_en", "wd_p_fr"}
    for r in rows:
        assert min(r.step1, r.step2, r.step3) > 0 and abs(r.total - r.step1 - r.step2 - r.step3) < 1e-9 and 0 < r.share < 1
    pair = W.load_pair(spark, SF, "wd", W.TASKS)
    took = reports.report_elapsed([pair], names=("lexical", "focused_one_pass"))
    assert set(took) == {("wd", "lexical"), ("wd", "focused_one_pass")} and min(took.values()) > 0
    best = reports.choose_settings(spark, SF, [M.Settings(), M.TUNED])
    assert len(best) == 2 and best[0][1] >= best[1][1]


def test_exchanged_labels_and_warehouse_tasks(spark):
    rows = [("t", f"w{k}", f"label{k}") for k in range(60)]
    got = {r.small_id: r.label for r in B.exchanged(spark.createDataFrame(rows, "task string, small_id string, label string")).collect()}
    moved = {i for i, label in got.items() if label != "label" + i[1:]}
    assert sorted(got.values()) == sorted(r[2] for r in rows) and 5 < len(moved) < 30
    pair = W.load_pair(spark, SF, "wd", [W.TASKS[0]], 3)
    assert pair.small.concepts.count() == W.load_pair(spark, SF, "wd", [W.TASKS[0]], 1).small.concepts.count()
    wh = W.warehouse_tasks(spark, SF)
    assert {r.task for r in wh.gold.select("task").distinct().collect()} == {f"wh_region_{k}" for k in range(5)} | {"wh_parts"}
    assert reports.run_pair(wh, "focused_flood", M.TUNED).count() > 0


def test_scratch_deletes_what_is_cut(spark):
    from focusmatch.runtime import exists, given_within, materialise, scratch

    with scratch(spark) as folder:
        with given_within() as paths:
            df = materialise(spark.range(5))
            other = materialise(spark.range(3))
            drop_table(other)
        assert df.count() == 5 and len(paths) == 1 and exists(spark, folder)
    assert not exists(spark, folder)


def test_shared_frames_are_made_anew_when_tables_or_files_go(spark, tmp_path):
    from focusmatch import queries as Q
    from focusmatch.runtime import delete

    spark.range(3).write.parquet(str(tmp_path / "a.parquet"))
    made = []

    def make():
        made.append(1)
        return fresh_table()

    def fresh_table():
        from focusmatch.runtime import materialise

        return materialise(spark.read.parquet(str(tmp_path / "a.parquet")))

    sf = str(tmp_path)
    assert Q._once(spark, sf, "x", make).count() == 3 and Q._once(spark, sf, "x", make).count() == 3 and len(made) == 1
    delete(spark, Q._once(spark, sf, "x", make).inputFiles()[0].rsplit("/", 1)[0])
    assert Q._once(spark, sf, "x", make).count() == 3 and len(made) == 2
    spark.range(5).write.mode("overwrite").parquet(str(tmp_path / "a.parquet"))
    assert Q._once(spark, sf, "x", make).count() == 5


def test_relational(spark):
    t = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    left = spark.createDataFrame([(1, 7, t(5)), (2, 7, t(0)), (3, 8, t(9))], "event_id long, user_id long, ts timestamp")
    right = spark.createDataFrame([(10, 7, t(5)), (11, 7, t(3)), (12, 7, t(5))], "event_id long, user_id long, ts timestamp")
    got = {r.event_id: r.right_event_id for r in R.as_of(left, right, "user_id", "ts", ["event_id"], "event_id").collect()}
    assert got == {1: 12, 2: None, 3: None}
    n = R.hash_sample(spark.range(4000), "id", 0.25).count()
    assert 850 < n < 1150
    top = R.top_per_key(left, ["user_id"], [F.desc("ts")], 1).collect()
    assert {r.event_id for r in top} == {1, 3}
    q = R.label_quantiles(spark.range(101).select((F.col("id") / 100).alias("s")), [0.5]).first()
    assert abs(q.s - 0.5) < 0.02


def test_reports(spark):
    pair = W.load_pair(spark, SF, "wd", [t for t in W.TASKS if t.name in ("wd_p_en", "wd_p_fr")])
    acc = reports.report_accuracy([pair], names=("lexical", "focused_flood"))
    assert acc.count() == 4 and reports.report_overall(acc).count() == 2
    focus = {(r.pair, r.task): r.n_focus for r in reports.report_focus([pair]).collect()}
    assert focus[None, None] == (focus["wd", "wd_p_en"] + focus["wd", "wd_p_fr"]) / 2
    rows = reports.sweep(pair, {"gamma": [0.0, 0.2], "tau": [None]}).collect()
    by = {(r.parameter, r.value): r.n_focus for r in rows}
    assert by["gamma", "0.0"] >= by["gamma", "0.2"]
    work = reports.work_counters(pair, M.find_focus(pair.small, pair.big)).first()
    assert work.edges_with < work.edges_without and work.over_alpha < work.compared
    assert reports.gauss_curve(spark, [1.0, 2.0]).count() == 162


def test_large_side_is_not_shuffled_in_step_one(spark):
    pair = W.load_pair(spark, SF, "wd", [W.TASKS[0]])
    pairs = L.label_pairs(M.big_labels(pair.big), pair.small.concepts, 0.8)
    plan = pairs._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "CartesianProduct" not in plan


def test_written_tables_go_to_the_shared_folder(spark):
    assert fresh_path(spark, "x").startswith(("file:", "hdfs:", "/"))


def test_gauss_curve_reads_a_table(spark):
    from focusmatch.queries import QUERIES

    assert any("lineitem" in f for f in QUERIES["gauss_curve"](spark, "/root/testdata/sf0.001").inputFiles())
