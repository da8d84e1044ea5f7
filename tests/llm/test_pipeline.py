import re
from collections import Counter

import pyarrow as pa

import corpus_pipeline as P
from focusmatch.llm.secrets import base_spans
from focusmatch.llm.shingles import shingle_hashes

SF = "/root/testdata/sf0.01"


def test_stages_on_their_own_inputs(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {}
    for name, stage in P.STAGES:
        before = docs.collect()
        path = str(tmp_path / name)
        stage(spark, docs, SF).write.parquet(path)
        docs = spark.read.parquet(path)
        if name != "packing":
            assert set(docs.columns) == set(P.COLUMNS)
        kept[name] = (before, docs.collect())
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    before, after = kept["quality"]
    ids = {r.doc_id for r in after}
    good = [i for i, q in labels.items() if q == 1]
    assert sum(i in ids for i in good) > 0.97 * len(good)
    assert sum(i in ids for i, q in labels.items() if q == 0) < 0.15 * sum(q == 0 for q in labels.values())

    # near-duplicates against brute force over five-word shingles
    before, after = kept["near_duplicates"]
    sets = {r.doc_id: frozenset(shingle_hashes(r.text.encode(), 5).tolist()) for r in before}
    ids = {r.doc_id for r in after}
    where = {}
    for i, s in sets.items():
        for h in s:
            where.setdefault(h, []).append(i)
    pairs = Counter((a, b) for group in where.values() if len(group) < 200 for a in group for b in group if a < b)
    like = {p: n / len(sets[p[0]] | sets[p[1]]) for p, n in pairs.items()}
    both = [p for p, j in like.items() if j >= 0.8 and p[0] in ids and p[1] in ids]
    assert both == []
    near = {i for p, j in like.items() if j >= 0.8 for i in p}
    assert all(i in ids for i in sets if i not in near and sets[i])

    before, after = kept["secrets"]
    texts = {r.doc_id: r.text for r in after}
    for r in before:
        if not base_spans(r.text):
            assert texts[r.doc_id] == r.text or "<secret>" in texts[r.doc_id]
        else:
            assert not base_spans(texts[r.doc_id])
    assert all(r.n_chars == len(r.text) for r in after if "<secret>" in r.text)

    before, after = kept["mixing"]
    assert {r.doc_id for r in after} == {r.doc_id for r in before} and len(after) > len(before)
    size = lambda rows: Counter({s: sum(len(re.findall(r"\S+", r.text)) for r in rows if r.source == s) for s in {r.source for r in rows}})
    a, b = size(before), size(after)
    assert max(b[s] / a[s] for s in a) < 1.6 and min(b[s] / a[s] for s in a) >= 1

    before, after = kept["packing"]
    assert len({(r.sequence_id, r.offset) for r in after}) == len(after)
    assert sum(r.piece == 0 for r in after) == len(before)


def test_odd_rows_pass_through(spark):
    rows = [(1, None, None, None, None), (1, "", "en", "s", 0), (None, "token=abcdefgh " + "x " * 50, "en", None, 9), (2, "a b", None, "s", 3), (2, "a b", None, "s", 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for frame in (docs, docs.limit(0)):
        for name, stage in P.STAGES[1:]:
            got = stage(spark, frame, SF).collect()
            assert (len(got) > 0) == (frame is docs), name
    assert len(P.near_duplicates(spark, docs, SF).collect()) == 3
    assert "token=<" not in "".join(r.text or "" for r in P.secrets(spark, docs, SF).collect())


def test_workers_get_short_batches_of_long_texts(spark):
    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": [b.num_rows], "size": [b.nbytes]})

    spark.conf.unset(P.BATCH_KEY)
    docs = spark.range(0, 2000, 1, 1).selectExpr("id as doc_id", "repeat('some words ', 1000) as text", "'en' as lang", "'s' as source", "11000L as n_chars")
    found = P.secrets(spark, docs, SF)
    got = docs.mapInArrow(sizes, "n long, size long").collect()
    assert sum(r.n for r in got) == found.count() == 2000
    assert max(r.size for r in got) < 5 << 20  # 22 MB in one batch by Spark's own limit
    spark.conf.set(P.BATCH_KEY, "1m")
    P.secrets(spark, docs.limit(1), SF)
    assert spark.conf.get(P.BATCH_KEY) == "1m"  # the session's own stays
    spark.conf.unset(P.BATCH_KEY)
