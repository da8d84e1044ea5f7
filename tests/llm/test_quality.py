import zlib

import numpy as np

from focusmatch.llm import quality as Q
from focusmatch.llm.q_quality import op10_quality_classifier


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    got = op10_quality_classifier(spark, sf)
    rows = {r.doc_id: r for r in got.collect()}
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) for i, r in rows.items())
    held = [i for i in labels if i in rows and rows[i].held_out]
    right = np.mean([rows[i].predicted == labels[i] for i in held])
    kept = np.mean([rows[i].predicted for i in held if labels[i] == 1])
    caught = np.mean([1 - rows[i].predicted for i in held if labels[i] == 0])
    print(len(held), right, kept, caught)
    assert right > 0.97 and kept > 0.97 and caught > 0.93


def test_gradients():
    rng = np.random.default_rng(0)
    model = Q.AttentionModel(*[p.astype(np.float64) for p in Q.AttentionModel.start().parts()])
    n, y = np.array([3, 1, 4]), np.array([1.0, 0.0, 1.0])
    x = np.abs(rng.standard_normal((8, Q.FEATURES)))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    loss = lambda: -np.mean(np.log(np.where(y == 1, model.score(x, n), 1 - model.score(x, n))))
    for p, g in zip(model.parts(), model.gradients(x, n, y)):
        for at in range(0, p.size, max(1, p.size // 5)):
            old = p.flat[at]
            p.flat[at] = old + 1e-5
            up = loss()
            p.flat[at] = old - 1e-5
            down = loss()
            p.flat[at] = old
            assert abs((up - down) / 2e-5 - g.flat[at]) < 1e-5


def test_pieces_of_a_long_text_score_as_one():
    model = Q.AttentionModel.start()
    text = b"some words " * 3000
    whole = model.score(*Q.passage_features([text]))[0]
    # a triple across a piece's end is not seen
    assert abs(Q.long_score(model, text, Q.PASSAGE * 4) - whole) < 1e-2
    one = Q.passage_features([b"abc", b"", text])
    assert one[1].tolist() == [1, 1, -(-len(text) // Q.PASSAGE)]
    assert (one[0][0] == Q.passage_features([b"abc"])[0][0]).all()


def test_nulls_and_empty(spark):
    docs = spark.createDataFrame([(1, None, "x"), (1, "", "x"), (None, "a", "x"), (2, "b " * 2_000_000, "x")], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(1, 1, None), (None, 0, 1), (2, None, 0)], "doc_id long, quality int, toxic int")
    model = Q.train(docs, labels)
    got = Q.score_documents(docs, model).collect()
    assert len(got) == 4 and all(0 <= r.score <= 1 for r in got)
    assert Q.score_documents(docs.limit(0), Q.train(docs.limit(0), labels.limit(0))).collect() == []


def test_every_passage_of_sampled_documents_is_learned_from(spark):
    long = next(i for i in range(9) if zlib.crc32(str(i).encode()) % 4 != 2)
    rows = [(i, "word " * (100 * (1 + i % 7)) + "x" * (200_000 if i == long else 0)) for i in range(200)]
    docs = spark.createDataFrame(rows + [(3, rows[3][1])], "doc_id long, text string").repartition(6)
    labels = spark.createDataFrame([(i, i % 2) for i in range(200)], "doc_id long, quality int")
    texts = {i: t.encode() for i, t in rows}
    for most, passages in ((1500, 30_000), (20, 30_000), (1500, 100)):
        got = Q.training_sample(docs, labels, most, passages).collect()
        assert all(r.text.encode() == texts[r.doc_id] and r.label == r.doc_id % 2 for r in got)
        assert not any(zlib.crc32(str(r.doc_id).encode()) % 4 == 2 for r in got)
        for label in (0, 1):
            n = [-(-len(texts[r.doc_id]) // Q.PASSAGE) for r in got if r.label == label]
            assert 0 < len(n) <= most and sum(n) <= passages
    x, n, y = Q.training_bags(docs, labels)
    assert len(x) == n.sum() and len(n) == len(y) and n.max() > 390  # the long one as a whole
