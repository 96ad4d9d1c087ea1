import zlib

import numpy as np

from zonering.llm import quality, queries


def test_trees_learn_and_flatten():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(3000, 4))
    y = ((x[:, 0] > 0.3) ^ (x[:, 1] > 0)).astype(float)
    t = quality.fit(x[:2000], y[:2000], trees=30)
    p = t.scores(x[2000:])
    assert ((p > 0.5) == y[2000:]).mean() > 0.95 and 0 <= p.min() and p.max() <= 1

    def walk(row):  # one row at a time
        total = t.base
        for at in t.roots:
            while t.feature[at] >= 0:
                at = t.left[at] + (row[t.feature[at]] > t.threshold[at])
            total += t.value[at]
        return 1 / (1 + np.exp(-total))

    assert np.allclose([walk(r) for r in x[:50]], t.scores(x[:50]))


def test_without_both_labels():
    assert quality.fit(np.zeros((0, 3)), np.zeros(0)).scores(np.zeros((2, 3))).tolist() == [0.5, 0.5]
    assert quality.fit(np.zeros((4, 3)), np.ones(4)).scores(np.zeros((2, 3))).min() > 0.99


def test_edges(spark):
    docs = spark.createDataFrame([(1, None, 7), (2, "", 7), (3, "a " * 500_000, 7), (None, "x", 7), (3, "a " * 500_000, 7), (4, "é\n\n|", 7)], "doc_id long, text string, SCORE int")
    labels = spark.createDataFrame([(1, 1), (1, 0), (2, None), (None, 1), (3, 5), (99, 0)], "doc_id long, quality int")
    trees = quality.fit_quality(docs, labels)
    got = quality.score_quality(docs, trees)
    rows = got.collect()
    assert len(rows) == 6 and all(0 <= r.score <= 1 for r in rows) and got.columns == ["doc_id", "text", "score", "predicted"]
    assert len({r.score for r in rows if r.doc_id == 3}) == 1
    assert quality.score_quality(docs.limit(0), trees).count() == 0
    assert quality.fit_quality(docs.limit(0), labels.limit(0)).roots == []
    assert all(len(quality.statistics(t)) == len(quality.STATISTICS) for t in (b"", b" ", b"\n", b"a", "é".encode()))


def test_held_out_rows_are_never_used(spark):
    ids = [i for i in range(2000) if zlib.crc32(str(i).encode()) % 5 == 0]
    docs = spark.createDataFrame([(i, "good words here" if i % 2 else "### %%%") for i in ids], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in ids], "doc_id long, quality int")
    assert quality.fit_quality(docs, labels).roots == []
    assert docs.where(quality.held_out()).count() == len(ids)


def test_accuracy_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    label = {r.doc_id: r.quality for r in queries.table(spark, sf, "labels").collect()}
    rows = [r for r in queries.op8_quality(spark, sf).collect()]
    held = [r for r in rows if r.doc_id in label and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == (r.score >= 0.3) for r in rows)
    assert np.mean([r.predicted == label[r.doc_id] for r in held]) > 0.98


def test_query_scores_are_the_walk_of_its_trees(spark, sf):
    """Each score of the query, by walking every tree for one text at a time."""
    docs = queries.table(spark, sf, "documents").select("doc_id", "text")
    t = quality.fit_quality(docs, queries.table(spark, sf, "labels"))
    got = {r.doc_id: r for r in queries.op8_quality(spark, sf).collect()}
    assert len(got) == docs.count() and t.roots
    for r in docs.collect():
        row, total = quality.statistics((r.text or "").encode()), t.base
        for at in t.roots:
            while t.feature[at] >= 0:
                at = t.left[at] + (row[t.feature[at]] > t.threshold[at])
            total += t.value[at]
        score = 1 / (1 + np.exp(-total))
        assert abs(got[r.doc_id].score - score) < 1e-12 and got[r.doc_id].predicted == (score >= 0.3)
