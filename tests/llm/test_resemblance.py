import random

import numpy as np
import pytest

import corpus_pipeline
from zonering.llm import resemblance


def brute_set(text):
    words = (text or "").encode().lower().split()
    return frozenset(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4)))


def brute_groups(rows):
    """id to least id of its group, of rows (id, text) with distinct ids."""
    sets, top = {i: brute_set(t) for i, t in rows}, {i: i for i, _ in rows}

    def root(x):
        while top[x] != x:
            x = top[x]
        return x

    for i in sets:
        for j in sets:
            if i < j and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8:
                a, b = root(i), root(j)
                top[max(a, b)] = min(a, b)
    return {i: root(i) for i in sets}


def families(seed, n, copies):
    """Texts and copies of them with a few words changed, at similarities around 0.8."""
    rng, out = random.Random(seed), []
    for f in range(n):
        base = [f"w{rng.randrange(5000)}" for _ in range(rng.randrange(20, 300))]
        out.append(" ".join(base))
        for _ in range(copies):
            words = list(base)
            for _ in range(1 + len(base) * rng.randrange(0, 7) // 100):
                words[rng.randrange(len(words))] = f"x{rng.randrange(10**6)}"
            out.append(" ".join(words))
    rng.shuffle(out)
    return list(enumerate(out))


def test_stage_removes_near_copies_beyond_three_bits(spark):
    rows = [(0, " ".join(f"w{i}" for i in range(120)))]
    rows += [(k, rows[0][1].replace(f"w{20 * k} ", "other ").replace(f"w{20 * k + 9} ", "")) for k in range(1, 6)]
    assert set(brute_groups(rows).values()) == {0}
    docs = spark.createDataFrame([(i, t, "en", "web", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert [r.doc_id for r in corpus_pipeline.near_dedup_stage(spark, docs, "").collect()] == [0]


@pytest.mark.parametrize("chunk", [384, 5])
def test_groups_equal_brute_force(spark, monkeypatch, chunk):
    monkeypatch.setattr(resemblance, "CHUNK", chunk)
    rows = families(chunk, 12, 18)
    got = {r.doc_id: r.component_id for r in resemblance.resembling(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_groups(rows)


def test_stage_takes_simhash_groups(spark, sf, monkeypatch):
    from zonering.llm import simhash

    made, real = [], simhash.link_forest
    monkeypatch.setattr(simhash, "link_forest", lambda fps, distance: made.append(distance) or real(fps, distance))
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    corpus_pipeline.near_dedup_stage(spark, docs, sf).count()
    assert made == [7]


def test_simhash_groups_alone_bring_verified_links(spark):
    """Without MinHash keys, what SimHash links within 7 bits is still found."""
    from pyspark.sql import functions as F

    from zonering.llm import graph
    from zonering.llm.simhash import fingerprint

    rows = families(11, 15, 12)
    prints = [(resemblance.node_of(resemblance.shingle_set(t.encode())), int(np.uint64(fingerprint(t.encode(), 5)).view(np.int64)), i) for i, t in rows]
    near = [(a, b) for a in prints for b in prints if a[0] < b[0] and bin((a[1] ^ b[1]) & (1 << 64) - 1).count("1") <= 7]
    keys = resemblance.group_keys(spark.createDataFrame([p[:2] for p in prints], "node long, fp long"), 7)
    key = {r.node: r.key for r in keys.collect()}
    assert near and all(key[a[0]] == key[b[0]] for a, b in near) and len(set(key.values())) > 15
    nodes = spark.createDataFrame([(n, i, []) for n, _, i in prints], "node long, least long, bands array<long>").groupBy("node").agg(F.min("least").alias("least"), F.first("bands").alias("bands"))
    edges = resemblance.link_forest(nodes, spark.createDataFrame(rows, "id long, text string"), 5, 0.8, keys)
    root = {r.node: r.root for r in graph.components(edges).collect()}
    sets = {resemblance.node_of(resemblance.shingle_set(t.encode())): brute_set(t) for _, t in rows}
    close = [(a[0], b[0]) for a, b in near if len(sets[a[0]] & sets[b[0]]) / len(sets[a[0]] | sets[b[0]]) >= 0.8]
    assert close and all(root[a] == root[b] for a, b in close)


def test_given_documents(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    got = {r.doc_id: r.component_id for r in resemblance.resembling(docs).collect()}
    assert got == brute_groups([(r.doc_id, r.text) for r in docs.collect()])


def test_similar_is_exact_at_the_bound(monkeypatch):
    monkeypatch.setattr(resemblance, "COLUMNS", 3)
    a, b, c = (np.array(v, np.uint64) for v in ([1, 2, 3, 4], [1, 2, 3, 4, 5], [1, 2, 3, 5, 6]))
    assert resemblance.similar([a, b, c], 0.8).tolist() == [[False, True, False], [True, False, False], [False, False, False]]


def test_rows(spark):
    text = " ".join(f"w{i}" for i in range(200))
    rows = [(5, text), (3, text.upper()), (3, text), (3, "a b c d e f"), (9, None), (8, ""), (None, "  "), (7, "one two"), (6, text + "  ")]
    got = sorted(((r.doc_id, r.component_id) for r in resemblance.resembling(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=str)
    assert got == sorted([(5, 3), (3, 3), (3, 3), (3, 3), (9, 8), (8, 8), (None, 8), (7, 7), (6, 3)], key=str)
    empty = spark.createDataFrame(rows, "doc_id long, text string").limit(0)
    assert resemblance.drop_resembling(empty).count() == 0
