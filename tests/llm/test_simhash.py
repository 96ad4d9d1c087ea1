import random
import re

import numpy as np
import pytest
import xxhash

from zonering.llm import graph, queries, simhash


def brute_fingerprint(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(values, distance=3):
    """Smallest index reachable over links of at most so many bits."""
    v = np.array(values, np.uint64)
    near = np.bitwise_count(v[:, None] ^ v[None, :]) <= distance
    out = list(range(len(v)))
    for i in range(len(v)):
        if out[i] == i:
            todo = [i]
            while todo:
                for j in np.flatnonzero(near[todo.pop()]).tolist():
                    if out[j] > i:
                        out[j] = i
                        todo.append(j)
    return out


@pytest.mark.parametrize("text", [None, "", " \t\n", "One", "one TWO", "a b c", "É é x\u00a0y z w", "word " * 70_000, "a\x1cb c d e"])
def test_fingerprint(text):
    assert simhash.fingerprint((text or "").encode()) == brute_fingerprint(text)


@pytest.mark.parametrize("distance", range(1, 8))
def test_chain_filter_loses_nothing(distance):
    rng = random.Random(1)
    base = rng.getrandbits(64)
    values = sorted({base ^ sum(1 << b for b in rng.sample(range(64), k)) for k in (0, 1, 2, 3, 3, 4, 5, 6, 7) for _ in range(40)})
    v = np.array(values, np.uint64)
    near = (np.bitwise_count(v[:, None] ^ v[None, :]) <= distance) & ~np.eye(len(v), dtype=bool)
    found = np.zeros_like(near)
    for start in range(8):
        found |= simhash.linked(v, start, distance)
    assert (found == near).all()


@pytest.mark.parametrize("distance", [0, 1, 2, 4, 5, 7])
def test_other_distances(spark, distance):
    rng = random.Random(distance)
    base = rng.getrandbits(64)
    values = sorted({rng.getrandbits(64) for _ in range(100)} | {base ^ sum(1 << b for b in rng.sample(range(64), k)) for k in range(12) for _ in range(8)})
    signed = np.array(values, np.uint64).view(np.int64).tolist()
    edges = simhash.link_forest(spark.createDataFrame([(x,) for x in signed], "fp long"), distance)
    root = {r.node: r.root for r in graph.components(edges).collect()}
    got = [root.get(x, x) for x in signed]
    want = brute_components(values, distance)
    assert [got.index(x) for x in got] == want
    with pytest.raises(ValueError):
        simhash.chain_shape(8)


@pytest.mark.parametrize("chunk", [384, 5])
def test_components_of_dense_and_random_fingerprints(spark, monkeypatch, chunk):
    monkeypatch.setattr(simhash, "CHUNK", chunk)
    rng = random.Random(chunk)
    values = {rng.getrandbits(64) for _ in range(300)}
    for _ in range(3):  # groups in which most share most keys
        base = rng.getrandbits(64)
        bits = rng.sample(range(64), 9)
        values |= {base ^ sum(1 << b for b in rng.sample(bits, rng.randrange(0, 6))) for _ in range(80)}
    chain = rng.getrandbits(64)  # far ends that only a chain of links connects
    values |= {chain ^ ((1 << 2 * k) - 1) for k in range(25)}
    values = sorted(values)
    expected = brute_components(values)
    signed = np.array(values, np.uint64).view(np.int64).tolist()
    fps = spark.createDataFrame([(x,) for x in signed], "fp long").repartition(5)
    root = {r.node: r.root for r in graph.components(simhash.link_forest(fps)).collect()}
    groups = {}
    for x, e in zip(signed, expected):
        groups.setdefault(e, set()).add(root.get(x, x))
    assert all(len(g) == 1 for g in groups.values()) and len(groups) == len({next(iter(g)) for g in groups.values()})


def test_spanning():
    a = np.zeros((6, 6), bool)
    for i, j in ((0, 1), (1, 2), (0, 2), (4, 5)):
        a[i, j] = a[j, i] = True
    assert len(simhash.spanning(a)) == 3


def test_rows(spark):
    text = " ".join(f"w{i}" for i in range(200))
    rows = [(5, text), (3, text.upper()), (3, text), (9, None), (8, ""), (None, "  "), (7, "one two"), (6, text + "  ")]
    got = sorted(((r.doc_id, r.component_id) for r in simhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=str)
    assert got == sorted([(5, 3), (3, 3), (3, 3), (9, 8), (8, 8), (None, 8), (7, 7), (6, 3)], key=str)
    docs = spark.createDataFrame([(*r, "f", k) for k, r in enumerate(rows)], "doc_id long, text string, fp string, component_id int")
    kept = simhash.drop_near_duplicates(docs)
    assert kept.columns == docs.columns
    assert sorted(str(r.doc_id) for r in kept.collect()) == ["3", "7", "8", "None"]


def test_only_null_ids_and_empty(spark):
    df = spark.createDataFrame([(None, "a"), (None, "a")], "doc_id long, text string")
    assert [r.component_id for r in simhash.near_duplicates(df).collect()] == [None, None]
    assert simhash.near_duplicates(df.limit(0)).count() == 0
    assert simhash.drop_near_duplicates(df.limit(0)).count() == 0


def test_query(spark, sf):
    docs = sorted((r.doc_id, r.text) for r in queries.table(spark, sf, "documents").collect())
    fps = [brute_fingerprint(t) for _, t in docs]
    expected = {docs[i][0]: (f"{fps[i]:016x}", docs[c][0]) for i, c in enumerate(brute_components(fps))}
    assert {r.doc_id: (r.fingerprint, r.component_id) for r in queries.op2_simhash(spark, sf).collect()} == expected
