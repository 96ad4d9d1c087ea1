import heapq
import random

import pytest
from pyspark.sql import functions as F

from zonering.llm import mixing, queries


@pytest.mark.parametrize("seed", range(6))
def test_apportion_is_highest_quotients(spark, seed):
    rng = random.Random(seed)
    rows = [(g, p, rng.choice([0, 1, 2, 5, 5, 40, 700]) if g else rng.random() * 100, s) for g, s in ((0, 57), (1, 0), (2, 3), (3, 1000)) for p in range(rng.randrange(1, 15))]
    df = spark.createDataFrame([(g, p, float(v), s) for g, p, v, s in rows], "g int, p int, v double, seats long")
    got = {(r.g, r.p): r.quota for r in mixing.apportion(df, "seats", "v", "p", ("g",)).collect()}
    for g, s in {(g, s) for g, _, _, s in rows}:
        quota = {p: 0 for x, p, v, _ in rows if x == g}
        heap = [(-v, p, v) for x, p, v, _ in rows if x == g and v > 0]
        heapq.heapify(heap)
        for _ in range(s if heap else 0):
            _, p, v = heapq.heappop(heap)
            quota[p] += 1
            heapq.heappush(heap, (-(v / (2 * quota[p] + 1)), p, v))
        assert {p: got[g, p] for p in quota} == quota


@pytest.mark.parametrize("sizes", [[10, 10, 10], [1000, 1, 1], [1, 1000, 5, 0], [7], [0, 0], [5, 5, 5, 5, 5, 100]])
def test_targets(spark, sizes):
    df = spark.createDataFrame([(f"s{i}", s) for i, s in enumerate(sizes)], "source string, source_size long")
    got = {r.source: r.target for r in mixing.targets(df).collect()}
    weight = {f"s{i}": (3, 1, 2)[i % 3] for i in range(len(sizes))}
    size, total = {f"s{i}": s for i, s in enumerate(sizes)}, 1.5 * sum(sizes)
    capped: set = set()
    while True:  # shares by weight, until none is above twice its size
        left = total - sum(2 * size[s] for s in capped)
        share = {s: weight[s] * left / (sum(w for x, w in weight.items() if x not in capped) or 1) for s in size if s not in capped}
        over = {s for s, x in share.items() if x > 2 * size[s]}
        if not over:
            break
        capped |= over
    expected = {s: 2 * size[s] if s in capped else share[s] for s in size}
    assert got == pytest.approx(expected)


def test_edges(spark):
    rows = [(1, "a b", "x"), (1, "a b", "x"), (2, None, "x"), (3, "", None), (4, "w " * 300_000, None), (None, "q r s", "y"), (5, " \n ", "z"), (6, "one " * 500, "x")]
    df = spark.createDataFrame([(*r, 9, "k") for r in rows], "doc_id long, text string, source string, size int, taken string")
    out = mixing.mix(df)
    got = out.collect()
    assert out.columns == ["doc_id", "size", "source_size", "target", "taken"] and len(got) == len(rows)
    assert all(0 <= r.taken <= 2 * r.size for r in got)
    assert {(r.doc_id, r.target) for r in got if r.doc_id == 5} == {(5, 0.0)}
    big = next(r for r in got if r.doc_id == 4)
    assert abs(big.taken - big.target) <= 32
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(df.repartition(7)).collect()))
    assert mixing.mix(df.limit(0)).count() == 0


def test_query_comes_near_its_targets(spark, sf):
    source = queries.table(spark, sf, "documents").select("doc_id", "source")
    rows = queries.op3_mix(spark, sf).join(source, "doc_id").groupBy("source").agg(F.sum("taken").alias("t"), F.first("target").alias("g")).collect()
    assert all(abs(r.t - r.g) <= 0.02 * r.g + 64 for r in rows)


def test_main_path_is_native(spark, sf):
    plan = queries.op3_mix(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


def test_documents_keep_their_texts(spark):
    rows = [(1, "a b c", "x", 9), (1, "a b c", "x", 9), (None, "d e", None, 8), (2, None, "y", 7), (3, "f " * 500, "y", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, TAKEN int")
    got = mixing.mix_documents(docs)
    assert got.columns == ["doc_id", "text", "source", "size", "source_size", "target", "taken"]
    key = lambda r: str(tuple(r[c] for c in ("doc_id", "size", "source_size", "target", "taken")))
    assert sorted(map(key, got.collect())) == sorted(map(key, mixing.mix(docs).collect()))
    assert sorted(str((r.doc_id, r.text, r.source)) for r in got.collect()) == sorted(str(r[:3]) for r in rows)
    assert mixing.mix_documents(docs.limit(0)).count() == 0
