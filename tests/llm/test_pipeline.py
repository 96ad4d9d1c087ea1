import os
import re

import numpy as np
import pytest

import corpus_pipeline as p
from zonering.llm import mixing, queries, secrets
from zonering.llm.common import shared_path
from tests.llm.test_decontaminate import brute as contaminated
from tests.llm.test_resemblance import brute_groups

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score int"


def staged(spark, docs, sf):
    out = [docs]
    for _, stage in p.STAGES:
        out.append(stage(spark, out[-1], sf))
    return out


def test_stages_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    tables = staged(spark, docs, sf)
    assert [n for n, _ in p.STAGES] == ["quality", "near_dedup", "decontaminate", "secrets", "mix"]
    assert all(t.columns == docs.columns for t in tables[:-1])
    raw, good, single, clean, hidden, mixed = ({r.doc_id: r for r in t.collect()} for t in tables)
    assert all(good[i] == raw[i] for i in good) and len(good) < len(raw)
    label = {r.doc_id: r.quality for r in queries.table(spark, sf, "labels").collect()}
    assert np.mean([(i in good) == bool(q) for i, q in label.items()]) > 0.97
    assert set(single) == set(brute_groups([(i, r.text) for i, r in good.items()]).values())
    items = [(r.item_id, r.text) for r in queries.table(spark, sf, "benchmark").collect()]
    hit = {i for i, _, n, _ in contaminated([(i, r.text) for i, r in single.items()], items) if n}
    assert set(clean) == set(single) - hit
    assert set(hidden) == set(clean)
    for i, r in hidden.items():
        assert r.n_chars == len(r.text) and not re.search("[0-9a-f]{16}", r.text)
        assert (r.text == clean[i].text) == (secrets.Scanner().scan([clean[i].text.encode()]) == [[]])
    assert set(mixed) == set(hidden) and all(mixed[i].text == r.text for i, r in hidden.items())
    plain = {r.doc_id: r for r in mixing.mix(tables[-2]).collect()}
    assert {i: (r.size, r.source_size, r.target, r.taken) for i, r in mixed.items()} == {i: (r.size, r.source_size, r.target, r.taken) for i, r in plain.items()}


def test_run_leaves_only_its_result(spark, sf):
    where = shared_path(spark, "x").removeprefix("file:").replace("//", "/").rsplit("/", 1)[0]
    before = set(os.listdir(where)) if os.path.isdir(where) else set()
    assert p.run(spark, sf).count() > 0
    assert [x.split("-")[0:2] for x in set(os.listdir(where)) - before] == [["stage", "mix"]]


def test_run_equals_its_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert sorted(map(str, p.run(spark, sf).collect())) == sorted(map(str, staged(spark, docs, sf)[-1].collect()))


@pytest.mark.parametrize("rows", [[], [(1, None, None, None, None, None), (2, "", "en", "a", 0, 1), (2, "", "en", "a", 0, 1), (None, "good text of words. Here it is, and more of it.", "en", "a", 47, 1), (3, "word " * 200_000, "de", None, 10**6, 2)]])
def test_odd_rows(spark, sf, rows):
    docs = spark.createDataFrame(rows, SCHEMA)
    for t in staged(spark, docs, sf)[1:-1]:
        assert t.columns == docs.columns and t.count() <= len(rows)
        assert {r.score for r in t.collect()} <= {r[-1] for r in rows}
    for _, stage in p.STAGES:
        stage(spark, docs, sf).collect()
