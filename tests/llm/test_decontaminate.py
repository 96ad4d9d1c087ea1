import hashlib
import random
import re

import pytest
from hypothesis import given
from hypothesis import strategies as st

from zonering.llm import decontaminate as d
from zonering.llm import queries

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(text):
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def brute(docs, items, n=10):
    out = []
    for i, text in docs:
        w, hit, found = words(text), set(), set()
        for item, passage in items:
            p = words(passage)
            size = min(n, len(p))
            windows = {tuple(p[k : k + size]) for k in range(len(p) - size + 1)} if p else set()
            for k in range(len(w) - size + 1) if p else ():
                if tuple(w[k : k + size]) in windows:
                    hit.update(range(k, k + size))
                    found.add("" if item is None else str(item))
        out.append((i, len(w), len(hit), sorted(found)))
    return sorted(out, key=str)


def rows(df):
    return sorted(((r.doc_id, r.n_words, r.n_hit, list(r.hit_items)) for r in df.collect()), key=str)


@given(st.text())
def test_words(text):
    assert [w.decode() for part in d.words_of(text.encode()) for w in part] == words(text)


def tables(spark):
    rng = random.Random(3)
    vocabulary = ["ab", "cd", "ef", "É", "x1", "Gh"]
    passage = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    items = [(k, passage(n)) for k, n in enumerate([30, 12, 10, 3, 1, 0, 25])] + [(7, None), (None, passage(14)), (1, passage(12)), (2, "..!")]
    docs = [(i, passage(rng.randrange(0, 40)) + ". " + (rng.choice(items)[1] or "") + "\n" + passage(5)) for i in range(60)]
    docs += [(100, None), (101, ""), (102, "...,"), (103, docs[0][1]), (0, docs[0][1]), (None, docs[1][1]), (104, "zz " * 400_000 + items[0][1] + " zz" * 10)]
    return docs, items, spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")


def test_against_brute_force(spark):
    docs, items, dd, bb = tables(spark)
    assert rows(d.scan_contamination(dd, bb)) == brute(docs, items)
    assert rows(d.scan_contamination(dd, bb, n=4)) == brute(docs, items, 4)


def test_blocks_of_the_benchmark_add_up(spark):
    docs, items, dd, bb = tables(spark)
    assert rows(d.scan_contamination(dd, bb, block_bytes=60)) == brute(docs, items)


def test_repeated_and_long_items_spread_over_blocks(spark):
    rng = random.Random(4)
    long = " ".join(f"w{rng.randrange(300)}" for _ in range(4000))
    items = [(k, "one two three four five six seven eight nine ten eleven") for k in range(50)] + [(99, long)]
    docs = [(0, items[0][1]), (1, long[3000:9000]), (2, "x " + long[-90:]), (3, "nothing of it")]
    bb = spark.createDataFrame(items, "item_id long, text string")
    held = d.pieces(bb, 10, "item_id", "text", 2000).collect()
    assert max(len(r.t) for r in held) < 400 and len({int(r.b * 4) for r in held if r.i != "99"}) == 4
    dd = spark.createDataFrame(docs, "doc_id long, text string")
    assert rows(d.scan_contamination(dd, bb, block_bytes=8000)) == brute(docs, items)


def test_hashes_that_meet_are_drawn_anew(monkeypatch):
    real, seeds = d.rolled, []

    def poor(values, size):
        seeds.append(size)
        return real(values, size) * (len(seeds) > 1)  # at first, all windows have one hash

    monkeypatch.setattr(d, "rolled", poor)
    index = d.WindowIndex([("a", b"p q r s"), ("b", b"q r s t q r s")], 3)
    hashes, windows, offsets, owned, _ = index.by_size[3]
    assert len(seeds) == 2
    word = {v: k for k, v in index.vocabulary.items()}
    held = {b" ".join(word[x] for x in w): [index.item_ids[k] for k in owned[a:b]] for w, a, b in zip(windows.tolist(), offsets, offsets[1:])}
    assert held == {b"p q r": ["a"], b"q r s": ["a", "b"], b"r s t": ["b"], b"s t q": ["b"], b"t q r": ["b"]}


def test_documents_and_spans(spark):
    docs, items, dd, bb = tables(spark)
    dirty = {(r[0], r[2] > 0) for r in brute(docs, items)}
    kept = d.decontaminate(dd, bb)
    assert kept.columns == ["doc_id", "text"]
    assert sorted(str(r.doc_id) for r in kept.collect()) == sorted(str(i) for i, t in docs if (i, False) in dirty)
    cut = d.decontaminate(dd, bb, mode="spans")
    assert cut.count() == len(docs)
    assert {r.doc_id: r.text for r in cut.collect()}[102] == "...,"
    with pytest.raises(ValueError):
        d.decontaminate(dd, bb, mode="nothing")


def test_cut_runs():
    assert d.cut_runs(b"Ab, cd ef. Gh!", [1, 3]).decode() == "Ab, . Gh!"
    assert d.cut_runs(b"Ab cd", [0, 2]).decode() == ""


def test_clashing_columns_and_empty_tables(spark):
    dd = spark.createDataFrame([(1, "a b", "x", 5)], "doc_id long, text string, N_HIT string, n_words int")
    none = spark.createDataFrame([], "item_id long, text string")
    r = d.scan_contamination(dd, none).first()
    assert (r.n_words, r.n_hit, r.contaminated) == (2, 0, False)
    assert d.scan_contamination(dd.limit(0), none).count() == 0
    for mode in ("documents", "spans"):
        assert [tuple(r) for r in d.decontaminate(dd, none, mode).collect()] == [(1, "a b", "x", 5)]


def test_query(spark, sf):
    got = {r.doc_id: r for r in queries.op1_decontaminate(spark, sf).collect()}
    docs = [(r.doc_id, r.text) for r in queries.table(spark, sf, "documents").collect()]
    items = [(r.item_id, r.text) for r in queries.table(spark, sf, "benchmark").collect()]
    for i, n, hit, found in brute(docs, items):
        assert (got[i].n_words, got[i].n_hit, got[i].n_items, got[i].items_sha256) == (n, hit, len(found), hashlib.sha256(",".join(found).encode()).hexdigest())
