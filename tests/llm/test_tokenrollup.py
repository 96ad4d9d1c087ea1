import os

import pytest

from zonering.llm import queries, tokenrollup
from zonering.llm.common import shared_path

CHANGES = "op string, source string, lang string, tokenizer string, tokens long, old_tokens long"


def totals(r):
    return {(x.source, x.lang, x.tokenizer): (x.n_docs, x.n_tokens) for x in r.totals().collect()}


def test_batches(spark):
    r = tokenrollup.TokenRollup(spark, shared_path(spark, "rollup"))
    assert totals(r) == {}
    one = spark.createDataFrame([("insert", "a", "en", "v1", 10, None), ("insert", "a", "en", "v1", 10, None), ("insert", None, None, "v1", None, None), ("insert", "b", "de", "v1", 7, None)], CHANGES)
    two = spark.createDataFrame([("delete", "b", "de", "v1", 7, None), ("revise", "a", "en", "v1", 4, 10), ("insert", "a", "en", "v2", 5, None)], CHANGES)
    r.commit("1", one)
    assert totals(r) == {("a", "en", "v1"): (2, 20), (None, None, "v1"): (1, 0), ("b", "de", "v1"): (1, 7)}
    after = {("a", "en", "v1"): (2, 14), (None, None, "v1"): (1, 0), ("a", "en", "v2"): (1, 5)}
    for _ in range(3):
        r.commit("2", two)
        assert totals(r) == after
    r.commit("2", one)  # other changes under a committed name do nothing, and no file is touched
    assert totals(r) == after
    r.commit("3", one.limit(0))
    r.compact()
    assert totals(r) == after and r._state()[2] == ["folded-1"]
    r.commit("2", two)
    r.commit("4", two.where("op = 'insert'"))
    r.compact()
    r.compact()
    assert totals(r)[("a", "en", "v2")] == (2, 10) and r._state()[0] == 2


def test_unfinished_batches_do_not_count(spark):
    path = shared_path(spark, "rollup")
    r = tokenrollup.TokenRollup(spark, path)
    one = spark.createDataFrame([("insert", "a", "en", "v1", 10, None)], CHANGES)
    r.commit("1", one)
    r.commit("2", one)
    os.remove(path.removeprefix("file:") + "/batch-2/_SUCCESS")
    assert totals(r) == {("a", "en", "v1"): (1, 10)}
    r.commit("2", one)
    assert totals(r) == {("a", "en", "v1"): (2, 20)}


def test_unknown_op(spark):
    with pytest.raises(Exception, match="unknown op"):
        tokenrollup.signed(spark.createDataFrame([("drop", "a", "en", "v", 1, None)], CHANGES)).collect()


def test_counts(spark):
    df = spark.createDataFrame([(1, None, 3), (2, "", 3), (3, "a-b c é9", 3), (4, "w " * 300_000, 3)], "doc_id long, text string, tokens int")
    out = tokenrollup.pattern_counts(df, ["words-1", "parts-1"])
    got = {(r.doc_id, r.tokenizer): r.tokens for r in out.collect()}
    assert "text" not in out.columns
    assert got == {(1, "words-1"): 0, (1, "parts-1"): 0, (2, "words-1"): 0, (2, "parts-1"): 0, (3, "words-1"): 3, (3, "parts-1"): 5, (4, "words-1"): 300_000, (4, "parts-1"): 300_000}
    assert tokenrollup.pattern_counts(df.limit(0), ["words-1"]).count() == 0


def test_public_tokenizer(spark):
    tokenizers = pytest.importorskip("zonering._tokenizer_assets")
    import tiktoken  # noqa: F401

    path = tokenizers.path("byte_bpe_50k.tiktoken")
    df = spark.createDataFrame([(1, None), (2, "hello world hello"), (3, "é" * 50)], "doc_id long, text string")
    got = {r.doc_id: r.tokens for r in tokenrollup.bpe_counts(df, path, "bpe-1", tokenizers.PATTERN).collect()}
    assert got[1] == 0 and got[2] == 3 and 0 < got[3] <= 100


def test_query_equals_its_sql(spark, sf):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = sorted(map(str, con.execute(queries.SQL["op10_token_rollup"]).fetchall()))
    assert sorted(str(tuple(r)) for r in queries.op10_token_rollup(spark, sf).collect()) == want
