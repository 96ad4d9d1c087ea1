import base64
import hashlib

import pytest

from zonering.llm import common, queries, warc
from zonering.llm.common import shared_path

PAGES = [(1, "<p>a</p>"), (2, "<p>b</p>"), (5, "<p>a</p>"), (3, "<p>a</p>"), (4, None), (6, ""), (None, "<p>b</p>"), (7, "é" * 700_000), (8, "é" * 700_000), (5, "<p>a</p>"), (9, "WARC/1.1\r\n\r\nContent-Length: 9\r\n\r\n")]


def expected(pages, least=0):
    out = []
    for page, html in pages:
        b = (html or "").encode()
        first = max((p for p, h in pages if (h or "").encode() == b and p is not None), default=None)
        again = len(b) >= least and page != first
        out.append((page, "revisit" if again else "response", first if again else None, len(b), base64.b32encode(hashlib.sha1(b).digest()).decode()))
    return sorted(out, key=str)


@pytest.mark.parametrize("chunk, least", [(1000, 0), (300_000, 0), (100, 5)])
def test_round_trip(spark, chunk, least):
    path = shared_path(spark, "warc")
    warc.write_archive(spark.createDataFrame([(*p, 1) for p in PAGES], "page_id long, html string, chunk int"), path, least=least, chunk_bytes=chunk)
    got = sorted((tuple(r) for r in warc.read_archive(spark, path).collect()), key=str)
    assert got == expected(PAGES, least)
    assert all(len(r.data) <= chunk + 700 for r in spark.read.parquet(path).collect())


@pytest.mark.parametrize("hot", [1 << 17, 50])
def test_shuffled_join_of_many_copies(spark, monkeypatch, hot):
    look = warc.looked_up
    monkeypatch.setattr(warc, "looked_up", lambda *a: look(*a, max_rows=0))
    monkeypatch.setattr(common, "HOT_ROWS", hot)
    pages = [(i, f"same {i % 3}") for i in range(300)]
    path = shared_path(spark, "warc")
    warc.write_archive(spark.createDataFrame(pages, "page_id long, html string"), path)
    assert sorted((tuple(r) for r in warc.read_archive(spark, path).collect()), key=str) == expected(pages)


def test_ids_that_are_text(spark):
    pages = [("a b/é\r\n", "x"), ("", "y"), (None, "x"), ("z>", "x")]
    path = shared_path(spark, "warc")
    warc.write_archive(spark.createDataFrame(pages, "page_id string, html string"), path)
    got = {(r.page_id, r.record_type, r.refers_to) for r in warc.read_archive(spark, path, "string").collect()}
    assert got == {("a b/é\r\n", "revisit", "z>"), (None, "response", None), (None, "revisit", "z>"), ("z>", "response", None)}


def test_equal_sha1_alone_is_no_revisit(spark, monkeypatch):
    monkeypatch.setattr(warc.F, "sha1", lambda c: warc.F.substring(warc.F.sha2(c, 256), 1, 1))  # few values: most payloads share one
    shared = []
    look = warc.looked_up
    monkeypatch.setattr(warc, "looked_up", lambda big, small, *a: shared.append(small.collect()) or look(big, small, *a))
    pages = spark.createDataFrame([(i, f"text {i}") for i in range(100)], "page_id long, html string")
    with pytest.raises(Exception, match="do not have its payload's digest"):
        warc.write_archive(pages, shared_path(spark, "warc"))
    assert shared == [[]]


def test_archive_is_a_stream_of_records(spark):
    path = shared_path(spark, "warc")
    warc.write_archive(spark.createDataFrame(PAGES, "page_id long, html string"), path, chunk_bytes=1000)
    data, n = b"".join(warc.archive_bytes(spark, path)), 0
    while data:  # by the lengths that headers give
        head, _, rest = data.partition(b"\r\n\r\n")
        assert head.startswith(b"WARC/1.1\r\n")
        length = int(dict(x.split(b": ", 1) for x in head.split(b"\r\n")[1:])[b"Content-Length"])
        assert rest[length : length + 4] == b"\r\n\r\n"
        data, n = rest[length + 4 :], n + 1
    assert n == len(PAGES)


def test_damage_is_found(spark):
    path = shared_path(spark, "warc")
    warc.write_archive(spark.createDataFrame(PAGES, "page_id long, html string"), path, chunk_bytes=1000)
    from pyspark.sql import functions as F

    bad = shared_path(spark, "bad")
    spark.read.parquet(path).withColumn("data", F.when(F.col("chunk") == 3, F.expr("binary(repeat('x', 1000))")).otherwise(F.col("data"))).write.parquet(bad)
    with pytest.raises(Exception, match="does not have its digest"):
        warc.read_archive(spark, bad).collect()


def test_empty(spark):
    path = shared_path(spark, "warc")
    warc.write_archive(spark.createDataFrame([], "page_id long, html string"), path)
    assert warc.read_archive(spark, path).count() == 0
    assert queries.op9_warc.__name__ == "op9_warc"
