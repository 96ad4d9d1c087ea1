import hashlib
import struct
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from zonering.llm import queries, tiff

DATA = st.one_of(st.binary(max_size=3000), st.lists(st.tuples(st.integers(0, 3), st.integers(1, 300)), max_size=20).map(lambda runs: b"".join(bytes([b]) * n for b, n in runs)))


@given(DATA)
def test_packbits(data):
    assert tiff.packbits_decode(tiff.packbits_encode(data)) == data


@given(DATA)
def test_lzw(data):
    assert tiff.lzw_decode(tiff.lzw_encode(data)) == data


@pytest.mark.parametrize("n", [0, 1, 253, 254, 255, 256, 509, 510, 511, 765, 1791, 3836, 3837, 3838, 3839, 20_000, 200_000])
def test_lzw_at_width_changes(n):
    data = np.random.default_rng(n).integers(0, 256, n, np.uint8).tobytes()
    assert tiff.lzw_decode(tiff.lzw_encode(data)) == data
    text = (b"the quick brown fox " * (n // 20 + 1))[:n]
    assert tiff.lzw_decode(tiff.lzw_encode(text)) == text


def test_known_streams():
    """The examples that the format's own description works out."""
    assert tiff.packbits_decode(bytes.fromhex("FEAA0280002AFDAA0380002A22F7AA")) == bytes.fromhex("AAAAAA80002AAAAAAAAA80002A22AAAAAAAAAAAAAAAAAAAA")
    codes = [256, 7, 258, 8, 8, 258, 6, 257]
    bits = "".join(f"{c:09b}" for c in codes)
    data = int(bits.ljust(-(-len(bits) // 8) * 8, "0"), 2).to_bytes(-(-len(bits) // 8), "big")
    assert tiff.lzw_decode(data) == bytes([7, 7, 7, 8, 8, 7, 7, 6])
    assert tiff.lzw_encode(bytes([7, 7, 7, 8, 8, 7, 7, 6])) == data


@settings(deadline=None)
@given(st.integers(1, 40), st.integers(1, 40), st.sampled_from([1, 3]), st.sampled_from([tiff.NONE, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS]), st.sampled_from([1, 2]), st.sampled_from([None, (16, 16), (16, 32)]), st.integers(1, 50), st.sampled_from("<>"))
def test_round_trip(height, width, samples, how, predictor, tile, strip, order):
    pages = [np.random.default_rng(k).integers(0, 5, (height + k, width, samples), np.uint8) for k in range(2)]
    media = tiff.encode([(p, how, predictor, tile, strip) for p in pages], order)
    got = list(tiff.decode(media))
    assert [g[0] for g in got] == [0, 1] and all((g[1] == p).all() and g[2:] == (how, predictor) for g, p in zip(got, pages))


@settings(deadline=None)
@given(st.integers(1, 40), st.integers(1, 40), st.sampled_from([1, 3]), st.sampled_from([tiff.NONE, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS]), st.sampled_from([1, 2]), st.sampled_from([None, (16, 32)]), st.integers(1, 50), st.sampled_from("<>"), st.sampled_from([1, 2]), st.sampled_from([np.uint8, np.uint16]))
def test_round_trip_of_wide_samples_and_planes(height, width, samples, how, predictor, tile, strip, order, planar, kind):
    image = np.random.default_rng(height * 41 + width).integers(0, np.iinfo(kind).max, (height, width, samples), kind, endpoint=True)
    media = tiff.encode([(image, how, predictor, tile, strip, planar)], order)
    ((_, got, *rest),) = tiff.decode(media)
    assert (got == image).all() and got.itemsize == image.itemsize and rest == [how, predictor]


def test_damage(spark):
    good = tiff.encode([(np.zeros((4, 4), np.uint8), tiff.DEFLATE, 1, None, 4)])
    loop = bytearray(good)
    loop[-4:] = loop[4:8]
    df = spark.createDataFrame([(1, good, 5), (2, b"", 5), (3, None, 5), (4, good[:40], 5), (5, bytes(loop), 5), (1, good, 5), (6, b"II*\0\0\0\0\0", 5)], "id int, media binary, page int")
    rows = tiff.decode_pages(df).collect()
    assert sorted((r.id, r.page) for r in rows if r.error is None) == [(1, 0), (1, 0), (5, 0)]
    assert sorted(r.id for r in rows if r.error) == [2, 4, 5]
    assert tiff.decode_pages(df.limit(0)).count() == 0


def test_pages_after_an_unreadable_one(spark):
    pages = [(np.full((4, 4 + k), k, np.uint8), tiff.NONE, 1, None, 4) for k in range(4)]
    media = bytearray(tiff.encode(pages))
    wide, far = (media.index(struct.pack("<HHI", tag, kind, 1), at) for tag, kind, at in ((tiff.BITS, 3, 0), (tiff.STRIP_OFFSETS, 4, 0)))
    wide = media.index(struct.pack("<HHI", tiff.BITS, 3, 1), wide + 1)  # the second page claims 32 bits
    struct.pack_into("<H", media, wide + 8, 32)
    far = media.index(struct.pack("<HHI", tiff.STRIP_OFFSETS, 4, 1), media.index(struct.pack("<HHI", tiff.STRIP_OFFSETS, 4, 1), far + 1) + 1)
    struct.pack_into("<II", media, far + 4, 9, 1 << 30)  # the third page's offsets lie beyond the end
    rows = sorted(tiff.decode_pages(spark.createDataFrame([(1, bytes(media))], "id int, media binary")).collect(), key=lambda r: r.page)
    assert [(r.page, r.width, r.mean, r.error is None) for r in rows] == [(0, 4, 0.0, True), (1, None, None, False), (2, None, None, False), (3, 7, 3.0, True)]


def claim(media: bytes, *changes) -> bytes:
    """media whose first directory says something else: (tag, kind, value)."""
    out = bytearray(media)
    for tag, kind, value in changes:
        struct.pack_into("<I", out, media.index(struct.pack("<HHI", tag, kind, 1)) + 8, value)
    return bytes(out)


def test_hostile_headers(spark):
    good = tiff.encode([(np.ones((4, 4), np.uint8), tiff.DEFLATE, 1, None, 4)])
    bomb = tiff.encode([(np.zeros((4000, 4000), np.uint8), tiff.DEFLATE, 1, None, 4000)])
    tiled = tiff.encode([(np.ones((16, 16), np.uint8), tiff.LZW, 1, (16, 16), 1)])
    media = [
        claim(good, (tiff.WIDTH, 4, 3_000_000), (tiff.HEIGHT, 4, 3_000_000)),
        claim(good, (tiff.HEIGHT, 4, 1 << 31), (tiff.ROWS_PER_STRIP, 4, 1)),
        claim(good, (tiff.HEIGHT, 4, 0)),
        claim(good, (tiff.SAMPLES, 3, 65535), (tiff.WIDTH, 4, 1 << 20)),
        claim(bomb, (tiff.WIDTH, 4, 4), (tiff.HEIGHT, 4, 4), (tiff.ROWS_PER_STRIP, 4, 4)),  # 16 MB in a strip for 16 bytes: these are read, no more
        claim(tiled, (tiff.TILE_WIDTH, 4, 1 << 30), (tiff.TILE_HEIGHT, 4, 1 << 30)),
        good,
    ]
    rows = {r.id: r for r in tiff.decode_pages(spark.createDataFrame(list(enumerate(media)), "id int, media binary")).collect()}
    assert sorted(i for i, r in rows.items() if r.error is None) == [4, 6] and all(r.page == 0 for r in rows.values())
    assert (rows[4].width, rows[4].height, bytes(rows[4].pixels)) == (4, 4, b"\0" * 16)
    small = tiff.decode_pages(spark.createDataFrame([(1, bomb)], "id int, media binary"), max_page_bytes=1 << 20).collect()
    assert len(small) == 1 and "beyond the bound" in small[0].error


def test_decoders_stop_at_the_limit():
    data = b"\0" * 3_000_000
    assert len(tiff.packbits_decode(tiff.packbits_encode(data), 1000)) < 1200
    assert 1000 <= len(tiff.lzw_decode(tiff.lzw_encode(data), 1000)) < 1_000_000


def test_texts(spark):
    texts = [None, "", "a" * 64, "a" * 65, "é" * 32, "x y\n" * 300_000, "a" * 64]
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, media int")
    rows = {r.doc_id: r for r in tiff.decode_pages(tiff.encode_texts(df)).collect()}
    for i, t in enumerate(texts):
        b = (t or "").encode()
        assert (rows[i].n_bytes, bytes(rows[i].pixels)) == (len(b), b + b"\0" * (-len(b) % 64 if b else 64))
    assert rows[2].media == rows[6].media


def test_query(spark, sf):
    text = {r.doc_id: r.text for r in queries.table(spark, sf, "documents").collect()}
    rows = queries.op5_tiff(spark, sf).collect()
    assert len(rows) == len(text) and len({r.feature.split()[1] for r in rows}) == 3
    for r in rows:
        b = text[r.doc_id].encode()
        p = b + b"\0" * (-len(b) % 64 if b else 64)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
