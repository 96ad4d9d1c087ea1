"""TIFF media columns: directories are walked, PackBits, LZW or deflate strips and tiles decoded, predictors undone; a row for each page.

``decode`` reads classic TIFF of either byte order with samples of 8 or 16 bits, one or more samples a pixel in one plane or
in planes of their own, strips or tiles, compression 1 (none), 5 (LZW), 8 or 32946 (deflate) and 32773 (PackBits),
predictor 1 or 2. ``encode`` writes what ``decode`` reads. Pixels of 16 bits are given with the low byte first. Directories that point back to one seen before end with an error instead of a loop.

A directory's claims are checked before anything is allocated: a page, strip or tile of more than ``max_page_bytes``
samples, or one with too few strips, is unreadable, and decoders stop at the bytes that a strip or tile may have.

Defined cases: null media give no page; a page that cannot be read gives one row with its number and the error's text, and
the pages after it are read; media that are no TIFF, or whose next directory cannot be found, give one with page null; repeated rows give their pages each; other columns go along, clashing ones are replaced.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import free_names, release

#: Fixed values of the format: tags, compressions, bytes of each field type.
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC, STRIP_OFFSETS, SAMPLES, ROWS_PER_STRIP, STRIP_BYTES, PLANAR, PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_OFFSETS, TILE_BYTES = 256, 257, 258, 259, 262, 273, 277, 278, 279, 284, 317, 322, 323, 324, 325
NONE, LZW, DEFLATE, OLD_DEFLATE, PACKBITS = 1, 5, 8, 32946, 32773
TYPES = {1: "B", 2: "s", 3: "H", 4: "I", 6: "b", 7: "s", 8: "h", 9: "i"}


#: The most bytes of samples that a page may claim.
MAX_PAGE_BYTES = 256 << 20


def packbits_decode(data: bytes, limit: int = MAX_PAGE_BYTES) -> bytes:
    """The bytes of a stream; it is left once limit bytes are there."""
    out, at, end, left = [], 0, len(data), limit
    while at < end and left > 0:
        n = data[at]
        if n < 128:
            out.append(data[at + 1 : at + 2 + n])
            left -= n + 1
            at += n + 2
        else:
            if n > 128:
                out.append(data[at + 1 : at + 2] * (257 - n))
                left -= 257 - n
            at += 2 if n > 128 else 1
    return b"".join(out)


def packbits_encode(data: bytes) -> bytes:
    """Runs of 3 or more equal bytes as repeats, all else literally."""
    if not data:
        return b""
    raw = np.frombuffer(data, np.uint8)
    edges = np.concatenate([[0], np.flatnonzero(raw[1:] != raw[:-1]) + 1, [len(raw)]])
    size = np.diff(edges)
    out, done = [], 0

    def literal(a, b):
        for i in range(a, b, 128):
            part = data[i : min(b, i + 128)]
            out.append(bytes([len(part) - 1]) + part)

    for k in np.flatnonzero(size >= 3).tolist():
        a, n = int(edges[k]), int(size[k])
        literal(done, a)
        done = a + n
        while n > 1:
            take = min(n, 128)
            out.append(bytes([257 - take, data[a]]))
            n -= take
        if n:
            out.append(bytes([0, data[a]]))
    literal(done, len(data))
    return b"".join(out)


def lzw_encode(data: bytes) -> bytes:
    """Codes of 9 to 12 bits, most significant bit first; the width grows a code early, as the format has it."""
    fresh = {bytes([i]): i for i in range(256)}
    table, nxt, width = dict(fresh), 258, 9
    acc, bits, out = 256, 9, bytearray()
    word = b""
    for i in range(len(data)):
        longer = word + data[i : i + 1]
        if longer in table:
            word = longer
            continue
        acc, bits = acc << width | table[word], bits + width
        table[longer] = nxt
        nxt += 1
        word = data[i : i + 1]
        if nxt == 512 or nxt == 1024 or nxt == 2048:
            width += 1
        elif nxt == 4094:
            acc, bits = acc << width | 256, bits + width
            table, nxt, width = dict(fresh), 258, 9
        if bits >= 512:
            rest = bits & 7
            out += (acc >> rest).to_bytes(bits >> 3, "big")
            acc, bits = acc & ((1 << rest) - 1), rest
    if word:
        acc, bits = acc << width | table[word], bits + width
        nxt += 1
        width += nxt in (512, 1024, 2048)
    acc, bits = acc << width | 257, bits + width
    pad = -bits % 8
    return bytes(out) + (acc << pad).to_bytes((bits + pad) >> 3, "big")


def lzw_decode(data: bytes, limit: int = MAX_PAGE_BYTES) -> bytes:
    """The bytes of a stream; it is left soon after limit bytes are there."""
    held, known = 0, 0
    fresh = [bytes([i]) for i in range(256)] + [b"", b""]
    table, width, word, out = list(fresh), 9, b"", []
    acc, bits, at = 0, 0, 0
    while True:
        if bits < width:
            part = data[at : at + 64]
            if len(out) - known > 256:
                held, known = held + sum(map(len, out[known:])), len(out)
            if not part or held >= limit:
                return b"".join(out)
            acc, bits, at = (acc & ((1 << bits) - 1)) << 8 * len(part) | int.from_bytes(part, "big"), bits + 8 * len(part), at + len(part)
            continue
        bits -= width
        code = acc >> bits & ((1 << width) - 1)
        if code < 256 or code > 257:
            if not word:
                new = table[code]
            else:
                n = len(table)
                if code < n:
                    new = table[code]
                elif code == n:
                    new = word + word[:1]
                else:
                    raise ValueError(f"LZW code {code} before it is known")
                table.append(word + new[:1])
                if n == 510 or n == 1022 or n == 2046:
                    width += 1
            out.append(new)
            word = new
        elif code == 257:
            return b"".join(out)
        else:
            table, width, word = list(fresh), 9, b""


def _unpack(how: int, data: bytes, limit: int) -> bytes:
    if how == NONE:
        return data
    if how == LZW:
        return lzw_decode(data, limit)
    if how in (DEFLATE, OLD_DEFLATE):
        return zlib.decompressobj().decompress(data, limit)
    if how == PACKBITS:
        return packbits_decode(data, limit)
    raise ValueError(f"compression {how} is not known")


def _pack(how: int, data: bytes) -> bytes:
    return {NONE: lambda x: x, LZW: lzw_encode, DEFLATE: lambda x: zlib.compress(x, 1), PACKBITS: packbits_encode}[how](data)


def directories(media: bytes):
    """Entries of each image directory in file order: tag to tuple of values."""
    order = {b"II*\0": "<", b"MM\0*": ">"}.get(media[:4])
    if order is None:
        raise ValueError("no TIFF")
    (at,), seen = struct.unpack_from(order + "I", media, 4), set()
    while at:
        if at in seen:
            raise ValueError("directories form a loop")
        seen.add(at)
        (n,) = struct.unpack_from(order + "H", media, at)
        entries = {}
        for i in range(n):
            tag, kind, count = struct.unpack_from(order + "HHI", media, at + 2 + 12 * i)
            if code := TYPES.get(kind):
                size = struct.calcsize(code) * count
                where = at + 10 + 12 * i if size <= 4 else struct.unpack_from(order + "I", media, at + 10 + 12 * i)[0]
                # values beyond the end of the file are (): pages that need them fail, and the walk goes on
                entries[tag] = struct.unpack_from(f"{order}{count}{code}", media, where) if where + size <= len(media) else ()
        yield entries
        (at,) = struct.unpack_from(order + "I", media, at + 2 + 12 * n)


def decode_page(media: bytes, d: dict, max_page_bytes: int = MAX_PAGE_BYTES):
    """The page of a directory's entries: (array of height x width x samples, compression, predictor)."""
    one = lambda tag, default=None: d[tag][0] if tag in d else default
    width, height, samples, how, predictor, planar = one(WIDTH), one(HEIGHT), one(SAMPLES, 1), one(COMPRESSION, 1), one(PREDICTOR, 1), one(PLANAR, 1)
    bits = set(d.get(BITS, (8,)))
    if width is None or height is None or bits not in ({8}, {16}) or planar not in (1, 2) or predictor not in (1, 2):
        raise ValueError("only samples of 8 or 16 bits, whole or with differences, are read")
    size = bits.pop() // 8
    stored, kind = np.dtype(f"{'<' if media[:2] == b'II' else '>'}u{size}"), np.dtype(f"<u{size}")
    planes, each = (samples, 1) if planar == 2 else (1, samples)
    tiled = TILE_OFFSETS in d
    w, h = (one(TILE_WIDTH), one(TILE_HEIGHT)) if tiled else (width, min(height, one(ROWS_PER_STRIP, height)))
    offsets, sizes = (d[TILE_OFFSETS], d[TILE_BYTES]) if tiled else (d[STRIP_OFFSETS], d[STRIP_BYTES])
    if min(width, height, samples, w, h) < 1 or max(width * height, w * h) * samples * size > max_page_bytes:
        raise ValueError(f"a page of {width} x {height} x {samples} samples in parts of {w} x {h} is empty or beyond the bound")
    across = -(-width // w)
    parts = across * -(-height // h)
    if min(len(offsets), len(sizes)) < parts * planes:
        raise ValueError("strips or tiles are missing")
    image = np.zeros((height, width, samples), kind)
    for plane in range(planes):
        for k in range(parts):
            y, x, at = k // across * h, k % across * w, plane * parts + k
            rows, cols = h if tiled else min(h, height - y), w
            n = rows * cols * each
            raw = _unpack(how, media[offsets[at] : offsets[at] + sizes[at]], n * size)
            if len(raw) < n * size:
                raise ValueError("a strip or tile is too short")
            part = np.frombuffer(raw, stored, n).reshape(rows, cols, each)
            if predictor == 2:
                part = np.cumsum(part, axis=1, dtype=kind)
            image[y : y + rows, x : x + cols, plane : plane + each] = part[: height - y, : width - x]
    return image, how, predictor


def decode(media: bytes):
    """Pages of a TIFF: (page, array of height x width x samples, compression, predictor)."""
    for page, d in enumerate(directories(media)):
        yield page, *decode_page(media, d)


def encode(pages, order: str = "<") -> bytes:
    """A TIFF of pages: (array of height x width [x samples] of 8 or 16 bits, compression, predictor, tile (width, height) or None, rows per strip[, planar: 2 for a plane for each sample])."""
    out = bytearray((b"II*\0" if order == "<" else b"MM\0*") + b"\0" * 4)
    link = 4
    for image, how, predictor, tile, strip, *planar in pages:
        image = np.asarray(image)
        kind = np.dtype(np.uint16 if image.dtype == np.uint16 else np.uint8)
        image = image.astype(kind, copy=False).reshape(*image.shape[:2], -1)
        height, width, samples = image.shape
        planar = planar[0] if planar else 1
        w, h = tile or (width, strip)
        offsets, sizes = [], []
        for plane in [image] if planar == 1 else [image[:, :, i : i + 1] for i in range(samples)]:
            for y in range(0, height, h):
                for x in range(0, width, w):
                    part = plane[y : y + h, x : x + w]
                    if tile:
                        part = np.pad(part, ((0, h - part.shape[0]), (0, w - part.shape[1]), (0, 0)))
                    if predictor == 2:
                        part = np.diff(part, axis=1, prepend=np.zeros((len(part), 1, part.shape[2]), kind))
                    data = _pack(how, np.ascontiguousarray(part, kind.newbyteorder(order)).tobytes())
                    offsets.append(len(out))
                    sizes.append(len(data))
                    out += data + b"\0" * (len(data) % 2)
        entries = [(WIDTH, 4, [width]), (HEIGHT, 4, [height]), (BITS, 3, [8 * kind.itemsize] * samples), (COMPRESSION, 3, [how]), (PHOTOMETRIC, 3, [1]), (SAMPLES, 3, [samples]), (PLANAR, 3, [planar]), (PREDICTOR, 3, [predictor])]
        entries += [(TILE_WIDTH, 4, [w]), (TILE_HEIGHT, 4, [h]), (TILE_OFFSETS, 4, offsets), (TILE_BYTES, 4, sizes)] if tile else [(STRIP_OFFSETS, 4, offsets), (ROWS_PER_STRIP, 4, [h]), (STRIP_BYTES, 4, sizes)]
        fields = []
        for tag, kind, values in sorted(entries):
            data = struct.pack(f"{order}{len(values)}{TYPES[kind]}", *values)
            if len(data) > 4:
                fields.append(struct.pack(order + "HHII", tag, kind, len(values), len(out)))
                out += data + b"\0" * (len(data) % 2)
            else:
                fields.append(struct.pack(order + "HHI", tag, kind, len(values)) + data.ljust(4, b"\0"))
        struct.pack_into(order + "I", out, link, len(out))
        out += struct.pack(order + "H", len(fields)) + b"".join(fields)
        link = len(out)
        out += b"\0" * 4
    return bytes(out)


def text_page(payload: bytes):
    """A payload of a multiple of 64 bytes as a page 64 samples wide. Its checksum deals out compression, layout and byte order."""
    image, kind = np.frombuffer(payload, np.uint8).reshape(-1, 64), zlib.crc32(payload)
    how = (DEFLATE, LZW, PACKBITS)[kind % 3]
    tile = (64, 64) if kind // 3 % 2 else None
    return (image, how, 2 if how == DEFLATE else 1, tile, 256), "<>"[kind // 6 % 2]


PAGE = [T.StructField("page", T.IntegerType()), T.StructField("width", T.LongType()), T.StructField("height", T.LongType()), T.StructField("samples", T.IntegerType()), T.StructField("bits", T.IntegerType()), T.StructField("compression", T.StringType()), T.StructField("mean", T.DoubleType()), T.StructField("pixels", T.BinaryType()), T.StructField("error", T.StringType())]
NAMES = {NONE: "none", LZW: "lzw", DEFLATE: "deflate", OLD_DEFLATE: "deflate", PACKBITS: "packbits"}
BATCH_BYTES = 8 << 20
UNREADABLE = (ValueError, struct.error, zlib.error, IndexError, KeyError, TypeError, ZeroDivisionError, OverflowError, MemoryError)


def _emit(schema: pa.Schema, rows: list[list], batch, picks: list[int], keep: int):
    """A batch of the picked rows' first columns and the new ones."""
    taken = [batch.column(i).take(pa.array(picks, pa.int64())) for i in range(keep)]
    made = [pa.array([r[i] for r in rows], schema.field(keep + i).type) for i in range(len(schema) - keep)]
    return pa.RecordBatch.from_arrays([*taken, *made], names=schema.names)


def _added(df: DataFrame, new: list[T.StructField]):
    """Spark and Arrow types of the new columns behind those of df but the last."""
    from pyspark.sql.pandas.types import to_arrow_schema

    kind = T.StructType([*df.schema.fields[:-1], *new])
    return kind, to_arrow_schema(kind)


def encode_texts(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs without text, with n_bytes and media: the text's UTF-8, padded to a positive multiple of 64, as a TIFF."""
    new = [T.StructField("n_bytes", T.LongType()), T.StructField("media", T.BinaryType())]
    out = free_names(docs, "n_bytes", "media", "__bytes").withColumn("__bytes", F.coalesce(F.col(text), F.lit("")).cast("binary")).drop(text)
    kind, arrow = _added(out, new)
    keep, limit = len(out.columns) - 1, BATCH_BYTES

    def run(batches):
        for batch in batches:
            rows, picks, held = [], [], 0
            for i in range(batch.num_rows):
                data = batch.column(keep)[i].as_py()
                page, order = text_page(data + b"\0" * (-len(data) % 64 if data else 64))
                rows.append([len(data), encode([page], order)])
                picks.append(i)
                held += len(data)
                if held >= limit or i + 1 == batch.num_rows:
                    yield _emit(arrow, rows, batch, picks, keep)
                    rows, picks, held = [], [], 0
            release()

    return out.mapInArrow(run, kind)


def decode_pages(df: DataFrame, media: str = "media", max_page_bytes: int = MAX_PAGE_BYTES) -> DataFrame:
    """df with a row for each page of its TIFF column: page, width, height, samples, bits, compression, mean, pixels, error."""
    out = free_names(df, *[f.name for f in PAGE], "__bytes").withColumn("__bytes", F.col(media))
    kind, arrow = _added(out, PAGE)
    keep, limit = len(out.columns) - 1, BATCH_BYTES

    def run(batches):
        for batch in batches:
            rows, picks, held = [], [], 0
            for i in range(batch.num_rows):
                data = batch.column(keep)[i].as_py()
                if data is not None:
                    try:
                        for page, d in enumerate(directories(data)):
                            try:
                                image, how, _ = decode_page(data, d, max_page_bytes)
                                rows.append([page, image.shape[1], image.shape[0], image.shape[2], 8 * image.itemsize, NAMES[how], float(image.mean()) if image.size else 0.0, image.tobytes(), None])
                                held += image.nbytes
                            except UNREADABLE as e:
                                rows.append([page, *[None] * (len(PAGE) - 2), f"{type(e).__name__}: {e}"])
                            picks.append(i)
                            if held >= limit:
                                yield _emit(arrow, rows, batch, picks, keep)
                                rows, picks, held = [], [], 0
                    except UNREADABLE as e:  # no further directory can be found
                        rows.append([*[None] * (len(PAGE) - 1), f"{type(e).__name__}: {e}"])
                        picks.append(i)
            yield _emit(arrow, rows, batch, picks, keep)
            rows, picks = [], []
            release()

    return out.mapInArrow(run, kind)
