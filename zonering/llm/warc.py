"""WARC archives as a table of chunks: (record, chunk, last, data), at most ``chunk_bytes`` of a payload in each row.

A record's bytes, its header, payload and closing line ends, are its chunks' data one after the other; an archive file
is the chunks of all records, likewise. Payloads are cut where they are read, before they leave the JVM, so the writer
gets chunk after chunk, as the reader does; both carry digests from chunk to chunk, and neither has a whole record in
memory. Equal payloads of at least ``least`` bytes are stored once: by the record with the largest id; the others are
revisit records that refer to it. Equal means of equal length, SHA-1 and SHA-256. Readers parse the stored headers,
count and digest the stored payload and hold it against the header.

Defined cases: null payloads are empty; a null id is the smallest, and written as an empty string; ids of other types
than numbers are written percent-encoded; rows of equal id and payload are each a record, all of them responses if they
have the largest id; an empty table gives an empty archive; only the id and payload columns are read, so no name clashes.
"""

from __future__ import annotations

import base64
import hashlib
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import looked_up, shared_table

CHUNK_BYTES = 256 << 10
CHUNKS = "record string, chunk long, last boolean, data binary"
RECORDS = "page_id string, record_type string, refers_to string, payload_bytes long, payload_digest string"


def record_header(kind: str, page: str, record: str, length: int, digest: str, stored: int, refers: str) -> bytes:
    """A record's header lines; stored: bytes of the block, length: bytes of the full payload."""
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:x-record:{record}>", "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Target-URI: urn:x-page:{page}", f"WARC-Payload-Digest: sha1:{digest}", f"X-Payload-Length: {length}"]
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:x-page:{refers}>"]
    return "\r\n".join([*lines, f"Content-Length: {stored}", "", ""]).encode()


def _base32(digest) -> str:
    return base64.b32encode(digest.digest()).decode()


def _write(flush_bytes: int):
    """mapInArrow function over the slices of payloads in order: (page, kind, refers, key, length, task, number, slices, data)."""

    def run(batches):
        row, record, out, held, digest = 0, "", [], 0, None
        for batch in batches:
            for i in range(batch.num_rows):
                page, kind, refers, key, length, task, number, slices = (c[i].as_py() for c in batch.columns[:-1])
                cell = batch.columns[-1][i]
                data = (cell.as_buffer() if cell.is_valid else None) or b""
                if number == 0:
                    record, row, digest = f"{task}-{row}", row + 1, hashlib.sha1()
                last = number + 1 == slices
                digest.update(data)
                data = bytes(data)
                if last and kind == "response" and digest.hexdigest() != key:
                    raise ValueError(f"record {record}: its slices do not have its payload's digest")
                if number == 0:
                    base32 = base64.b32encode(bytes.fromhex(key)).decode()
                    stored = length if kind == "response" else 0
                    data = record_header(kind, quote(page or "", safe=""), record, length, base32, stored, quote(refers or "", safe="")) + (data if stored else b"")
                out.append((record, number, last, data + b"\r\n\r\n" if last else data))
                held += len(data)
                if held >= flush_bytes:
                    yield rows(out)
                    out, held = [], 0
        yield rows(out)

    def rows(out):
        kinds = (pa.string(), pa.int64(), pa.bool_(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in enumerate(kinds)], names=["record", "chunk", "last", "data"])

    return run


def write_archive(pages: DataFrame, path: str, id_col: str = "page_id", payload: str = "html", least: int = 0, chunk_bytes: int = CHUNK_BYTES) -> None:
    """Writes the archive of pages to path, a chunk table in Parquet."""
    rows = pages.select(F.col(id_col).alias("page"), F.coalesce(F.col(payload).cast("binary"), F.lit(b"")).alias("payload"))
    rows = rows.withColumns({"key": F.sha1("payload"), "strong": F.sha2("payload", 256), "length": F.length("payload").cast("long")})
    keys = ["length", "key", "strong"]
    shared = rows.where(F.col("length") >= least).groupBy(*keys).agg(F.max("page").alias("first"), F.count("*").alias("n")).where("n > 1")
    # payloads that are there once need no partner
    rows = looked_up(rows, shared_table(shared, "payloads"), keys, "n")
    again = F.col("first").isNotNull() & ~F.col("page").eqNullSafe(F.col("first"))
    rows = rows.withColumn("kind", F.when(again, F.lit("revisit")).otherwise(F.lit("response")))
    # a revisit stores nothing of its payload, so none is sent
    slices = F.when(again, F.lit(1)).otherwise(F.greatest(F.lit(1), F.ceil(F.col("length") / chunk_bytes))).cast("int")
    rows = rows.withColumn("slices", slices).withColumn("number", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)))
    rows = rows.select(
        F.col("page").cast("string").alias("page"), "kind", F.when(again, F.col("first").cast("string")).alias("refers"), "key", "length", F.spark_partition_id().alias("task"), "number", "slices",
        F.when(~again, F.substring("payload", F.col("number") * chunk_bytes + 1, F.lit(chunk_bytes))).alias("data"),
    )
    rows.mapInArrow(_write(16 * chunk_bytes), CHUNKS).write.option("compression", "zstd").parquet(path)


def _parse(batches):
    """mapInArrow function over chunks, those of a record one after the other."""

    def finish():
        if head is None or left:
            raise ValueError(f"record {now} is cut off")
        if head["warc-type"] == "response" and _base32(digest) != head["warc-payload-digest"].removeprefix("sha1:"):
            raise ValueError(f"record {now}: its payload does not have its digest")
        page, refers = (head.get(k, "").removeprefix("<").removeprefix("urn:x-page:").removesuffix(">") for k in ("warc-target-uri", "warc-refers-to"))
        return unquote(page) if page else None, head["warc-type"], unquote(refers) if refers else None, int(head["x-payload-length"]), head["warc-payload-digest"].removeprefix("sha1:")

    now, head, left, digest = None, None, 0, hashlib.sha1()
    for batch in batches:
        out = []
        for record, last, data in zip(batch.column("record").to_pylist(), batch.column("last").to_pylist(), batch.column("data")):
            view = memoryview(data.as_buffer())
            if record != now:  # a record's header is in its first chunk
                end = bytes(view).index(b"\r\n\r\n") if len(view) <= CHUNK_BYTES * 2 else bytes(view[:65536]).index(b"\r\n\r\n")
                lines = bytes(view[:end]).decode().split("\r\n")
                head = {k.lower(): v for k, v in (x.split(": ", 1) for x in lines[1:])}
                now, left, digest, view = record, int(head["content-length"]), hashlib.sha1(), view[end + 4 :]
            part = view[: min(left, len(view))]
            digest.update(part)
            left -= len(part)
            if last:
                out.append(finish())
        kinds = (pa.string(), pa.string(), pa.string(), pa.int64(), pa.string())
        yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in enumerate(kinds)], names=["page_id", "record_type", "refers_to", "payload_bytes", "payload_digest"])


def read_archive(spark, path: str, id_type: str = "long") -> DataFrame:
    """(page_id, record_type, refers_to, payload_bytes, payload_digest) of each record of the archive, ids in the type they had."""
    chunks = spark.read.schema(CHUNKS).parquet(path)
    whole = chunks.where("chunk = 0 and last")
    parts = chunks.where("not (chunk = 0 and last)").repartition("record").sortWithinPartitions("record", "chunk")
    return whole.mapInArrow(_parse, RECORDS).union(parts.mapInArrow(_parse, RECORDS)).withColumns({c: F.col(c).cast(id_type) for c in ("page_id", "refers_to")})


def archive_bytes(spark, path: str):
    """The archive's bytes as a stream of chunks in record order, for a sink of one's own."""
    for row in spark.read.schema(CHUNKS).parquet(path).orderBy("record", "chunk").select("data").toLocalIterator():
        yield bytes(row.data)
