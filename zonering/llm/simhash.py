"""SimHash near-duplicates with pigeonring filtering.

A text's fingerprint has a bit set where over half of its shingles' XXH64 values (seed 42) have it. Two fingerprints
link at ``distance`` or fewer differing bits, by default 3, of shingles of 3 words. Their 64 bits stand on a ring of 8
segments. If they differ in d bits or fewer, some segment starts a chain whose first k segments together differ in at
most dk/8 bits, for each k: so as many segments as that rounds to no bit are equal, and of as many more as it rounds to
one, one half is equal, too (for 3 bits: two segments, and half of the next three, 28 bits in all).
Equal fingerprints are one row from the start. Each gets 16 keys (8 starts x 2 halves); fingerprints that
share a key are candidates, pruned by the chain's remaining budgets before the full distance is counted. The wider the
distance, the shorter the keys: 40 bits for 2, 28 for 3, 16 for 4 and 5, 12 for 6 and 7.

A key that many share is dealt into chunks by hash, and each two chunks meet in a task of their own. Each task returns
the edges of a spanning forest, never its pairs, so that output is linear in what came in and no link is lost.

Defined cases: null, empty and blank texts have fingerprint zero and link like any other; fewer than 3 words are one
shingle; repeated rows link; null ids have fingerprints but never become a component's id unless all its ids are null;
clashing columns are replaced; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_broadcast, computed, free_names, looked_up, release, shared_table, utf8
from .graph import components, least_of, spanning

SHINGLE, SEED, DISTANCE, SEGMENTS = 3, 42, 3, 8
CHUNK = 384
#: Ids that may be broadcast.
SENT_IDS = 1 << 20


def fingerprint(data: bytes, k: int = SHINGLE, seed: int = SEED) -> int:
    """The 64-bit fingerprint of a whole text, a bounded number of shingles at a time."""
    text = b" ".join(data.lower().split())
    if not text:
        return 0
    gaps = np.flatnonzero(np.frombuffer(text, np.uint8) == 32)
    starts, ends = np.concatenate([[0], gaps + 1]), np.concatenate([gaps, [len(text)]])
    starts, ends = starts[: max(1, len(starts) - k + 1)], ends[min(k, len(ends)) - 1 :]
    f, ones = xxhash.xxh64_intdigest, np.zeros(64, np.int64)
    for at in range(0, len(starts), 255 * 64):
        s, e = starts[at : at + 255 * 64].tolist(), ends[at : at + 255 * 64].tolist()
        h = np.fromiter((f(text[a:b], seed) for a, b in zip(s, e)), np.uint64, len(s))
        bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        for i in range(0, len(bits), 255):
            ones += bits[i : i + 255].sum(axis=0, dtype=np.uint8)
    return int(np.packbits(2 * ones > len(starts), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, text: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """docs without text, with the long ``fp`` (the fingerprint's 64 bits)."""

    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for batch in texts:
            yield pa.array(np.array([fingerprint(x.as_py() or b"", shingle) for x in utf8(batch)], np.uint64).view(np.int64))
            release()

    return free_names(docs, "fp").withColumn("fp", computed(run, "long")(text)).drop(text)


def chain_shape(distance: int) -> tuple[int, int]:
    """Segments of a chain that must be equal, and those up to which at most one bit may differ."""
    if not 0 <= distance < SEGMENTS:
        raise ValueError(f"distance: 0 to {SEGMENTS - 1}; with more, no segment need be equal")
    upto = lambda budget: max(k for k in range(1, SEGMENTS + 1) if k * distance // SEGMENTS <= budget)
    return upto(0), upto(1)


def chain_keys(fp: str = "fp", distance: int = DISTANCE):
    """Array of the keys: start and half in the four high bits, the segments from the start on that must be equal, and half of those after them."""
    equal, loose = chain_shape(distance)
    half_bits, keys = 4 * (loose - equal), []
    for start in range(SEGMENTS if distance else 0):  # without any distance, only equal fingerprints link
        turned = F.col(fp) if not start else F.shiftrightunsigned(fp, 8 * start).bitwiseOR(F.shiftleft(fp, 64 - 8 * start))
        exact = turned.bitwiseAND(F.lit((1 << 8 * equal) - 1))
        for half in (0, 1):
            part = F.shiftrightunsigned(turned, 8 * equal + half_bits * half).bitwiseAND(F.lit((1 << half_bits) - 1))
            keys.append(F.shiftleft(F.lit(2 * start + half).cast("long"), 60).bitwiseOR(F.shiftleft(exact, half_bits)).bitwiseOR(part))
    return F.array(*keys).cast("array<bigint>")


def linked(values: np.ndarray, start: int, distance: int = DISTANCE) -> np.ndarray:
    """Which of the values link, as a matrix; start is the segment their chain begins with."""
    v = values.view(np.uint64)
    if start:
        v = (v >> np.uint64(8 * start)) | (v << np.uint64(64 - 8 * start))
    _, loose = chain_shape(distance)
    x = v[:, None] ^ v[None, :]
    mask = np.uint64((1 << 8 * loose) - 1)
    on = np.bitwise_count(x & mask) <= loose * distance // SEGMENTS
    i, j = np.nonzero(on)
    left = x[i, j]
    for k in range(loose + 1, SEGMENTS + 1):  # chains grow by a segment, and what breaks its budget goes
        keep = np.bitwise_count(left & np.uint64((1 << 8 * k) - 1)) <= k * distance // SEGMENTS
        i, j, left = i[keep], j[keep], left[keep]
    out = np.zeros_like(on)
    out[i, j] = True
    np.fill_diagonal(out, False)
    return out


def _forests(distance: int):
    """Spanning forests of the candidates of each row (key, members)."""

    def run(batches):
        for batch in batches:
            edges = []
            for key, members in zip(batch.column(0).to_pylist(), batch.column(1)):
                v = np.unique(members.values.to_numpy())
                edges += ((int(v[a]), int(v[b])) for a, b in spanning(linked(v, (key >> 61) & 7, distance)))
            yield pa.RecordBatch.from_arrays([pa.array([e[i] for e in edges], pa.int64()) for i in (0, 1)], names=["a", "b"])

    return run


def link_forest(fps: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """Edges (a, b) between distinct fingerprints (column fp), enough of them to connect all that links connect."""
    keyed = fps.select("fp", F.explode(chain_keys("fp", distance)).alias("key"))
    shared = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").withColumn("chunks", F.ceil(F.col("n") / CHUNK).cast("int"))
    dealt = looked_up(keyed, shared_table(shared, "keys"), ["key"], "n").where("chunks IS NOT NULL")
    dealt = dealt.groupBy("key", "chunks", F.pmod(F.xxhash64("fp"), "chunks").alias("chunk")).agg(F.collect_list("fp").alias("m"))
    meet = F.when(F.col("chunks") == 1, F.array(F.struct(F.lit(0).alias("i"), F.lit(0).alias("j")))).otherwise(
        F.transform(F.filter(F.sequence(F.lit(0), F.col("chunks") - 1), lambda o: o != F.col("chunk")), lambda o: F.struct(F.least(o, F.col("chunk").cast("int")).alias("i"), F.greatest(o, F.col("chunk").cast("int")).alias("j")))
    )
    apart = dealt.where("chunks > 1").select("key", F.explode(meet).alias("at"), "m").groupBy("key", "at").agg(F.flatten(F.collect_list("m")).alias("m"))
    return dealt.where("chunks = 1").select("key", "m").union(apart.select("key", "m")).mapInArrow(_forests(distance), "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", shingle: int = SHINGLE, distance: int = DISTANCE) -> DataFrame:
    """(id, fp, component_id) for each row of docs; component_id: the least id that links reach."""
    rows = shared_table(fingerprints(docs.select(id_col, text), text, shingle), "fingerprints")
    fps = shared_table(rows.groupBy("fp").agg(F.min(id_col).alias("least"), F.count("*").alias("rows")), "distinct")
    roots = shared_table(components(link_forest(fps, distance)), "roots")
    classes = least_of(fps.withColumnRenamed("fp", "node"), roots)
    return looked_up(rows, classes.withColumnRenamed("node", "fp"), ["fp"], "rows").select(id_col, "fp", "component_id")


def keep_least(docs: DataFrame, found: DataFrame, id_col: str) -> DataFrame:
    """The rows of docs whose id is their component's in found (id, component_id), one row for each id; rows without an id stay.

    What goes is told by ids alone, sent along if a count shows them to be few; otherwise docs are shuffled once.
    """
    per = found.groupBy(id_col).agg(F.max(F.col(id_col) == F.col("component_id")).alias("keep"), F.count("*").alias("n"))
    odd = shared_table(per.where("not keep or n > 1"), "removed")
    many = odd.where("keep").select(id_col)
    rows = docs.join(bounded_broadcast(odd.select(id_col), SENT_IDS), id_col, "left_anti")
    if many.limit(1).count():
        rows = rows.unionByName(docs.join(bounded_broadcast(many, SENT_IDS), id_col, "left_semi").dropDuplicates([id_col]))
    return rows.select(*docs.columns)


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", shingle: int = SHINGLE, distance: int = DISTANCE) -> DataFrame:
    """docs with one row for each component: that of the least id; of repeated rows of this id, one; rows without an id stay."""
    return keep_least(docs, near_duplicates(docs.where(F.col(id_col).isNotNull()), id_col, text, shingle, distance), id_col)
