"""Near-duplicates by SimHash groups and the resemblance of word shingles, verified by the exact Jaccard similarity.

Candidates come first from ``simhash``: fingerprints of the same shingles, linked by chains at ``distance`` or fewer bits;
texts of one of its groups are candidates. At 64 bits these miss many pairs at a similarity of 0.8 (README), so further
candidates come from MinHash keys. A text's set holds the XXH64 values of its shingles of ``shingle`` words (words as in ``simhash``). Two texts link if the
Jaccard similarity of their sets is ``similarity`` or more. BANDS x ROWS = 40 x 6 minima of linear hash functions give
40 band keys; texts that share a key are candidates, too. At a similarity of 0.8 all keys differ with probability
(1 - 0.8^6)^40 = 6e-6, and less above; this is all that can be lost, since each candidate's similarity is computed in full.

Equal sets are one node from the start. The least node of each key leads it; a leader meets the nodes it shares a key
with in chunks, and in a chunk all are compared. With one chunk this covers all candidates of the leader's keys. For
leaders with more, members of a key that are not yet in the component of its leader then meet all others of that key.
Tasks read texts one group at a time and return edges of spanning forests, never pairs.

Defined cases: null, empty and blank texts have one empty shingle and link; fewer words than a shingle are one shingle;
repeated rows link; null ids never become a group's id unless all its ids are null; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import simhash
from .common import bounded_broadcast, computed, discard, looked_up, release, shared_table, utf8
from .graph import components, least_of, spanning
from .simhash import SENT_IDS, fingerprint, keep_least

SHINGLE, SIMILARITY, DISTANCE, BANDS, ROWS, SEED = 5, 0.8, 7, 40, 6, 42
CHUNK, COLUMNS = 384, 8192
_RNG = np.random.default_rng(SEED)
_MUL, _ADD = (_RNG.integers(0, 1 << 64, BANDS * ROWS, np.uint64) for _ in range(2))
_MUL |= np.uint64(1)


def shingle_set(data: bytes, k: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles of k words."""
    text = b" ".join(data.lower().split())
    gaps = np.flatnonzero(np.frombuffer(text, np.uint8) == 32)
    starts, ends = np.concatenate([[0], gaps + 1]), np.concatenate([gaps, [len(text)]])
    starts, ends = starts[: max(1, len(starts) - k + 1)].tolist(), ends[min(k, len(ends)) - 1 :].tolist()
    f = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((f(text[a:b], SEED) for a, b in zip(starts, ends)), np.uint64, len(starts)))


def node_of(values: np.ndarray) -> int:
    """A set's node: the XXH64 of its hashes, as a signed long."""
    return int(np.uint64(xxhash.xxh64_intdigest(values.tobytes(), SEED)).view(np.int64))


def band_keys(values: np.ndarray) -> np.ndarray:
    """A set's BANDS keys, as signed longs."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(values), 1024):
        np.minimum(least, (values[None, at : at + 1024] * _MUL[:, None] + _ADD[:, None]).min(axis=1), out=least)
    return np.array([xxhash.xxh64_intdigest(b.tobytes(), i) for i, b in enumerate(least.reshape(BANDS, ROWS))], np.uint64).view(np.int64)


def similar(sets: list[np.ndarray], similarity: float) -> np.ndarray:
    """Which of the sets link, as a matrix."""
    sizes = np.array([len(s) for s in sets])
    _, inverse, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = counts > 1
    on = shared[inverse]
    owner, column = np.repeat(np.arange(len(sets)), sizes)[on], (np.cumsum(shared) - 1)[inverse[on]]
    order = np.argsort(column, kind="stable")
    owner, column, n = owner[order], column[order], int(shared.sum())
    common = np.zeros((len(sets), len(sets)), np.int64)
    for lo in range(0, n, COLUMNS):
        a, b = np.searchsorted(column, (lo, lo + COLUMNS))
        has = np.zeros((len(sets), min(COLUMNS, n - lo)), np.float32)
        has[owner[a:b], column[a:b] - lo] = 1
        common += (has @ has.T).astype(np.int64)
    out = common / (sizes[:, None] + sizes[None, :] - common) >= similarity
    np.fill_diagonal(out, False)
    return out


def _forests(shingle: int, similarity: float):
    """Spanning forests of each group's links; rows (key, chunk, node, text) come sorted."""

    def edges(nodes, sets):
        return [(nodes[a], nodes[b]) for a, b in spanning(similar(sets, similarity))] if len(nodes) > 1 else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, nodes, sets = None, [], []
        out = lambda found: pa.RecordBatch.from_arrays([pa.array([e[i] for e in found], pa.int64()) for i in (0, 1)], names=["a", "b"])
        for batch in batches:
            found = []
            keys = zip(*(batch.column(i).to_pylist() for i in range(3)))
            for (key, chunk, node), text in zip(keys, utf8(batch.column(3))):
                if (key, chunk) != group:
                    found += edges(nodes, sets)
                    group, nodes, sets = (key, chunk), [], []
                if nodes and nodes[-1] == node:
                    continue
                values = shingle_set(text.as_py() or b"", shingle)
                if node_of(values) == node:  # an id that stands for several texts brings others, too
                    nodes.append(node)
                    sets.append(values)
            yield out(found)
            release()
        yield out(edges(nodes, sets))

    return run


def _sketches(docs: DataFrame, id_col: str, text: str, shingle: int) -> DataFrame:
    """(id, sketch): the node, the fingerprint, then the node's band keys."""

    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for batch in texts:
            made = []
            for x in utf8(batch):
                data = x.as_py() or b""
                values = shingle_set(data, shingle)
                made.append(np.concatenate([[node_of(values), np.uint64(fingerprint(data, shingle)).view(np.int64)], band_keys(values)]))
            flat = np.concatenate([np.zeros(0, np.int64), *made])
            yield pa.ListArray.from_arrays(pa.array(np.arange(len(made) + 1, dtype=np.int32) * (BANDS + 2)), pa.array(flat, pa.int64()))
            release()

    return docs.select(F.col(id_col).alias("id"), computed(run, "array<long>")(text).alias("sketch"))


def _met(groups: DataFrame, least: DataFrame, texts: DataFrame, shingle: int, similarity: float, label: str) -> DataFrame:
    """Edges between the nodes of each group (key, chunk, node). Only texts of candidates are shuffled, unless there are too many to send their ids along."""
    placed = shared_table(groups.join(least, "node").withColumnRenamed("least", "__least"), "placed")
    rows = texts.join(bounded_broadcast(placed, SENT_IDS), F.col("__least").eqNullSafe(F.col("id"))).select("key", "chunk", "node", "text")
    rows = rows.repartition("key", "chunk").sortWithinPartitions("key", "chunk", "node")
    return shared_table(rows.mapInArrow(_forests(shingle, similarity), "a long, b long"), label)


def _dealt(node: str, chunks: str):
    return F.pmod(F.xxhash64(node), chunks)


def group_keys(prints: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """(node, key) of rows (node, fp): nodes have a key in common if SimHash links of ``distance`` or fewer bits connect their fingerprints."""
    prints = shared_table(prints.distinct(), "prints")
    fps = shared_table(prints.groupBy("fp").agg(F.count("*").alias("rows")), "distinct")
    roots = components(simhash.link_forest(fps.select("fp"), distance)).withColumnRenamed("node", "fp")
    groups = shared_table(fps.join(roots, "fp").select("fp", "root", "rows"), "groups")
    return looked_up(prints, groups, ["fp"], "rows").select("node", F.xxhash64(F.lit("simhash"), F.coalesce("root", "fp")).alias("key")).distinct()


def link_forest(nodes: DataFrame, texts: DataFrame, shingle: int, similarity: float, grouped: DataFrame) -> DataFrame:
    """Edges (a, b) between nodes (node, least, bands), enough of them to connect all that links connect; texts: (id, text); grouped: further keys (node, key)."""
    least = nodes.select("node", "least")
    keyed = grouped.union(nodes.select("node", F.explode("bands").alias("key")))
    shared = keyed.groupBy("key").agg(F.min("node").alias("leader"), F.max("node").alias("other"), F.count("*").alias("n")).where("leader <> other").drop("other")
    keyed = looked_up(keyed, shared_table(shared, "keys"), ["key"], "n").where("leader IS NOT NULL")
    keyed = shared_table(keyed, "keyed")
    pairs = shared_table(keyed.where("leader <> node").select("leader", "node").distinct(), "met")
    leaders = shared_table(pairs.groupBy("leader").agg(F.ceil(F.count("*") / CHUNK).alias("chunks")), "leaders")
    hot = leaders.where("chunks > 1")
    members = pairs.join(bounded_broadcast(hot, SENT_IDS), "leader", "left").withColumn("chunks", F.coalesce("chunks", F.lit(1).cast("long")))
    members = members.select(F.col("leader").alias("key"), _dealt("node", "chunks").alias("chunk"), "node")
    heads = leaders.select(F.col("leader").alias("key"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)).alias("chunk"), F.col("leader").alias("node"))
    first = _met(members.union(heads), least, texts, shingle, similarity, "edges")
    if not hot.limit(1).count():
        return first
    roots = components(first)
    heads = hot.select("leader").join(roots, F.col("leader") == F.col("node"), "left").select("leader", F.coalesce("root", "leader").alias("head"))
    rooted = keyed.join(bounded_broadcast(heads, SENT_IDS), "leader").join(roots, "node", "left")
    rooted = shared_table(rooted.select("key", "node", (F.coalesce("root", "node") != F.col("head")).alias("other")), "rooted")
    sizes = rooted.groupBy("key").agg(F.ceil(F.count("*") / CHUNK).alias("n"), F.ceil(F.count_if("other") / CHUNK).alias("o")).where("o > 0")
    left = shared_table(rooted.join(bounded_broadcast(shared_table(sizes, "sizes"), SENT_IDS), "key"), "apart")
    upto = lambda c: F.explode(F.sequence(F.lit(0).cast("long"), F.col(c) - 1))
    every = left.select("key", "node", "o", _dealt("node", "n").alias("s"), upto("o").alias("t"))
    others = left.where("other").select("key", "node", "o", upto("n").alias("s"), _dealt("node", "o").alias("t"))
    groups = every.union(others).select("key", (F.col("s") * F.col("o") + F.col("t")).alias("chunk"), "node")
    return first.union(_met(groups, least, texts, shingle, similarity, "edges"))


def resembling(docs: DataFrame, id_col: str = "doc_id", text: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY, distance: int = DISTANCE) -> DataFrame:
    """(id, component_id) for each row of docs; component_id: the least id that links reach."""
    rows = shared_table(_sketches(docs, id_col, text, shingle), "sketches")
    at = rows.select("id", F.get("sketch", 0).alias("node"), F.get("sketch", 1).alias("fp"), F.slice("sketch", 3, BANDS).alias("bands"))
    nodes = shared_table(at.groupBy("node").agg(F.min("id").alias("least"), F.first("bands").alias("bands"), F.count("*").alias("rows")), "nodes")
    at = shared_table(at.select("id", "node", "fp"), "node-of")
    discard(rows)
    grouped = shared_table(group_keys(at.select("node", "fp"), distance), "group-keys")
    texts = docs.select(F.col(id_col).alias("id"), F.col(text).alias("text"))
    roots = shared_table(components(link_forest(nodes, texts, shingle, similarity, grouped)), "roots")
    classes = least_of(nodes.select("node", "least", "rows"), roots)
    return looked_up(at.drop("fp"), classes, ["node"], "rows").select(F.col("id").alias(id_col), "component_id")


def drop_resembling(docs: DataFrame, id_col: str = "doc_id", text: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY, distance: int = DISTANCE) -> DataFrame:
    """docs with one row for each group: that of the least id; of repeated rows of this id, one; rows without an id stay."""
    return keep_least(docs, resembling(docs.where(F.col(id_col).isNotNull()), id_col, text, shingle, similarity, distance), id_col)
