"""Connected components of an edge table by alternating star contraction; no link is collected."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, looked_up, shared_table


def _forest(batches):
    """Edges of one task, reduced to a star for each component the task sees."""
    parent: dict[int, int] = {}

    def root(x):
        top = x
        while parent.setdefault(top, top) != top:
            top = parent[top]
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    def stars():
        pairs = [(x, r) for x in list(parent) if (r := root(x)) != x]
        return pa.RecordBatch.from_arrays([pa.array([p[i] for p in pairs], pa.int64()) for i in (0, 1)], names=["a", "b"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            a, b = root(a), root(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
        if len(parent) > 500_000:  # bounded memory: what is known so far goes out as stars
            yield stars()
            parent.clear()
    yield stars()


def _digest(df: DataFrame):
    return df.agg(F.count("*").alias("n"), F.coalesce(F.bit_xor(F.xxhash64("a", "b")), F.lit(0)).alias("x")).first()


def components(edges: DataFrame, label: str = "components") -> DataFrame:
    """(node, root) for each node of the long columns a, b of edges; root is the component's least node."""
    now = shared_table(edges.where("a <> b").mapInArrow(_forest, "a long, b long").distinct(), label)
    seen = _digest(now)
    while True:
        both = now.union(now.select(F.col("b"), F.col("a")))  # to the least of all neighbours, for those above
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(least, "a").where("b > a and b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))  # among those below
        small = large.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b").distinct()
        before, now = now, shared_table(small, label)
        discard(before)
        if (then := _digest(now)) == seen:
            break
        seen = then
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def least_of(nodes: DataFrame, roots: DataFrame) -> DataFrame:
    """nodes (node, least, rows) with component_id, the least ``least`` of its component; roots: (node, root) for nodes with an edge."""
    placed = shared_table(nodes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "placed")
    first = shared_table(placed.groupBy("root").agg(F.min("least").alias("component_id"), F.count("*").alias("__n")), "least")
    return shared_table(looked_up(placed, first, ["root"], "__n").select("node", "rows", "component_id"), "classes")


def spanning(adjacent: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of a dense adjacency matrix."""
    left, out = np.ones(len(adjacent), bool), []
    for first in np.flatnonzero(adjacent.any(axis=1)).tolist():
        if not left[first]:
            continue
        left[first], front = False, np.array([first])
        while len(front):
            rows = adjacent[front] & left
            new = np.flatnonzero(rows.any(axis=0))
            out += zip(front[rows[:, new].argmax(axis=0)].tolist(), new.tolist())
            left[new], front = False, new
    return out
