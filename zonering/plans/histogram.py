"""Tree histograms of a space: trained on cell counts, with leaves (regions) numbered along a curve.

Rows never reach the driver: they become counts of cells, these a pyramid of counts of boxes, and of that only the
heaviest few boxes, the tree's inner nodes, are collected. A histogram itself is small and lives on the driver and, as
a frame of leaves, in broadcasts.
"""

from __future__ import annotations

import hashlib
import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.space import Space, hilbert, interleave, with_cells, with_curve
from ..sources.shared import sent, shared_table

LEAVES = "region_id long, depth int, prefix long, z_lo long, z_hi long, lo array<long>, hi array<long>, train_count long"


@dataclass
class Node:
    """A box [lo, hi) of cells: an inner node with children in curve order, or a leaf with a region id."""

    depth: int
    prefix: int
    lo: tuple[int, ...]
    hi: tuple[int, ...]
    count: int = 0
    children: list[Node] = field(default_factory=list)
    region_id: int = -1


@dataclass
class Histogram:
    space: Space
    kind: str
    root: Node
    curve: str = "z"
    threshold: int | None = None
    frame: tuple | None = field(default=None, repr=False, compare=False)
    depths: dict = field(default_factory=dict, repr=False, compare=False)

    def __post_init__(self):
        self.leaves = [n for n in self.walk() if not n.children]
        if self.curve == "hilbert":
            bits = self.space.bits
            self.leaves.sort(key=lambda n: min(hilbert(x, y, bits) for x in (n.lo[0], n.hi[0] - 1) for y in (n.lo[1], n.hi[1] - 1)))
        elif self.curve == "rowmajor":
            self.leaves.sort(key=lambda n: n.lo[::-1])
        elif self.curve.startswith("random"):
            self.leaves.sort(key=lambda n: hashlib.md5(f"{self.curve}|{n.depth}|{n.prefix}".encode()).hexdigest())
        for i, n in enumerate(self.leaves):
            n.region_id = i

    def walk(self):
        """Nodes in depth-first order."""
        stack = [self.root]
        while stack:
            n = stack.pop()
            yield n
            stack.extend(reversed(n.children))

    @property
    def aligned(self) -> bool:
        """Whether each leaf is one interval of the Z curve."""
        return self.kind in ("midpoint", "uniform")

    def z_range(self, n: Node) -> tuple[int, int]:
        if not self.aligned:
            return (-1, -1)
        shift = self.space.d * (self.space.bits - n.depth)
        return (n.prefix << shift, n.prefix + 1 << shift)

    def leaf(self, region: int) -> Node:
        return self.leaves[region]

    def rows(self) -> list[tuple]:
        return [(n.region_id, n.depth, n.prefix, *self.z_range(n), list(n.lo), list(n.hi), n.count) for n in self.leaves]

    def leaves_df(self, spark: SparkSession) -> DataFrame:
        """The leaves as a frame, made once for a session."""
        key = spark.sparkContext.applicationId
        if self.frame is None or self.frame[0] != key:
            self.frame = (key, spark.createDataFrame(self.rows(), LEAVES))
        return self.frame[1]

    def inner_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(n.depth, n.prefix, n.count, list(n.lo), list(n.hi)) for n in self.walk() if n.children], "depth int, prefix long, count long, lo array<long>, hi array<long>")

    def find(self, cell: tuple[int, ...]) -> int:
        """Region of a cell by walking down the tree: the definition that lookups are held against."""
        n = self.root
        while n.children:
            n = next(c for c in n.children if all(a <= x < b for a, x, b in zip(c.lo, cell, c.hi)))
        return n.region_id

    def wire_bytes(self) -> int:
        """Bytes of the histogram as peers send it: a line with depth and prefix for each leaf, from which the boxes follow."""
        return sum(len(f"{n.depth}:{n.prefix}") + 1 for n in self.leaves)

    def to_json(self) -> str:
        pack = lambda n: [n.depth, n.prefix, n.lo, n.hi, n.count, [pack(c) for c in n.children]]
        return json.dumps({"kind": self.kind, "curve": self.curve, "threshold": self.threshold, "root": pack(self.root)})

    @classmethod
    def from_json(cls, space: Space, text: str) -> Histogram:
        unpack = lambda x: Node(x[0], x[1], tuple(x[2]), tuple(x[3]), x[4], [unpack(c) for c in x[5]])
        x = json.loads(text)
        return cls(space, x["kind"], unpack(x["root"]), x["curve"], x["threshold"])


def training_set(df: DataFrame, fraction: float = 0.1, seed: str = "train", key: list[str] | None = None) -> DataFrame:
    """A random share of df, the same in each run: rows whose hashed key falls below the fraction; without a key, whole rows are hashed."""
    if fraction >= 1:
        return df
    text = F.concat_ws("|", *[F.col(c).cast("string") for c in key or df.columns], F.lit(seed))
    return df.where(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") % 10_000 < round(10_000 * fraction))


def stratified_set(df: DataFrame, archive: str, fractions: dict[str, float], seed: int = 7) -> DataFrame:
    """A sample with a share of its own for each archive."""
    return df.sampleBy(archive, fractions, seed)


def budget(peers: int, factor: int = 10) -> int:
    """Leaves to aim at: room for peers to come, and still small beside what queries move."""
    return peers * factor


def cell_counts(df: DataFrame, space: Space, weight: str | None = None) -> DataFrame:
    """(z, c0, c1, ..., n) of the cells that hold rows; weight: a column summed instead of counting (query statistics)."""
    for dim in space.dims:  # a test of the coordinates themselves reaches the scan
        v = dim.value()
        df = df.where(v.isNotNull() if dim.days else v.isNotNull() & ~F.isnan(v))
    rows = with_curve(with_cells(df, space), space)
    return rows.groupBy("z", *space.cells).agg((F.sum(weight) if weight else F.count("*")).cast("long").alias("n"))


def pyramid(cells: DataFrame, space: Space, by: tuple[str, ...] = ()) -> DataFrame:
    """(depth, prefix, n) for each box of each level that holds rows; depth 0 is the whole space. by: further columns, a pyramid for each of their values."""
    levels = F.explode(F.sequence(F.lit(0), F.lit(space.bits))).alias("depth")
    return cells.select(*by, "z", "n", levels).groupBy(*by, "depth", F.expr(f"shiftright(z, {space.d} * ({space.bits} - depth))").alias("prefix")).agg(F.sum("n").alias("n"))


def leaves_by(df: DataFrame, space: Space, group: str, target: int, min_split: int = 2) -> DataFrame:
    """(group, depth, prefix, n): the leaves of a midpoint tree of its own for each group (a day, an archive), all in one job."""
    k = (target - 1) // ((1 << space.d) - 1)
    for dim in space.dims:
        v = dim.value()
        df = df.where(v.isNotNull() if dim.days else v.isNotNull() & ~F.isnan(v))
    cells = with_curve(with_cells(df, space), space).groupBy(group, "z").agg(F.count("*").alias("n"))
    levels = shared_table(pyramid(cells, space, (group,)), "levels")
    order = Window.partitionBy(group).orderBy(F.desc("n"), "depth", F.expr(f"shiftleft(prefix, {space.d} * ({space.bits} - depth))"))
    heavy = levels.where((F.col("depth") < space.bits) & (F.col("n") >= min_split))
    inner = heavy.withColumn("rk", F.row_number().over(order)).where(F.col("rk") <= k).select(group, "depth", "prefix")
    children = inner.select(group, (F.col("depth") + 1).alias("depth"), F.explode(F.sequence(*(F.shiftleft("prefix", space.d) + F.lit(j).cast("long") for j in (0, (1 << space.d) - 1)))).alias("prefix"))
    whole = levels.where("depth = 0").select(group, "depth", "prefix")
    key = [group, "depth", "prefix"]
    return children.union(whole).join(inner, key, "left_anti").join(levels, key, "left").select(*key, F.coalesce("n", F.lit(0)).alias("n"))


def group_drift(leaves: DataFrame, group: str) -> DataFrame:
    """(group, kept, gone, fresh) for each group but the first, against the one before it (groups are consecutive integers)."""
    old = leaves.select((F.col(group) + 1).alias(group), "depth", "prefix", F.lit(1).alias("a"))
    both = old.join(leaves.select(group, "depth", "prefix", F.lit(1).alias("b")), [group, "depth", "prefix"], "full")
    out = both.groupBy(group).agg(F.count_if(F.expr("a = 1 and b = 1")).alias("kept"), F.count_if(F.expr("b is null")).alias("gone"), F.count_if(F.expr("a is null")).alias("fresh"))
    return out.where("kept + gone > 0 AND kept + fresh > 0")


def _box(space: Space, depth: int, prefix: int) -> tuple[tuple[int, ...], tuple[int, ...]]:
    side = 1 << space.bits - depth
    lo = [0] * space.d
    for b in range(depth):
        for i in range(space.d):
            lo[i] |= (prefix >> b * space.d + i & 1) << b
    return tuple(x * side for x in lo), tuple((x + 1) * side for x in lo)


def _grow(space: Space, inner: set[tuple[int, int]], counts: dict[tuple[int, int], int]) -> Node:
    """The tree of these inner nodes; counts: of any nodes."""

    def node(depth, prefix):
        n = Node(depth, prefix, *_box(space, depth, prefix), counts.get((depth, prefix), 0))
        if (depth, prefix) in inner:
            n.children = [node(depth + 1, prefix << space.d | j) for j in range(1 << space.d)]
        return n

    return node(0, 0)


#: Inner nodes that a histogram, which lives on the driver and in broadcasts, may have.
MAX_INNER = 500_000


def _bounded(rows: list, what: str) -> list:
    if len(rows) > MAX_INNER:
        raise ValueError(f"{what} makes over {MAX_INNER} inner nodes; a larger one, or a leaf target, keeps the histogram small")
    return rows


def _leaf_counts(levels: DataFrame, space: Space, inner: set[tuple[int, int]]) -> dict[tuple[int, int], int]:
    """Counts of the inner nodes' children and of the root."""
    spark = levels.sparkSession
    wanted = {(d + 1, p << space.d | j) for d, p in inner for j in range(1 << space.d)} | {(0, 0)}
    names = spark.createDataFrame(sorted(wanted), "depth int, prefix long")
    return {(r.depth, r.prefix): r.n for r in levels.join(sent(names, len(wanted)), ["depth", "prefix"]).collect()}


def build_midpoint(train: DataFrame, space: Space, target: int | None = None, threshold: int | None = None, weight: str | None = None, min_split: int = 2, curve: str = "z") -> Histogram:
    """Boxes halved in each dimension, built from the bottom up: with a leaf target, or with a threshold that leaves may not exceed.

    Counts never grow downwards, so the k heaviest boxes (ties: nearer the root first) are a tree's inner nodes, the
    same that remain when sibling leaves under the lightest parent are merged again and again.
    """
    if (target is None) == (threshold is None):
        raise ValueError("either target or threshold")
    cells = cell_counts(train, space, weight).persist()
    levels = pyramid(cells, space)
    heavy = levels.where((F.col("depth") < space.bits) & (F.col("n") >= min_split))
    if threshold is not None:
        heavy = heavy.where(F.col("n") > threshold).limit(MAX_INNER + 1)
    else:
        k = (target - 1) // ((1 << space.d) - 1)
        first = F.expr(f"shiftleft(prefix, {space.d} * ({space.bits} - depth))")
        heavy = heavy.orderBy(F.desc("n"), "depth", first).limit(k)
    inner = {(r.depth, r.prefix) for r in _bounded(heavy.select("depth", "prefix").collect(), f"threshold {threshold}" if target is None else f"target {target}")}
    counts = _leaf_counts(levels, space, inner)
    cells.unpersist()
    return Histogram(space, "midpoint", _grow(space, inner, counts), curve, threshold)


def build_topdown(train: DataFrame, space: Space, threshold: int) -> Histogram:
    """The definition, level by level: what holds more than the threshold is split. A round for each level; for comparison."""
    cells = cell_counts(train, space).persist()
    inner: set[tuple[int, int]] = set()
    front = [(0, 0)]
    counts: dict[tuple[int, int], int] = {}
    for depth in range(space.bits + 1):
        names = train.sparkSession.createDataFrame([(p,) for _, p in front], "prefix long")
        shift = space.d * (space.bits - depth)
        found = cells.groupBy(F.shiftright("z", shift).alias("prefix")).agg(F.sum("n").alias("n")).join(sent(names, len(front)), "prefix").collect()
        counts |= {(depth, r.prefix): r.n for r in found}
        split = [(depth, r.prefix) for r in found if r.n > threshold and depth < space.bits]
        inner.update(split)
        _bounded(inner, f"threshold {threshold}")
        front = [(depth + 1, p << space.d | j) for _, p in split for j in range(1 << space.d)]
        if not front:
            break
    cells.unpersist()
    return Histogram(space, "midpoint", _grow(space, inner, counts), "z", threshold)


def build_uniform(train: DataFrame, space: Space, depth: int) -> Histogram:
    """All boxes of one level."""
    inner = {(d, p) for d in range(depth) for p in range(1 << space.d * d)}
    cells = cell_counts(train, space).persist()
    counts = _leaf_counts(pyramid(cells, space), space, inner)
    cells.unpersist()
    return Histogram(space, "uniform", _grow(space, inner, counts))


def build_range(train: DataFrame, space: Space, leaves: int) -> Histogram:
    """Slabs of about equally many rows along dimension 0."""
    by = cell_counts(train, space).groupBy("c0").agg(F.sum("n").alias("n"))  # one row for each of at most 2^bits cells
    run, total, cuts, counts = 0, 0, [], []
    rows = sorted((r.c0, r.n) for r in by.collect())
    whole = sum(n for _, n in rows)
    for c, n in rows:
        run, total = run + n, total + n
        if total * leaves >= whole * (len(cuts) + 1) and c + 1 < space.side and len(cuts) < leaves - 1:
            cuts.append(c + 1)
            counts.append(run)
            run = 0
    edges, counts = [0, *cuts, space.side], [*counts, run]
    root = Node(0, 0, (0,) * space.d, (space.side,) * space.d, whole)
    root.children = [Node(1, i, (a, *root.lo[1:]), (b, *root.hi[1:]), n) for i, (a, b, n) in enumerate(zip(edges, edges[1:], counts))]
    return Histogram(space, "range", root)


def _medians(front: DataFrame, space: Space) -> DataFrame:
    """(node, m0, m1, ...): weighted lower median cell of each dimension."""
    out = None
    for i, c in enumerate(space.cells):
        by = front.groupBy("node", c).agg(F.sum("n").alias("n"))
        upto = F.sum("n").over(Window.partitionBy("node").orderBy(c))
        total = F.sum("n").over(Window.partitionBy("node"))
        one = by.withColumn("u", upto).withColumn("t", total).where("2 * u >= t").groupBy("node").agg(F.min(c).alias(f"m{i}"))
        out = one if out is None else out.join(one, "node")
    return out


def build_median(train: DataFrame, space: Space, target: int | None = None, threshold: int | None = None, min_split: int = 2, max_rounds: int = 40) -> Histogram:
    """Boxes split in each dimension at their rows' own median; heaviest first up to the leaf target, or all above the threshold.

    Each round splits all nodes that now belong to the inner ones; cells carry the node they are in. A split goes
    behind the median cell; where that leaves one side without extent, at the middle.
    """
    k = None if target is None else (target - 1) // ((1 << space.d) - 1)
    cells = shared_table(cell_counts(train, space).withColumn("node", F.lit(0).cast("long")), "cells")
    total = cells.agg(F.sum("n")).first()[0] or 0
    nodes = {0: Node(0, 0, (0,) * space.d, (space.side,) * space.d, total)}
    split: set[int] = set()
    for _ in range(max_rounds):
        able = [i for i, n in nodes.items() if n.count >= min_split and all(b - a >= 2 for a, b in zip(n.lo, n.hi))]
        if threshold is not None:
            chosen = set(_bounded([i for i in able if nodes[i].count > threshold], f"threshold {threshold}"))
        else:
            chosen = set(sorted(able, key=lambda i: (-nodes[i].count, nodes[i].depth, nodes[i].lo[::-1]))[:k])
        fresh = sorted(chosen - split)
        if not fresh:
            break
        front = cells.join(sent(train.sparkSession.createDataFrame([(i,) for i in fresh], "node long"), len(fresh)), "node")
        cuts = {}
        for r in _medians(front, space).collect():
            n = nodes[r.node]
            cuts[r.node] = [m + 1 if m + 1 < b else (a + b) // 2 for a, b, m in zip(n.lo, n.hi, (r[f"m{i}"] for i in range(space.d)))]
        start = {}
        for i in fresh:
            n, start[i] = nodes[i], len(nodes)
            for j in range(1 << space.d):
                sides = [(a, s) if not j >> q & 1 else (s, b) for q, (a, b, s) in enumerate(zip(n.lo, n.hi, cuts[i]))]
                child = Node(n.depth + 1, n.prefix << space.d | j, tuple(a for a, _ in sides), tuple(b for _, b in sides))
                n.children.append(child)
                nodes[len(nodes)] = child
            split.add(i)
        fields = ", ".join(f"s{i} long" for i in range(space.d))
        moves = train.sparkSession.createDataFrame([(i, start[i], *cuts[i]) for i in fresh], f"node long, first long, {fields}")
        quadrant = sum((F.when(F.col(c) >= F.col(f"s{i}"), 1 << i).otherwise(0) for i, c in enumerate(space.cells)), F.lit(0))
        cells = cells.join(sent(moves, len(fresh)), "node", "left").select("z", *space.cells, "n", F.coalesce(F.col("first") + quadrant, F.col("node")).alias("node"))
        cells = shared_table(cells, "cells")
        for r in cells.where(F.col("node") >= min(start.values())).groupBy("node").agg(F.sum("n").alias("n")).collect():
            nodes[r.node].count = r.n
    for i, n in nodes.items():  # a node that was split early may have been overtaken
        if threshold is None and n.children and i not in chosen:
            n.children = []
    return Histogram(space, "median", nodes[0], "z", threshold)


def degeneracy(h: Histogram, spark: SparkSession) -> DataFrame:
    """(leaves, empty, overfull, at_finest, max_depth): overfull leaves exceed the threshold and cannot be split."""
    t = h.threshold if h.threshold is not None else 1 << 62
    leaves = h.leaves_df(spark)
    return leaves.agg(F.count("*").alias("leaves"), F.count_if(F.col("train_count") == 0).alias("empty"), F.count_if(F.col("train_count") > t).alias("overfull"), F.count_if(F.col("depth") == h.space.bits).alias("at_finest"), F.max("depth").alias("max_depth"))


def drift(old: Histogram, new: Histogram, spark: SparkSession) -> DataFrame:
    """(kept, gone, fresh): boxes of the old histogram that the new one, trained later, still has."""
    a, b = (h.leaves_df(spark).select("lo", "hi") for h in (old, new))
    both = a.withColumn("a", F.lit(1)).join(b.withColumn("b", F.lit(1)), ["lo", "hi"], "full")
    return both.agg(F.count_if(F.expr("a = 1 and b = 1")).alias("kept"), F.count_if(F.expr("b is null")).alias("gone"), F.count_if(F.expr("a is null")).alias("fresh"))


__all__ = ["Histogram", "Node", "group_drift", "leaves_by", "build_median", "build_midpoint", "build_range", "build_topdown", "build_uniform", "interleave"]
