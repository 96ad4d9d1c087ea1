"""Cross-matching catalogs: pairs of objects closer than a radius, by cells as wide as the radius.

The left side keeps its home cell; the right side is copied to each cell that its tolerance box meets: two in each
dimension, three where the box's borders fall on cells' borders. Any right object within reach of a left one has a copy in that one's cell, and exactly one, so each pair
comes once. Both sides carry only keys and coordinates (and what ``keep`` names).
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.space import great_circle
from ..plans.histogram import Histogram
from .feeding import first_box, grid_depth, hinted, lookup, on_grid, placed


@dataclass(frozen=True)
class Catalog:
    """Rows with a key and coordinates (SQL expressions of numbers)."""

    df: DataFrame
    key: str
    coordinates: tuple[str, ...]

    def rows(self, side: str) -> DataFrame:
        ok = reduce(lambda a, b: a & b, (F.col(f"{side}{i}").isNotNull() & ~F.isnan(F.col(f"{side}{i}").cast("double")) for i in range(len(self.coordinates))))
        return self.df.select(F.col(self.key).alias(f"{side}_id"), *[F.expr(e).alias(f"{side}{i}") for i, e in enumerate(self.coordinates)]).where(ok)


def _distance(metric: str, d: int):
    if metric == "sky":
        return great_circle(F.col("left0"), F.col("left1"), F.col("right0"), F.col("right1"))
    gaps = [F.abs(F.col(f"left{i}") - F.col(f"right{i}")).cast("double") for i in range(d)]
    return F.sqrt(reduce(lambda a, b: a + b, (g * g for g in gaps))) if metric == "planar" else reduce(F.greatest, gaps) if d > 1 else gaps[0]


def _floor(x, shift: float, t: float, side: int):
    """Cell, twice as wide as t, of x + shift; side -1 or 1: of the last number below or above it that its rounding may have meant."""
    w = float(t) * 2 if t else 1.0
    q = (x + F.lit(float(shift))) / w
    return F.floor(q + side * F.greatest(F.lit(1e-9), F.abs(q) * 1e-15) if side else q)


def _cells(left: DataFrame, right: DataFrame, tolerance: tuple[float, ...], metric: str) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides with cell columns g0, g1, ...: the left its own cell, the right all that its tolerance box meets."""
    if metric != "sky":
        keys = []
        for i, t in enumerate(tolerance):
            left = left.withColumn(f"g{i}", _floor(F.col(f"left{i}"), 0.0, t, 0))
            right = right.withColumn(f"g{i}", F.explode(F.sequence(_floor(F.col(f"right{i}"), -t, t, -1), _floor(F.col(f"right{i}"), t, t, 1))))
            keys.append(f"g{i}")
        return left, right, keys
    # bands of declination, each with as many cells around as keep them about as wide on the sky: fewer towards the
    # poles, and one where a cap may hold the pole
    t = float(tolerance[0])
    w = max(2 * t, 1e-6)
    band = lambda dec: F.floor((dec + 90) / w)
    edge = F.greatest(F.abs(F.col("g1") * w - 90), F.abs((F.col("g1") + 1) * w - 90))  # the band's border nearer to a pole
    # half the widest difference in right ascension of two objects within t, one of them in the band
    wide = F.when(edge + t >= 90, F.lit(180.0)).otherwise(F.degrees(F.asin(F.least(F.lit(1.0), F.sin(F.radians(F.lit(min(t, 90.0)))) / F.cos(F.radians(edge)))))) + 1e-9
    left = left.withColumn("g1", band(F.col("left1")))
    right = right.withColumn("g1", F.explode(F.sequence(band(F.col("right1") - t - 1e-9), band(F.col("right1") + t + 1e-9))))
    around = F.greatest(F.lit(1).cast("long"), F.floor(180.0 / wide))
    left = left.withColumn("g0", F.least(F.floor(F.pmod(F.col("left0"), F.lit(360.0)) / 360.0 * around), around - 1))
    right = right.withColumn("__n", around).withColumn("__wide", wide)
    first, last = (F.floor((F.col("right0") + s * F.col("__wide")) / 360.0 * F.col("__n")) for s in (-1, 1))
    cells = F.when(last - first >= F.col("__n") - 1, F.sequence(F.lit(0).cast("long"), F.col("__n") - 1)).otherwise(F.transform(F.sequence(first, last), lambda g: F.pmod(g, F.col("__n"))))
    right = right.withColumn("g0", F.explode(F.array_distinct(cells))).drop("__n", "__wide")
    return left, right, ["g0", "g1"]


def candidates(left: Catalog, right: Catalog, tolerance: tuple[float, ...], metric: str = "planar") -> tuple[DataFrame, DataFrame, DataFrame]:
    """Left rows, right copies, and their equi-join on cells before the exact test."""
    a, b, keys = _cells(left.rows("left"), right.rows("right"), tolerance, metric)
    return a, b, a.join(b, keys).drop(*keys)


def xmatch(left: Catalog, right: Catalog, radius: float | tuple[float, ...], metric: str = "planar", mode: str = "all") -> DataFrame:
    """(left_id, right_id, dist). metric: planar, box (each gap within its own tolerance; dist: the largest gap) or sky (degrees).

    mode: all; best (the nearest right one for each left; ties by right_id); mutual (best both ways); left (all, and
    left ones without a match); semi and anti (left_id alone, with or without a match).
    """
    d = len(left.coordinates)
    tolerance = radius if isinstance(radius, tuple) else (radius,) * d
    _, _, pairs = candidates(left, right, tolerance, metric)
    if metric == "box":
        near = reduce(lambda a, b: a & b, (F.abs(F.col(f"left{i}") - F.col(f"right{i}")) <= float(t) for i, t in enumerate(tolerance)))
    else:
        near = F.col("dist") <= float(tolerance[0])
    pairs = pairs.withColumn("dist", _distance(metric, d)).where(near).select("left_id", "right_id", "dist")
    if mode == "all":
        return pairs
    if mode in ("best", "mutual"):
        best = pairs.groupBy("left_id").agg(F.min(F.struct("dist", "right_id")).alias("b")).select("left_id", "b.right_id", "b.dist")
        if mode == "mutual":
            back = pairs.groupBy("right_id").agg(F.min(F.struct("dist", "left_id")).alias("b")).select("right_id", "b.left_id")
            best = best.join(back, ["left_id", "right_id"])
        return best.select("left_id", "right_id", "dist")
    ids = left.df.select(F.col(left.key).alias("left_id"))
    if mode == "left":
        return ids.join(pairs, "left_id", "left")
    if mode in ("semi", "anti"):
        return ids.join(pairs.select("left_id"), "left_id", f"left_{mode}")
    raise ValueError(f"mode: all, best, mutual, left, semi or anti, not {mode}")


def xmatch_many(catalogs: list[Catalog], radius: float | tuple[float, ...], metric: str = "planar") -> DataFrame:
    """(id_0, id_1, ...): objects of the later catalogs that match one of the first; put the smallest first."""
    out = None
    for i, c in enumerate(catalogs[1:], 1):
        pairs = xmatch(catalogs[0], c, radius, metric).select(F.col("left_id").alias("id_0"), F.col("right_id").alias(f"id_{i}"))
        out = pairs if out is None else out.join(pairs, "id_0")
    return out


def _local_cells(left: DataFrame, right: DataFrame, reach: list[tuple[str, str, float]]) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides with cells twice as wide as the reach in each dimension (left value, right value, reach): the left its own, the right all within reach."""
    keys = []
    for i, (a, b, t) in enumerate(reach):
        left = left.withColumn(f"__k{i}", _floor(F.expr(a), 0.0, t, 0))
        right = right.withColumn(f"__k{i}", F.explode(F.sequence(_floor(F.expr(b), -t, t, -1), _floor(F.expr(b), t, t, 1))))
        keys.append(f"__k{i}")
    return left, right, keys


def region_candidates(left: DataFrame, right: DataFrame, h: Histogram, tolerance_cells: tuple[int, ...], reach: list[tuple[str, str, float]] | None = None) -> DataFrame:
    """Pairs of ``xmatch_regions`` before the exact test."""
    space = h.space
    names = {c: f"r_{c}" for c in space.cells}
    a = lookup(left, h).withColumnRenamed("region_id", "__region")
    lo = F.array(*[F.greatest(F.col(c) - t, F.lit(0)) for c, t in zip(space.cells, tolerance_cells)])
    hi = F.array(*[F.least(F.col(c) + t + 1, F.lit(space.side)) for c, t in zip(space.cells, tolerance_cells)])
    depth = grid_depth(h, 4 * len(h.leaves))
    b = on_grid(right.withColumn("__lo", lo).withColumn("__hi", hi), space, depth, "__lo", "__hi").withColumnsRenamed(names).drop("z")
    leaves = on_grid(h.leaves_df(left.sparkSession).select("region_id", "lo", "hi"), space, depth).withColumnRenamed("g", "__g")
    meet = reduce(lambda x, y: x & y, ((F.get("lo", i) < F.get("__hi", i)) & (F.get("__lo", i) < F.get("hi", i)) for i in range(space.d)))
    # a row and a region may share many boxes of the level; in the first they meet, so repeated rows stay what they are
    once = F.col("g") == first_box(space, depth, "lo", "__lo")
    halo = b.join(hinted(leaves, h), (F.col("g") == F.col("__g")) & meet & once).drop("g", "__g", "lo", "hi", "__lo", "__hi").withColumnRenamed("region_id", "__halo")
    reach = reach or [(c, names[c], float(t)) for c, t in zip(space.cells, tolerance_cells)]
    a, halo, keys = _local_cells(a, halo, reach)
    return a.join(halo.withColumnsRenamed({k: f"{k}r" for k in keys}), reduce(lambda x, y: x & y, (F.col(k) == F.col(f"{k}r") for k in keys), F.col("__region") == F.col("__halo"))).drop(*keys, *[f"{k}r" for k in keys])


def xmatch_regions(left: DataFrame, right: DataFrame, h: Histogram, tolerance_cells: tuple[int, ...], condition, reach: list[tuple[str, str, float]] | None = None) -> DataFrame:
    """Pairs of stored rows (with cells): the left in its region, the right copied to each region its tolerance meets, both by cells within it.

    left and right have no column names in common but the space's cells; condition is the exact test. reach: for each
    dimension the left value, the right value and how far apart they may be; without it, in cells of the space.
    """
    return region_candidates(left, right, h, tolerance_cells, reach).where(condition)


#: Pairs of places that one task of a nested loop tests, and right places in a block.
TASK_PAIRS, BLOCK = 1 << 28, 1024


def xmatch_naive(left: Catalog, right: Catalog, radius: float, metric: str = "planar") -> DataFrame:
    """All pairs of places, tested one by one: the baseline; its work is the product of both sides' distinct coordinates.

    Objects at one place are tested once, for all of them, and joined to what remains. A first pass counts places, and the
    left ones are dealt into as many tasks as keep each at about TASK_PAIRS pairs. The right ones come in blocks, rows
    with an array of each coordinate: each left place walks through each block. Planar pairs are first tested by their
    gap in the widest dimension: one beyond the radius decides.
    """
    d, a, b = len(left.coordinates), left.rows("left"), right.rows("right")
    at_left, at_right = ([f"{side}{i}" for i in range(d)] for side in ("left", "right"))
    here, there = a.select(*at_left).distinct(), b.select(*at_right).distinct()
    n, *spans = here.agg(F.count("*"), *[(F.max(c) - F.min(c)).cast("double").alias(f"span_{c}") for c in at_left]).first()
    m = there.count()
    tasks = max(1, min(n, max(a.sparkSession.sparkContext.defaultParallelism, -(-n * m // TASK_PAIRS))))
    wide = max(range(d), key=lambda i: spans[i] or 0.0)
    blocks = there.groupBy(F.pmod(F.xxhash64(*at_right), F.lit(max(1, -(-m // BLOCK)))).alias("block")).agg(F.collect_list(F.struct(*at_right)).alias("r"))
    blocks = blocks.select(*[F.col(f"r.{c}").alias(f"all_{c}") for c in at_right])
    pairs = here.repartition(tasks).crossJoin(blocks).select("*", F.posexplode(f"all_right{wide}").alias("at", f"right{wide}"))
    if metric == "planar":  # the square of a gap below 1e-150 may vanish
        pairs = pairs.where(F.abs(F.col(f"left{wide}") - F.col(f"right{wide}")) <= max(float(radius), 1e-150))
    pairs = pairs.select("*", *[F.get(f"all_{c}", "at").alias(c) for c in at_right if c != f"right{wide}"])
    near = pairs.withColumn("dist", _distance(metric, d)).where(F.col("dist") <= radius).select(*at_left, *at_right, "dist")
    return near.join(a, at_left).join(b, at_right).select("left_id", "right_id", "dist")


def best_window(pairs: DataFrame) -> DataFrame:
    """Best match by a window instead of a minimum; the same result as mode best."""
    line = Window.partitionBy("left_id").orderBy("dist", "right_id")
    return pairs.withColumn("n", F.row_number().over(line)).where("n = 1").drop("n")


__all__ = ["Catalog", "best_window", "candidates", "placed", "region_candidates", "xmatch", "xmatch_many", "xmatch_naive", "xmatch_regions"]
