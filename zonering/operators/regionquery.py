"""Region queries: from an area to the regions it meets, to the peers that own them, and to the rows.

Areas are cut into boxes of cells; the regions come from a descent of the tree on the driver for one query, or from a
join of boxes on a coarse level for many. A stored query reads the partitions of its regions and nothing else.
"""

from __future__ import annotations

import hashlib
import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.space import Space, great_circle
from ..plans.histogram import Histogram
from .feeding import first_box, grid_depth, hinted, on_grid


@dataclass(frozen=True)
class Area:
    """A half-open box [lo, hi) in domain values, or all within a radius of a centre (shape planar or sky, bounds included).

    Values of time dimensions are microseconds since the dimension's origin.
    """

    lo: tuple[float, ...] = ()
    hi: tuple[float, ...] = ()
    shape: str = "box"
    centre: tuple[float, ...] = ()
    radius: float = 0.0

    def bounds(self, space: Space) -> list[tuple[tuple[float, ...], tuple[float, ...]]]:
        """Closed boxes of values that hold the area; one that wraps around a periodic dimension becomes two."""
        if self.shape == "box":
            lo, hi = list(self.lo), list(self.hi)
        elif self.shape == "planar":
            lo, hi = [c - self.radius for c in self.centre], [c + self.radius for c in self.centre]
        else:
            ra, dec = self.centre
            low, high = dec - self.radius, dec + self.radius
            if low <= -90 or high >= 90:
                wide = 180.0
            else:
                wide = math.degrees(math.asin(min(1.0, math.sin(math.radians(self.radius)) / math.cos(math.radians(dec))))) + 1e-9
            lo, hi = [ra - wide, low - 1e-9], [ra + wide, high + 1e-9]
        out = [(lo, hi)]
        for i, dim in enumerate(space.dims):
            if dim.periodic:
                span, cut = dim.hi - dim.lo, []
                for a, b in out:
                    if b[i] - a[i] >= span:
                        cut.append(([*a[:i], dim.lo, *a[i + 1 :]], [*b[:i], dim.hi, *b[i + 1 :]]))
                        continue
                    shift = math.floor((a[i] - dim.lo) / span) * span
                    x, y = a[i] - shift, b[i] - shift
                    cut.append(([*a[:i], x, *a[i + 1 :]], [*b[:i], min(y, dim.hi), *b[i + 1 :]]))
                    if y > dim.hi:
                        cut.append(([*a[:i], dim.lo, *a[i + 1 :]], [*b[:i], y - span, *b[i + 1 :]]))
                out = cut
        return [(tuple(a), tuple(b)) for a, b in out]

    def boxes(self, space: Space) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
        """The same as half-open boxes of cells. Values outside the domain are clamped, as rows are."""
        out = []
        for lo, hi in self.bounds(space):
            if self.shape == "box" and any(b <= a for a, b in zip(lo, hi)):
                continue
            low, high = [], []
            for dim, a, b in zip(space.dims, lo, hi):
                first = min(dim.cell(a, space.bits), space.side - 1)
                up = dim.cell(b, space.bits, up=True) if self.shape == "box" else dim.cell(b, space.bits) + 1
                low.append(first)
                high.append(min(space.side, max(up, first + 1)))
            out.append((tuple(low), tuple(high)))
        return out

    def condition(self, space: Space):
        """The exact test on a row's own values."""
        values = [d.value() for d in space.dims]
        if self.shape == "box":
            tests = []
            for dim, v, a, b in zip(space.dims, values, self.lo, self.hi):
                if dim.periodic and not dim.lo <= a <= b <= dim.hi:
                    span = dim.hi - dim.lo
                    tests.append(F.pmod(v - a, F.lit(float(span))) < float(b - a) if b - a < span else F.lit(True))
                else:
                    kind = "long" if dim.days else "double"
                    tests.append((v >= F.lit(a).cast(kind)) & (v < F.lit(b).cast(kind)))
                    if dim.days and (wide := dim.about(a, b)) is not None:
                        tests.append(wide)
            return reduce(lambda x, y: x & y, tests)
        return self.distance(space) <= float(self.radius)

    def distance(self, space: Space):
        values = [d.value() for d in space.dims]
        if self.shape == "sky":
            return great_circle(values[0], values[1], F.lit(float(self.centre[0])), F.lit(float(self.centre[1])))
        return F.sqrt(reduce(lambda x, y: x + y, ((v - float(c)) * (v - float(c)) for v, c in zip(values, self.centre))))


def query_hash(text: str) -> str:
    return hashlib.md5(text.encode()).hexdigest()


def descend(h: Histogram, boxes: list) -> list[tuple[int, int, bool, bool, int]]:
    """(depth, prefix, is_leaf, hit, region_id) of the nodes looked at: children of nodes that meet the area."""
    meets = lambda n: any(all(a < y and x < b for a, b, x, y in zip(n.lo, n.hi, lo, hi)) for lo, hi in boxes)
    out, stack = [], [h.root]
    while stack:
        n = stack.pop()
        hit = meets(n)
        out.append((n.depth, n.prefix, not n.children, hit, n.region_id))
        if hit:
            stack.extend(reversed(n.children))
    return out


def relevant(h: Histogram, boxes: list) -> list[int]:
    """Sorted ids of the regions that meet the boxes."""
    return sorted(r for *_, leaf, hit, r in descend(h, boxes) if leaf and hit)


def runs(regions: list[int]) -> list[tuple[int, int]]:
    """Runs of consecutive ids (first, last)."""
    out: list[list[int]] = []
    for r in sorted(regions):
        if out and r == out[-1][1] + 1:
            out[-1][1] = r
        else:
            out.append([r, r])
    return [(a, b) for a, b in out]


def coordinator(regions: list[int], owners: list[tuple], policy: str = "hash", text: str = "") -> str | None:
    """The peer that leads a query: that of the first region, of a hashed one, or the one that owns most of them."""
    if not regions:
        return None
    peer = {o[0]: o[2] for o in owners}
    if policy == "first":
        return peer[min(regions)]
    if policy == "hash":
        return peer[sorted(regions)[int(query_hash(text)[:8], 16) % len(regions)]]
    if policy == "most_regions":
        held = [peer[r] for r in regions]
        return min(held, key=lambda p: (-held.count(p), p))
    raise ValueError(f"policy: first, hash or most_regions, not {policy}")


def dispatch(regions: list[int], owners: list[tuple], dedup: bool = True) -> tuple[int, int, int]:
    """(sent, evaluated, suppressed): a message for each region; a peer that knows the query's hash does not run it again."""
    peer = {o[0]: o[2] for o in owners}
    distinct = len({peer[r] for r in regions})
    return (len(regions), distinct, len(regions) - distinct) if dedup else (len(regions), len(regions), 0)


def route_trace(spark: SparkSession, regions: list[int], owners: list[tuple], entry: str, policy: str = "first", text: str = "") -> DataFrame:
    """(step, sender, receiver, what): the query to the coordinator, sub-queries out, results back, the answer to the client."""
    peer, lead = {o[0]: o[2] for o in owners}, coordinator(regions, owners, policy, text)
    rows = []
    if lead is not None:
        rows.append((1, entry, lead, "query"))
        rows += [(2, lead, peer[r], f"region {r}") for r in regions]
        rows += [(3, p, lead, "result") for p in sorted({peer[r] for r in regions} - {lead})]
        rows.append((4, lead, "client", "answer"))
    return spark.createDataFrame(rows, "step int, sender string, receiver string, what string")


def hops(n: int, model: str = "prefix", b: int = 4) -> float:
    """Modelled overlay hops of a message: log of n to base 2^b with prefix routing, half of log2 n on a plain ring."""
    return 0.0 if n <= 1 else math.log(n, 1 << b) if model == "prefix" else math.log2(n) / 2


def _among(regions: list[int]):
    """Whether a row's region is one of these; runs of ids as ranges, as neighbours along the curve have."""
    return F.expr(" OR ".join(f"region_id BETWEEN {a} AND {b}" for a, b in runs(regions)) or "false")


#: Rows that one task may read: a query whose regions hold fewer is a single task, without a shuffle to merge its parts.
TASK_ROWS = 1_000_000


def region_query(store: DataFrame, h: Histogram, area: Area, where: str | None = None, columns: list[str] | None = None, exact_only_on_border: bool = False, train_share: float = 1.0) -> DataFrame:
    """Rows of a store (rows with region_id) in the area. On a stored table, the ids become partition filters.

    exact_only_on_border: regions that lie wholly inside a box area skip the exact test. train_share: the share of the
    rows on which h was trained; its counts tell whether the area's regions are worth more than one task.
    """
    boxes = area.boxes(h.space)
    regions = relevant(h, boxes)
    rows = sum(h.leaf(r).count for r in regions) / train_share
    test = area.condition(h.space)
    if exact_only_on_border and area.shape == "box":
        inner = [(tuple(a + 1 for a in lo), tuple(b - 1 for b in hi)) for lo, hi in boxes]  # a border cell may stand out
        inside = [n.region_id for n in h.leaves if any(all(x >= a and y <= b for x, y, a, b in zip(n.lo, n.hi, lo, hi)) for lo, hi in inner)]
        test = _among(inside) | test if inside else test
    out = store.where(_among(regions)).where(test)
    out = out.coalesce(1) if rows <= TASK_ROWS else out
    out = out.where(where) if where else out
    return out.select(*columns) if columns else out


def region_aggregate(store: DataFrame, h: Histogram, area: Area, by: list[str], aggs: list, where: str | None = None) -> DataFrame:
    """Aggregates in each region, merged: Spark's partial and final aggregation."""
    return region_query(store, h, area, where).groupBy(*by).agg(*aggs)


def near(store: DataFrame, h: Histogram, centre: tuple[float, ...], radius: float, metric: str = "planar") -> DataFrame:
    """Rows within the radius of a point, with dist."""
    area = Area(shape=metric, centre=centre, radius=radius)
    return region_query(store, h, area).withColumn("dist", area.distance(h.space))


def nearest(store: DataFrame, h: Histogram, centre: tuple[float, ...], k: int, key: str, metric: str = "planar", radius: float | None = None) -> DataFrame:
    """The k rows nearest to a point (ties by key): the radius doubles until k rows are inside, or the space is; then all rows count."""
    spans = [d.micros if d.days else float(d.hi) - float(d.lo) for d in h.space.dims]
    radius = radius or max(spans) / h.space.side
    limit = 180.0 if metric == "sky" else 2 * sum(spans)
    while radius < limit and near(store, h, centre, radius, metric).limit(k).count() < k:
        radius *= 2
    inside = near(store, h, centre, min(radius, limit), metric)
    if radius >= limit and inside.limit(k).count() < k:  # rows outside the domain may lie beyond any limit
        dist = Area(shape=metric, centre=centre, radius=limit).distance(h.space)
        inside = store.withColumn("dist", dist).where("dist IS NOT NULL AND NOT isnan(dist)")
    return inside.orderBy("dist", key).limit(k)


def relevant_batch(queries: DataFrame, h: Histogram) -> DataFrame:
    """(query_id, region_id) for many boxes (query_id, lo, hi in cells): both sides on one coarse level, then the exact overlap.

    A box and a leaf may share many boxes of the level; they meet in the first, so no pair comes twice.
    """
    spark, depth = queries.sparkSession, grid_depth(h, 4 * len(h.leaves))
    q = on_grid(queries.select("query_id", F.col("lo").alias("qlo"), F.col("hi").alias("qhi")), h.space, depth, "qlo", "qhi")
    leaves = on_grid(h.leaves_df(spark).select("region_id", "lo", "hi"), h.space, depth).withColumnRenamed("g", "__g")
    meet = reduce(lambda a, b: a & b, ((F.get("lo", i) < F.get("qhi", i)) & (F.get("qlo", i) < F.get("hi", i)) for i in range(h.space.d)))
    once = F.col("g") == first_box(h.space, depth, "lo", "qlo")
    return q.join(hinted(leaves, h), (F.col("g") == F.col("__g")) & meet & once).select("query_id", "region_id")


#: Pairs of query and region that may be collected and sent along.
MAX_HITS = 100_000


def region_query_batch(store: DataFrame, h: Histogram, queries: DataFrame, max_hits: int = MAX_HITS) -> DataFrame:
    """Rows of a store (with cells and region_id) in each query's box, with query_id: regions first, then the exact test; one job for all queries.

    Of a stored table, only the partitions of regions that some query meets are read. Up to max_hits pairs of query and
    region are sent along; with more, queries meet rows in pieces of regions as fine as a query, so that neither a
    region nor a crowd of queries in one place is a single task.
    """
    spark = queries.sparkSession
    hits = relevant_batch(queries, h).join(queries.select("query_id", "lo", "hi"), "query_id")
    inside = reduce(lambda a, b: a & b, ((F.col(c) >= F.get("lo", i)) & (F.col(c) < F.get("hi", i)) for i, c in enumerate(h.space.cells)))
    few = hits.limit(max_hits + 1).toArrow()
    if few.num_rows <= max_hits:
        regions = sorted(set(few["region_id"].to_pylist()))
        known = F.broadcast(spark.createDataFrame(few, hits.schema))
        return store.where(_among(regions)).join(known, "region_id").where(inside).drop("lo", "hi")
    depth = min(h.space.bits, grid_depth(h, 4 * len(h.leaves)) + 2)
    pieces = on_grid(queries.select("query_id", "lo", "hi"), h.space, depth).withColumnRenamed("g", "__g")
    at = F.shiftright("z", h.space.d * (h.space.bits - depth))
    return store.join(pieces, at == F.col("__g")).where(inside).drop("lo", "hi", "__g")


def descent_profile(queries: DataFrame, h: Histogram) -> DataFrame:
    """(query_id, nodes, regions) of a batch: nodes that a descent looks at, were the tree itself spread over peers, and regions met.

    The root, and all children of each inner node that the box meets; inner nodes of one level are boxes of that level.
    """
    if not h.aligned:
        raise ValueError("only trees whose inner nodes are boxes of a level")
    spark, space = queries.sparkSession, h.space
    inner = hinted(h.inner_df(spark).select(F.col("depth").alias("__d"), F.col("prefix").alias("__p")), h)
    depths = sorted({n.depth for n in h.walk() if n.children})
    box = queries.select("query_id", "lo", "hi")
    met = [on_grid(box, space, d).join(inner.where(F.col("__d") == d), F.col("g") == F.col("__p")).select("query_id") for d in depths]
    looked = reduce(DataFrame.union, met, box.select("query_id").limit(0)).groupBy("query_id").agg(F.count("*").alias("inner"))
    regions = relevant_batch(queries, h).groupBy("query_id").agg(F.count("*").alias("regions"))
    out = box.select("query_id").join(looked, "query_id", "left").join(regions, "query_id", "left")
    return out.select("query_id", (1 + F.coalesce("inner", F.lit(0)) * (1 << space.d)).alias("nodes"), F.coalesce("regions", F.lit(0)).alias("regions"))


def query_plan(queries: DataFrame, h: Histogram, owners: list[tuple]) -> DataFrame:
    """(query_id, n_regions, n_peers, single_peer, n_runs, sent, evaluated, suppressed) of a batch."""
    spark = queries.sparkSession
    own = spark.createDataFrame([(o[0], o[2]) for o in owners], "region_id long, peer string")
    s = relevant_batch(queries, h).join(hinted(own, h), "region_id")
    line = Window.partitionBy("query_id").orderBy("region_id")
    s = s.withColumn("new_run", (F.col("region_id") - F.lag("region_id", 1, -2).over(line) > 1).cast("int"))
    out = s.groupBy("query_id").agg(F.count("*").alias("n_regions"), F.countDistinct("peer").alias("n_peers"), F.sum("new_run").alias("n_runs"))
    return out.select("query_id", "n_regions", "n_peers", (F.col("n_peers") == 1).alias("single_peer"), "n_runs", F.col("n_regions").alias("sent"), F.col("n_peers").alias("evaluated"), (F.col("n_regions") - F.col("n_peers")).alias("suppressed"))
