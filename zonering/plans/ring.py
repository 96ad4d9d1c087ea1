"""The key ring: regions at equal distances, peers at hashed places, each region with the nearest peer.

Rings and ownership are metadata, as many rows as regions and peers; ``assign_asof`` is the same for frames of them.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.space import ring_distance
from .histogram import Histogram

M = 1 << 32
OWNERS = "region_id long, region_key long, peer string, dist long"


@dataclass(frozen=True)
class Ring:
    peers: tuple[tuple[str, int], ...]
    m: int = M

    def df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(list(self.peers), "peer string, peer_key long")


def make_ring(names: int | list[str], placement: str = "hash", m: int = M) -> Ring:
    """Peers (a count makes peer-0, peer-1, ...) by the first 32 bits of their names' md5, or at equal distances (placement even)."""
    names = [f"peer-{i}" for i in range(names)] if isinstance(names, int) else names
    key = (lambda i, n: i * m // len(names)) if placement == "even" else (lambda i, n: int(hashlib.md5(n.encode()).hexdigest()[:8], 16) % m)
    return Ring(tuple(sorted(((n, key(i, n)) for i, n in enumerate(names)), key=lambda p: (p[1], p[0]))), m)


def region_keys(h: Histogram, m: int = M, mapping: str = "curve") -> list[tuple[int, int]]:
    """(region_id, key): ascending and equidistant, or hashed from the leaf (mapping random: no curve)."""
    if mapping == "curve":
        return [(n.region_id, n.region_id * m // len(h.leaves)) for n in h.leaves]
    return [(n.region_id, int(hashlib.md5(f"{n.depth}:{n.prefix}".encode()).hexdigest()[:8], 16) % m) for n in h.leaves]


def assign(h: Histogram, r: Ring, mapping: str = "curve") -> list[tuple[int, int, str, int]]:
    """(region_id, region_key, peer, dist): the peer nearest on the ring; of two equally near, the one with the smaller key."""
    places = [k for _, k in r.peers]
    out = []
    for region, key in region_keys(h, r.m, mapping):
        i = bisect_left(places, key)
        near = []
        for j in (i - 1, i % len(places)):
            name, place = r.peers[j]
            gap = abs(place - key)
            near.append((min(gap, r.m - gap), place, name))
        dist, _, name = min(near)
        out.append((region, key, name, dist))
    return out


def owners_df(spark: SparkSession, owners: list[tuple]) -> DataFrame:
    return spark.createDataFrame(owners, OWNERS)


def assign_asof(regions: DataFrame, peers: DataFrame, m: int = M) -> DataFrame:
    """As ``assign``, for frames (region_id, region_key) and (peer, peer_key): both neighbours by windows over their union.

    The windows are cut by the key's high bits; each part gets the last peer before it and the first after it from a
    second, tiny pass over the parts, so no window holds all rows.
    """
    part = lambda k: F.call_function("div", k, F.lit(m // 256))
    both = regions.select("region_id", F.col("region_key").alias("k"), F.lit(None).cast("struct<peer_key:long,peer:string>").alias("p"))
    both = both.union(peers.select(F.lit(None).cast("long"), F.col("peer_key"), F.struct("peer_key", "peer"))).withColumn("g", part(F.col("k")))
    edge = peers.groupBy(part(F.col("peer_key")).alias("g")).agg(F.min(F.struct("peer_key", "peer")).alias("low"), F.max(F.struct("peer_key", "peer")).alias("high"))
    edge = regions.sparkSession.range(256).select(F.col("id").alias("g")).join(edge, "g", "left")
    whole = Window.orderBy("g")
    last, first = F.max("high").over(Window.partitionBy()), F.min("low").over(Window.partitionBy())
    edge = edge.select("g", F.coalesce(F.last("high", True).over(whole.rowsBetween(Window.unboundedPreceding, -1)), last).alias("prev"), F.coalesce(F.first("low", True).over(whole.rowsBetween(1, Window.unboundedFollowing)), first).alias("next"))
    up = Window.partitionBy("g").orderBy("k", F.col("p").isNull())
    down = Window.partitionBy("g").orderBy(F.desc("k"), F.col("p").isNull())
    near = both.withColumn("a", F.last("p", True).over(up.rowsBetween(Window.unboundedPreceding, Window.currentRow))).withColumn("b", F.last("p", True).over(down.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    near = near.where("region_id is not null").join(F.broadcast(edge), "g").select("region_id", F.col("k").alias("region_key"), F.explode(F.array(F.coalesce("a", "prev"), F.coalesce("b", "next"))).alias("p"))
    one = near.groupBy("region_id", "region_key").agg(F.min(F.struct(ring_distance(F.col("p.peer_key"), F.col("region_key"), m).alias("dist"), F.col("p.peer_key").alias("peer_key"), F.col("p.peer").alias("peer"))).alias("n"))
    return one.select("region_id", "region_key", F.col("n.peer").alias("peer"), F.col("n.dist").alias("dist"))


def join_peer(r: Ring, name: str) -> Ring:
    """The ring with one more peer, which takes over the regions it is now nearest to."""
    return Ring(tuple(sorted({*r.peers, *make_ring([name], m=r.m).peers}, key=lambda p: (p[1], p[0]))), r.m)


def leave_peer(r: Ring, name: str) -> Ring:
    return Ring(tuple(p for p in r.peers if p[0] != name), r.m)


def moves(h: Histogram, before: Ring, after: Ring, spark: SparkSession) -> DataFrame:
    """(region_id, old_peer, new_peer, rows) of the regions that change hands."""
    a, b = {x[0]: x[2] for x in assign(h, before)}, {x[0]: x[2] for x in assign(h, after)}
    rows = [(n.region_id, a[n.region_id], b[n.region_id], n.count) for n in h.leaves if a[n.region_id] != b[n.region_id]]
    return spark.createDataFrame(rows, "region_id long, old_peer string, new_peer string, rows long")


def leaf_set(r: Ring, peer: str, k: int = 2) -> list[str]:
    """The k peers before and the k after a peer on the ring."""
    names = [n for n, _ in r.peers]
    i = names.index(peer)
    return [names[(i + s) % len(names)] for s in (*range(-k, 0), *range(1, k + 1))]


def neighbours_of(peers: DataFrame, m: int = M) -> DataFrame:
    """(peer, pred, succ) around the ring of a frame (peer, peer_key). Windows hold a 256th of the ring; what lies beyond comes from the parts' ends."""
    p = peers.withColumn("g", F.call_function("div", F.col("peer_key"), F.lit(max(1, m // 256))))
    end = F.struct("peer_key", "peer")
    edge = p.groupBy("g").agg(F.min(end).alias("low"), F.max(end).alias("high"))  # a row for each part
    parts, whole = Window.orderBy("g"), Window.partitionBy()
    prev = F.coalesce(F.lag("high").over(parts), F.max("high").over(whole))
    after = F.coalesce(F.lead("low").over(parts), F.min("low").over(whole))
    edge = edge.select("g", prev.getField("peer").alias("prev"), after.getField("peer").alias("next"))
    line = Window.partitionBy("g").orderBy("peer_key", "peer")
    return p.join(F.broadcast(edge), "g").select("peer", F.coalesce(F.lag("peer").over(line), "prev").alias("pred"), F.coalesce(F.lead("peer").over(line), "next").alias("succ"))


def neighbours(r: Ring, spark: SparkSession) -> DataFrame:
    """(peer, pred, succ) around the ring."""
    return neighbours_of(r.df(spark), r.m)
