"""Load balancing beyond placement: replicas of hot regions, peers that trade regions, trees weighted by queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import Space
from ..plans.histogram import Histogram, build_midpoint
from ..plans.ring import Ring
from .feeding import hinted, lookup
from .regionquery import relevant_batch


def region_load(queries: DataFrame, h: Histogram, counts: DataFrame) -> list[tuple[int, int]]:
    """(region_id, load) for every region: rows scanned there over all queries. As many rows as regions."""
    n = relevant_batch(queries, h).groupBy("region_id").agg(F.count("*").alias("q")).join(counts.select("region_id", "n"), "region_id")
    load = {r.region_id: r.q * r.n for r in n.collect()}
    return [(x.region_id, load.get(x.region_id, 0)) for x in h.leaves]


def peer_load(owners: list[tuple], load: list[tuple[int, int]], ring: Ring) -> dict[str, float]:
    """Load of each peer; a region with several owners is shared equally among them."""
    held: dict[int, list[str]] = {}
    for region, _, peer, _ in owners:
        held.setdefault(region, []).append(peer)
    out = {n: 0.0 for n, _ in ring.peers}
    for region, x in load:
        for p in held[region]:
            out[p] += x / len(held[region])
    return out


def replicate(owners: list[tuple], load: list[tuple[int, int]], ring: Ring, regions: int, copies: int) -> list[tuple]:
    """Owners with more rows for the regions of most load: the next ``copies`` peers on the ring hold them, too."""
    names = [n for n, _ in ring.peers]
    hot = {r for r, x in sorted(load, key=lambda t: (-t[1], t[0]))[:regions] if x}
    out = list(owners)
    for region, key, peer, _ in owners:
        if region in hot:
            i = names.index(peer)
            out += [(region, key, names[(i + s) % len(names)], -1) for s in range(1, min(copies, len(names) - 1) + 1)]
    return out


def trade(owners: list[tuple], load: list[tuple[int, int]], ring: Ring, rounds: int | None = None) -> list[tuple]:
    """Owners after trades: the idlest peer takes the region from the busiest one that brings the two closest together.

    A greedy step at a time on the driver (regions and peers are metadata), until no trade lowers the busier one.
    """
    held: dict[str, dict[int, int]] = {n: {} for n, _ in ring.peers}
    by = dict(load)
    for region, _, peer, _ in owners:
        held[peer][region] = by[region]
    total = {p: sum(r.values()) for p, r in held.items()}
    for _ in range(rounds if rounds is not None else 4 * len(owners)):
        busy, idle = max(total, key=lambda p: (total[p], p)), min(total, key=lambda p: (total[p], p))
        gap = total[busy] - total[idle]
        able = [(abs(gap - 2 * x), r) for r, x in held[busy].items() if 0 < x < gap]
        if not able:
            break
        r = min(able)[1]
        held[idle][r] = held[busy].pop(r)
        total[busy], total[idle] = total[busy] - by[r], total[idle] + by[r]
    peer = {r: p for p, rs in held.items() for r in rs}
    return [(r, k, peer[r], d if peer[r] == p else -1) for r, k, p, d in owners]


def build_weighted(train: DataFrame, space: Space, queries: DataFrame, first: Histogram, target: int, placed) -> Histogram:
    """A midpoint tree on rows weighted by the queries of their region in a first histogram: hot areas get more regions."""
    hot = relevant_batch(queries, first).groupBy("region_id").agg(F.count("*").alias("__q"))
    rows = lookup(placed(train, space), first).join(hinted(hot, first), "region_id", "left").withColumn("__weight", 1 + F.coalesce("__q", F.lit(0)))
    return build_midpoint(rows.drop("region_id"), space, target, weight="__weight")
