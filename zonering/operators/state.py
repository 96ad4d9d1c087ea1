"""What a peer knows and shows: its regions, its neighbours on the ring, and a query in several histograms."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..plans.histogram import Histogram
from ..plans.ring import Ring, assign, leaf_set
from .regionquery import Area, relevant, runs


def peer_states(h: Histogram, r: Ring, spark: SparkSession) -> DataFrame:
    """(peer, n_regions, first_region, last_region, pred, succ) of every peer."""
    names = [n for n, _ in r.peers]
    held: dict[str, list[int]] = {n: [] for n in names}
    for region, _, peer, _ in assign(h, r):
        held[peer].append(region)
    rows = [(n, len(held[n]), min(held[n], default=None), max(held[n], default=None), names[i - 1], names[(i + 1) % len(names)]) for i, n in enumerate(names)]
    return spark.createDataFrame(rows, "peer string, n_regions long, first_region long, last_region long, pred string, succ string")


def peer_state(h: Histogram, r: Ring, peer: str, k: int = 2) -> dict:
    """One peer's state: regions, their boxes, neighbours, and the histogram it has a copy of."""
    mine = {x[0] for x in assign(h, r) if x[2] == peer}
    return {"peer": peer, "regions": sorted(mine), "runs": runs(sorted(mine)), "boxes": [(n.lo, n.hi) for n in h.leaves if n.region_id in mine], "leaf_set": leaf_set(r, peer, k), "histogram": h.to_json()}


def compare_query(area: Area, histograms: dict[str, Histogram], spark: SparkSession) -> DataFrame:
    """(histogram, region_id, lo, hi) of the regions that a query meets in each histogram."""
    rows = []
    for name, h in histograms.items():
        hit = set(relevant(h, area.boxes(h.space)))
        rows += [(name, n.region_id, list(n.lo), list(n.hi)) for n in h.leaves if n.region_id in hit]
    return spark.createDataFrame(rows, "histogram string, region_id long, lo array<long>, hi array<long>")
