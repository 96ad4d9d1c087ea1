"""What queries share: planes with cells, trained trees and stores, kept for the session that made them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.feeding import feed, lookup, open_store, placed
from ..plans.histogram import Histogram, build_median, build_midpoint, build_range, build_uniform
from ..plans.ring import assign, make_ring
from ..sources.planes import PLANES
from ..sources.shared import shared_path

_KEPT: dict = {}


def kept(spark: SparkSession, key: tuple, make):
    key = (spark.sparkContext.applicationId, *key)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def rows(spark: SparkSession, sf_dir: str, plane: str) -> DataFrame:
    space, read, *_ = PLANES[plane]
    return placed(read(spark, sf_dir), space)


def trained(spark: SparkSession, sf_dir: str, plane: str, target: int | None = 160, threshold: int | None = None, kind: str = "midpoint", curve: str = "z") -> Histogram:
    """The plane's tree, trained now: for queries that read the table for nothing else."""
    space, read, *_ = PLANES[plane]
    train = read(spark, sf_dir)
    if kind == "median":
        return build_median(train, space, target, threshold)
    if kind == "uniform":
        return build_uniform(train, space, target)
    if kind == "range":
        return build_range(train, space, target)
    return build_midpoint(train, space, target, threshold, curve=curve)


def tree(spark: SparkSession, sf_dir: str, plane: str, target: int | None = 160, threshold: int | None = None, kind: str = "midpoint", curve: str = "z") -> Histogram:
    """The plane's tree, trained once for a session."""
    return kept(spark, ("tree", sf_dir, plane, target, threshold, kind, curve), lambda: trained(spark, sf_dir, plane, target, threshold, kind, curve))


def at(spark: SparkSession, sf_dir: str, plane: str, target: int = 160, **kw) -> DataFrame:
    """The plane's rows with cells, z and region_id."""
    return lookup(rows(spark, sf_dir, plane), tree(spark, sf_dir, plane, target, **kw))


def store(spark: SparkSession, sf_dir: str, plane: str, target: int = 160) -> DataFrame:
    """The plane's rows stored by region, read lazily."""

    def make():
        path = shared_path(spark, f"store-{plane}")
        feed(rows(spark, sf_dir, plane), tree(spark, sf_dir, plane, target), path)
        return open_store(spark, path)  # with its list of files, so that a query does not list them again

    return kept(spark, ("store", sf_dir, plane, target), make)


def owners(spark: SparkSession, sf_dir: str, plane: str, peers: int = 16, target: int = 160, **kw) -> list[tuple]:
    return assign(tree(spark, sf_dir, plane, target, **kw), make_ring(peers))


def boxes(spark: SparkSession, sf_dir: str, half: int, every: int = 50) -> DataFrame:
    """(query_id, lo, hi) in cells around every event whose id ``every`` divides."""
    side = PLANES["events"][0].side
    low = F.array(*[F.greatest(F.col(c) - half, F.lit(0)) for c in ("c0", "c1")])
    high = F.array(*[F.least(F.col(c) + half, F.lit(side)) for c in ("c0", "c1")])
    return rows(spark, sf_dir, "events").where(F.col("event_id") % every == 0).select(F.col("event_id").alias("query_id"), low.alias("lo"), high.alias("hi"))


def line_boxes(spark: SparkSession) -> DataFrame:
    """200 boxes of 64 x 64 cells all over the plane of lines."""
    i = F.col("id")
    return spark.range(200).select(i.alias("query_id"), F.array(i * 37 % 960, i * 91 % 768).alias("lo"), F.array(i * 37 % 960 + 64, i * 91 % 768 + 64).alias("hi"))
