"""Schemes to compare with: hashed placement, one central server, random leaf keys, message models."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import md5_key
from ..plans.histogram import Histogram
from ..plans.ring import Ring, assign
from ..sources.shared import shared_path, shared_table
from .regionquery import Area, descend


def hash_placement(df: DataFrame, buckets: int, key: list[str]) -> DataFrame:
    """df with region_id from a hash of the key: balanced, without locality, so that any area may touch each bucket."""
    return df.withColumn("region_id", md5_key(F.concat_ws("|", *[F.col(c).cast("string") for c in key])) % buckets)


def random_owners(h: Histogram, r: Ring) -> list[tuple]:
    """Owners of leaves that are hashed onto the ring one by one, without a curve."""
    return assign(h, r, mapping="random")


def descent_messages(h: Histogram, area: Area) -> int:
    """Messages to find an area's regions in a tree that is itself spread over the peers: one for each node visited."""
    return len(descend(h, area.boxes(h.space)))


def central(df: DataFrame, area: Area, space, where: str | None = None) -> DataFrame:
    """One server's answer: a scan with the area's test."""
    out = df.where(area.condition(space))
    return out.where(where) if where else out


def central_sorted(df: DataFrame, path: str, partitions: int = 16) -> None:
    """The server's table sorted by curve position, so that file statistics skip what an area does not meet."""
    df.repartitionByRange(partitions, "z").sortWithinPartitions("z").write.mode("overwrite").parquet(path)


def central_tables(df: DataFrame, spark, partitions: int = 16) -> tuple[DataFrame, DataFrame]:
    """The server's table as it comes, and sorted along the curve."""
    path = shared_path(spark, "central-sorted")
    central_sorted(df, path, partitions)
    return shared_table(df.drop("z"), "central"), spark.read.parquet(path)
