"""Feeding: each row's region by a lookup in the histogram, its owner by the ring, and a store partitioned by region.

The store is cut by region, not by peer: a peer that joins or leaves changes the small ownership table and no file.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.space import Space, morton, with_cells, with_curve
from ..plans.histogram import Histogram
from ..sources.shared import sent

CASE_LEAVES = 256


def placed(df: DataFrame, space: Space, out_of_domain: str = "clamp") -> DataFrame:
    """df with cells and z."""
    return with_curve(with_cells(df, space, out_of_domain), space)


def hinted(df: DataFrame, h: Histogram) -> DataFrame:
    """A frame with a few rows for each region, hinted for broadcast if the histogram is small enough."""
    return sent(df, len(h.leaves))


def grid_depth(h: Histogram, limit: int = 20_000) -> int:
    """The finest level on which the leaves still cover at most ``limit`` boxes or four for each leaf."""
    limit = max(limit, 4 * len(h.leaves))
    if limit not in h.depths:
        h.depths[limit] = next((d for d in range(h.space.bits, -1, -1) if _covers_at_most(h, 1 << h.space.bits - d, limit)), 0)
    return h.depths[limit]


def _covers_at_most(h: Histogram, side: int, limit: int) -> bool:
    """Whether the leaves meet at most ``limit`` boxes of this side."""
    rows = 0
    for n in h.leaves:
        cells = 1
        for a, b in zip(n.lo, n.hi):
            cells *= -(-b // side) - a // side
        rows += cells
        if rows > limit:
            return False
    return True


def on_grid(df: DataFrame, space: Space, depth: int, lo: str = "lo", hi: str = "hi") -> DataFrame:
    """df with a row and ``g`` (Z position on that level) for each box of the level that its box [lo, hi) meets."""
    shift = space.bits - depth
    out = df
    for i, c in enumerate(space.cells):
        first, last = F.shiftright(F.get(lo, i), shift), F.shiftright(F.get(hi, i) - 1, shift)
        out = out.withColumn(f"__g{i}", F.explode(F.when(last >= first, F.sequence(first, last)).otherwise(F.array().cast("array<bigint>"))))
    names = [f"__g{i}" for i in range(space.d)]
    return out.withColumn("g", morton([F.col(n) for n in names], max(depth, 1))).drop(*names)


def first_box(space: Space, depth: int, *lows: str) -> Column:
    """Number of the first box of the level that boxes with these lower corners have in common, if any: for joins on ``g`` that are to meet once."""
    shift = space.bits - depth
    return morton([F.shiftright(F.greatest(*[F.get(lo, i) for lo in lows]), shift) for i in range(space.d)], max(depth, 1))


def _case(h: Histogram) -> Column:
    """Nested conditions on z, a binary search compiled into the row's code."""
    starts = [h.z_range(n)[0] for n in h.leaves]

    def part(a, b):
        if b - a == 1:
            return F.lit(h.leaves[a].region_id).cast("long")
        mid = (a + b) // 2
        return F.when(F.col("z") < starts[mid], part(a, mid)).otherwise(part(mid, b))

    return F.when(F.col("z").isNotNull(), part(0, len(starts)))


def lookup(df: DataFrame, h: Histogram, strategy: str = "join", owners: list[tuple] | None = None) -> DataFrame:
    """df (with cells and z) with region_id; null for rows without a cell. owners: adds peer in the same join.

    join: leaves are spread over the boxes of one coarse level; rows meet them on that level's number and keep the one
    whose interval or box holds them. case (few leaves of one Z interval each): no join at all.
    """
    spark, space = df.sparkSession, h.space
    if strategy == "case":
        if not h.aligned or h.curve != "z" or len(h.leaves) > CASE_LEAVES:
            raise ValueError("case: for at most 256 leaves that are intervals of the Z curve")
        out = df.withColumn("region_id", _case(h))
        return out if owners is None else out.join(sent(spark.createDataFrame([(o[0], o[2]) for o in owners], "region_id long, peer string"), len(owners)), "region_id", "left")
    depth = grid_depth(h)
    leaves = on_grid(h.leaves_df(spark).select("region_id", "z_lo", "z_hi", "lo", "hi"), space, depth)
    if owners is not None:
        leaves = leaves.join(hinted(spark.createDataFrame([(o[0], o[2]) for o in owners], "region_id long, peer string"), h), "region_id")
    if h.aligned:
        leaves = leaves.drop("lo", "hi")
        inside = (F.col("z") >= F.col("z_lo")) & (F.col("z") < F.col("z_hi"))
    else:
        inside = reduce(lambda a, b: a & b, ((F.col(c) >= F.get("lo", i)) & (F.col(c) < F.get("hi", i)) for i, c in enumerate(space.cells)))
        leaves = leaves.drop("z_lo", "z_hi")
    coarse = F.shiftright("z", space.d * (space.bits - depth))
    leaves = leaves.withColumnRenamed("g", "__g")
    leaves = hinted(leaves, h)
    keep = [*df.columns, "region_id", *(["peer"] if owners is not None else [])]
    return df.join(leaves, (coarse == F.col("__g")) & inside, "left").select(*keep)


def by_region(rows: DataFrame, total: int, rows_per_file: int) -> DataFrame:
    """rows (with region_id and z) dealt to tasks of about rows_per_file rows, cut by ranges of region and curve position.

    A region with more rows than that is spread over as many tasks as it fills, small ones share a task, and rows of one
    cell, or repeated ones, are cut by a number of their own.
    """
    parts = max(-(-total // rows_per_file), int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = rows.withColumn("__n", F.monotonically_increasing_id()).repartitionByRange(parts, "region_id", "z", "__n")
    return rows.sortWithinPartitions("region_id", "z").drop("__n")


def feed(df: DataFrame, h: Histogram, path: str, owners: list[tuple] | None = None, mode: str = "overwrite", rows_per_file: int = 5_000_000) -> None:
    """Stores df (with cells and z) by region, in curve order within each file, with one shuffle.

    The number of tasks follows from the number of rows, which one pass counts, not from that of regions. Rows without a
    region are stored under the default partition.
    """
    by_region(lookup(df, h, owners=owners), df.count(), rows_per_file).write.mode(mode).partitionBy("region_id").parquet(path)


def open_store(spark, path: str) -> DataFrame:
    """The stored rows; region_id is a partition column of longs, so that any filter or join on it prunes files."""
    schema = spark.read.parquet(path).schema
    fields = [T.StructField(f.name, T.LongType() if f.name == "region_id" else f.dataType) for f in schema.fields]
    return spark.read.schema(T.StructType(fields)).parquet(path)


def feed_archives(archives: dict[str, tuple[DataFrame, dict[str, str]]], space: Space, h: Histogram) -> DataFrame:
    """Rows of several archives, brought to the space's columns, with region_id; archives: name to (rows, column to SQL expression)."""
    parts = [placed(df.select(F.lit(name).alias("archive"), *[F.expr(e).alias(c) for c, e in mapping.items()]), space) for name, (df, mapping) in archives.items()]
    return lookup(reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts), h)


def feed_cost(assigned: DataFrame, gateway: str) -> DataFrame:
    """(mode, messages): a message for each row, or one for each gateway and region."""
    one = assigned.where("region_id is not null").groupBy(gateway, "region_id").agg(F.count("*").alias("n"))
    return one.agg(F.sum("n").alias("single"), F.count("*").alias("bulk")).select(F.explode(F.map_from_arrays(F.array(F.lit("single"), F.lit("bulk")), F.array(F.coalesce("single", F.lit(0)), "bulk"))).alias("mode", "messages"))
