import os

from pyspark.sql import functions as F

from zonering.operators.feeding import by_region, feed, lookup, open_store, placed
from zonering.plans.histogram import build_midpoint
from zonering.sources.planes import EVENTS, table
from zonering.sources.shared import shared_path
from zonering.streaming.feed import feed_stream


def test_stream_feeds_the_same_store(spark, sf):
    e = table(spark, sf, "events")
    h = build_midpoint(e, EVENTS, 40)
    source, out = shared_path(spark, "in"), shared_path(spark, "out")
    for i in range(2):  # every event comes twice
        e.write.parquet(f"{source}/copy={i}")
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{source}/copy=*")
    feed_stream(stream, h, out, shared_path(spark, "log"), "event_id", "ts", "40 days").awaitTermination()
    got = spark.read.parquet(out).groupBy(F.col("region_id").cast("long").alias("r")).count()
    want = lookup(placed(e, EVENTS), h).groupBy(F.col("region_id").alias("r")).count()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_tasks_follow_from_rows_not_from_regions(spark):
    """A region with ten files' worth of rows, most of them in one cell, is written by ten tasks or more."""
    e = spark.range(50_000).selectExpr("id AS event_id", "TIMESTAMP_NTZ'2024-01-10 00:00:00' AS ts", "CASE WHEN id % 3 = 0 THEN 700.0D ELSE 10.5D END AS value")
    h = build_midpoint(e, EVENTS, 4)
    rows = by_region(lookup(placed(e, EVENTS), h), 50_000, 3_000)
    held = rows.groupBy(F.spark_partition_id().alias("t")).agg(F.count("*").alias("n"), F.collect_set("region_id").alias("r")).collect()
    assert max(r.n for r in held) < 6_000
    spread = {}
    for r in held:
        for region in r.r:
            spread[region] = spread.get(region, 0) + 1
    assert max(spread.values()) >= 10
    path = shared_path(spark, "store")
    feed(placed(e, EVENTS), h, path, rows_per_file=3_000)
    files = [len([f for f in names if f.endswith(".parquet")]) for _, _, names in os.walk(path.removeprefix("file:").replace("//", "/", 1)) if names]
    assert max(files) >= 10 and open_store(spark, path).count() == 50_000
    assert dict(open_store(spark, path).dtypes)["region_id"] == "bigint"
