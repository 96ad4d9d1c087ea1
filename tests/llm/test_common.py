import os

import pytest
from pyspark.sql import functions as F

from zonering.llm import common


@pytest.mark.parametrize("max_rows, hot", [(1000, 1 << 17), (0, 1 << 17), (0, 5), (0, 0)])
def test_looked_up_is_a_left_join(spark, monkeypatch, max_rows, hot):
    monkeypatch.setattr(common, "HOT_ROWS", hot)
    rows = [(k % 7 if k % 3 else 100, k, "x") for k in range(60)]
    big = spark.createDataFrame(rows, "key long, id long, `a.b` string")
    counts = big.groupBy("key").agg(F.count("*").alias("n"))
    small = counts.where("key <> 3").withColumn("value", F.col("key") * 10)
    got = common.looked_up(big, small, ["key"], "n", max_rows, nowhere=F.col("key") == 3)
    assert got.columns == ["key", "id", "a.b", "value"]
    assert sorted(map(str, map(tuple, got.collect()))) == sorted(str((*r, None if r[0] == 3 else r[0] * 10)) for r in rows)


def test_broadcasts_are_bounded_by_rows_and_bytes(spark, monkeypatch):
    df = spark.createDataFrame([(k, "é" * 10) for k in range(10)], "k long, t string")
    assert common.fits(df, 10) and not common.fits(df, 9) and common.fits(df.limit(0), 0)
    monkeypatch.setattr(common, "SENT_BYTES", 199)
    assert not common.fits(df, 10) and common.fits(df.select("k"), 10)


def test_scratch_deletes_what_was_written_meanwhile(spark):
    kept = common.shared_table(spark.range(3), "kept")
    with common.scratch(spark):
        gone = common.shared_table(spark.range(3), "gone")
        assert gone.count() == 3
    assert not os.path.exists(gone.shared_path.removeprefix("file:")) and kept.count() == 3
    common.discard(kept)
    assert not os.path.exists(kept.shared_path.removeprefix("file:"))


def test_a_cluster_needs_a_shared_folder(monkeypatch):
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Conf:
        def get(self, key, default):
            return default

    class Session:
        conf, sparkContext = Conf(), Context()

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        common.shared_dir(Session())
