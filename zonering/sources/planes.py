"""Archives, a common schema for their objects, and the test spaces over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.space import Dim, Space, with_sky

EVENTS = Space((Dim("ts", "ts", "2024-01-01 00:00:00", days=31), Dim("value", "value", 0, 1024)))
#: The same with cells a thousand times as fine in each dimension, for tables whose hot cells would outgrow a region.
FINE = Space(EVENTS.dims, 20)
LINES = Space((Dim("quantity", "l_quantity", 0, 64), Dim("price", "l_extendedprice", 0, 131072)))
SKY = Space((Dim("ra", "ra", 0, 360, periodic=True), Dim("dec", "dec", -90, 90)))
ORDERS = Space((Dim("date", "o_orderdate", "1995-01-01 00:00:00", days=2405), Dim("price", "o_totalprice", 0, 524288)))
ACCOUNTS = Space((Dim("nation", "x", 0, 32), Dim("balance", "y", -1024, 11264)))
PARTS = Space((Dim("size", "p_size", 0, 64), Dim("price", "p_retailprice", 896, 1024)))
TIES = Space((Dim("discount", "l_discount", 0, 0.16), Dim("tax", "l_tax", 0, 0.16)))
TEXTS = Space((Dim("chars", "n_chars", 0, 262144),))
CUBE = Space(tuple(Dim(f"e{i}", f"e{i}", -1, 1) for i in (1, 2, 3)))


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """An archive from files (parquet, orc, csv, json) or over JDBC (fmt jdbc: options url, dbtable, ...)."""
    reader = spark.read.format(fmt).options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.load() if fmt == "jdbc" else reader.load(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def to_common(df: DataFrame, archive: str, obj_id: str, coordinates: dict[str, str], keep: tuple[str, ...] = ()) -> DataFrame:
    """An archive's objects in the common schema: obj_id, archive, its coordinates by name, and attributes."""
    return df.select(F.expr(obj_id).cast("long").alias("obj_id"), F.lit(archive).alias("archive"), *[F.expr(e).cast("double").alias(n) for n, e in coordinates.items()], *keep)


def union_archives(parts: list[DataFrame]) -> DataFrame:
    """Several archives in one space; attributes that one lacks are null."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p, allowMissingColumns=True)
    return out


def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers as two archives of one space."""
    c = to_common(table(spark, sf_dir, "customer"), "c", "c_custkey", {"x": "c_nationkey", "y": "c_acctbal"}, ("c_mktsegment",))
    return union_archives([c, to_common(table(spark, sf_dir, "supplier"), "s", "s_suppkey", {"x": "s_nationkey", "y": "s_acctbal"})])


def sky(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_sky(table(spark, sf_dir, "embeddings")).select("vec_id", "label", "ra", "dec")


def cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select("vec_id", "label", *[F.get("embedding", i - 1).cast("double").alias(f"e{i}") for i in (1, 2, 3)])


#: Name: space, rows, key, archive column.
PLANES = {
    "events": (EVENTS, lambda s, d: table(s, d, "events"), "event_id", "event_type"),
    "fine": (FINE, lambda s, d: table(s, d, "events"), "event_id", "event_type"),
    "lines": (LINES, lambda s, d: table(s, d, "lineitem"), None, "l_returnflag"),
    "sky": (SKY, sky, "vec_id", "label"),
    "orders": (ORDERS, lambda s, d: table(s, d, "orders"), "o_orderkey", "o_orderstatus"),
    "accounts": (ACCOUNTS, accounts, "obj_id", "archive"),
    "parts": (PARTS, lambda s, d: table(s, d, "part"), "p_partkey", "p_type"),
    "ties": (TIES, lambda s, d: table(s, d, "lineitem"), None, "l_linestatus"),
    "texts": (TEXTS, lambda s, d: table(s, d, "documents").select("doc_id", "lang", "n_chars"), "doc_id", "lang"),
    "cube": (CUBE, cube, "vec_id", "label"),
}


def quarantine(df: DataFrame, space: Space) -> DataFrame:
    """(reason, n) of rows that go to no region, or that are clamped into one: null, nan, out_of_domain."""
    reason = None
    for dim in space.dims:
        v = dim.value()
        bad = F.when(v.isNull(), "null")
        if dim.days:
            bad = bad.when((v < 0) | (v >= dim.micros), "out_of_domain")
        else:
            bad = bad.when(F.isnan(v), "nan").when((v < float(dim.lo)) | (v >= float(dim.hi)), "out_of_domain")
        reason = bad if reason is None else F.coalesce(reason, bad)
    return df.select(F.coalesce(reason, F.lit("ok")).alias("reason")).groupBy("reason").agg(F.count("*").alias("n"))
