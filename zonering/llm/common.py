"""What the operators share: the shared folder, written intermediate tables, checked broadcasts."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from contextlib import contextmanager

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Characters that separate words, as a class that Java, RE2 and Python read alike; one by one, which Java tests by a table.
SPACE = r"\x20\x09\x0A\x0B\x0C\x0D"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Only a session of one machine may leave it unset (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise ValueError("spark.checkpoint.dir is unset: executors would write to folders that others cannot read")
        base = "file://" + tempfile.mkdtemp(prefix="zonering-")
        spark.sparkContext.setCheckpointDir(base)
    return base


def shared_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/zonering/{label}-{uuid.uuid4().hex}"


_SCRATCH: list[list[str]] = []


@contextmanager
def scratch(spark: SparkSession):
    """Deletes at its end what ``shared_table`` wrote meanwhile: for a block whose result is itself written before it ends."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        for path in _SCRATCH.pop():
            remove_path(spark, path)


def shared_table(df: DataFrame, label: str) -> DataFrame:
    """df written to the shared folder and read back: cuts the lineage, and survives the loss of any executor."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.shared_path = path
    if _SCRATCH:
        _SCRATCH[-1].append(path)
    return out


def remove_path(spark: SparkSession, path: str) -> None:
    """Deletes a folder of the shared file system."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def discard(*tables: DataFrame) -> None:
    """Deletes what ``shared_table`` wrote for these tables, once nothing that is still to run reads them."""
    for t in tables:
        remove_path(t.sparkSession, t.shared_path)


#: Bytes of texts that a broadcast may have.
SENT_BYTES = 64 << 20


def fits(df: DataFrame, max_rows: int) -> bool:
    """Whether a count shows at most max_rows rows of df, with at most SENT_BYTES of texts."""
    texts = [f.name for f in df.schema.fields if f.dataType.typeName() in ("string", "binary")]
    held = sum((F.coalesce(F.octet_length(quoted(c)), F.lit(0)) for c in texts), F.lit(0))
    n, size = df.limit(max_rows + 1).agg(F.count("*"), F.coalesce(F.sum(held), F.lit(0))).first()
    return n <= max_rows and size <= SENT_BYTES


def bounded_broadcast(df: DataFrame, max_rows: int) -> DataFrame:
    """df, hinted for broadcast if it ``fits``; otherwise as it is, so that Spark shuffles."""
    return F.broadcast(df) if fits(df, max_rows) else df


#: Rows with one key beyond which the key's rows are spread in a shuffled look-up.
HOT_ROWS = 1 << 17


def looked_up(big: DataFrame, small: DataFrame, keys: list[str], rows: str, max_rows: int = 500_000, nowhere=None) -> DataFrame:
    """big with the columns of small, null where small has no row with its keys (not null in either, unique in small).

    small is sent along if it ``fits`` max_rows. Otherwise both are shuffled, but for keys that
    over HOT_ROWS rows of big have (``rows`` of small says how many): these are few, and sent along, and big's rows with
    them are spread. So are rows for which ``nowhere`` holds; small knows nothing of them.
    """
    if fits(small, max_rows):
        return big.join(F.broadcast(small.drop(rows)), keys, "left")
    value = F.struct(*[c for c in small.columns if c not in (*keys, rows)])
    hot = small.where(F.col(rows) > HOT_ROWS).select(*keys, value.alias("__hot"))
    cold = small.where(F.col(rows) <= HOT_ROWS).select(*keys, F.lit(0).cast("long").alias("__spread"), value.alias("__cold"))
    apart = F.col("__hot").isNotNull() if nowhere is None else F.col("__hot").isNotNull() | nowhere
    out = big.join(F.broadcast(hot), keys, "left")
    out = out.withColumn("__spread", F.when(apart, F.pmod(F.monotonically_increasing_id(), F.lit(1024)) + 1).otherwise(F.lit(0)).cast("long"))
    out = out.join(cold, [*keys, "__spread"], "left").withColumn("__value", F.coalesce("__hot", "__cold"))
    return out.select(*map(quoted, big.columns), "__value.*")


def lowered(column):
    """A-Z to a-z and nothing else."""
    return F.translate(column, UPPER, LOWER)


def n_words(column):
    """Number of maximal runs of characters that are no white space; 0 for null."""
    return F.coalesce(F.regexp_count(column, F.lit(f"[^{SPACE}]+")), F.lit(0)).cast("long")


def quoted(name: str):
    """The column of this very name."""
    return F.col(f"`{name.replace('`', '``')}`")


def free_names(df: DataFrame, *names: str) -> DataFrame:
    """df without columns of these names (in any case), which the caller is about to add."""
    taken = {n.lower() for n in names}
    return df.select(*[quoted(c) for c in df.columns if c.lower() not in taken])


def aside(df: DataFrame, *names: str):
    """df with columns of these names out of the way, and a function that gives a result the columns of df back."""
    taken = {n.lower() for n in names}
    moved = {c: f"__own_{i}" for i, c in enumerate(df.columns) if c.lower() in taken}

    def restore(out: DataFrame) -> DataFrame:
        quoted = {c: f"`{c.replace('`', '``')}`" for c in df.columns}
        return out.select(*[F.col(moved.get(c, quoted[c])).alias(c) for c in df.columns])

    return df.withColumnsRenamed(moved), restore


def sent(spark: SparkSession, value):
    """A broadcast of the value's pickle, classes included, so that workers need not have this package; read with pickle.loads."""
    return spark.sparkContext.broadcast(cloudpickle.dumps(value))


def utf8(texts):
    """The UTF-8 of an Arrow text column, without a copy."""
    return texts.cast(pa.large_binary() if pa.types.is_large_string(texts.type) else pa.binary())


def computed(function, returns: str):
    """A column function that runs on Arrow batches: only its arguments go to Python, and only its results come back.

    It counts as not deterministic so that the optimizer neither repeats it nor moves it below a filter.
    """
    return F.arrow_udf(function, returns).asNondeterministic()


def release() -> None:
    """Gives memory that Arrow and the allocator hold for a next batch back, as a worker lives on between stages."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # the GNU library has it
    if trim:
        trim(0)
