"""Token counts: rollups by source, language and tokenizer version, kept up by signed deltas in idempotent batches.

A batch of changes (inserts, deletes, revised counts) becomes signed documents and tokens, summed by key within the
batch; its sums are one folder named by the batch. Totals are sums over the folders that were committed. A committed
batch is never written again: under its name nothing more happens, whatever the changes, so readers that listed its
files find them. One that fails midway is not committed, does not count, and is written anew when it runs again.
``compact`` folds old batches into one.

Changes have op (insert, delete, revise), source, lang, tokenizer, tokens (long) and, for revise, old_tokens. Defined
cases: null counts are 0; null source, lang and tokenizer are keys of their own; repeated changes of one batch each
count; unknown ops raise an error; an empty batch commits an empty folder; other columns are not read.
"""

from __future__ import annotations

import base64
import pickle
import string

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SPACE, free_names, sent

KEYS = ["source", "lang", "tokenizer"]
SCHEMA = "source string, lang string, tokenizer string, n_docs long, n_tokens long"
_LETTERS = string.digits + string.ascii_letters
_SYMBOLS = "".join(f"\\x{b:02X}" for b in range(128) if chr(b) not in _LETTERS and b != 32 and not 9 <= b <= 13)
#: Tokenizer versions that are patterns: a token is a match. Parts are runs of letters, digits and all beyond ASCII, and single other characters.
PATTERNS = {"words-1": f"[^{SPACE}]+", "parts-1": rf"[{_LETTERS}\x{{80}}-\x{{10FFFF}}]+|[{_SYMBOLS}]"}


def pattern_counts(docs: DataFrame, versions: list[str], text: str = "text", revised=None) -> DataFrame:
    """docs with a row for each version: tokenizer, tokens. The text is read once and does not go along.

    revised: an expression of the text as it will be; adds revised_tokens, counted only where the two differ.
    """
    count = lambda x, v: F.coalesce(F.regexp_count(x, F.lit(PATTERNS[v])), F.lit(0)).cast("long")
    out = free_names(docs, "tokenizer", "tokens", "revised_tokens", "__new").withColumn("__new", F.col(text) if revised is None else revised)
    out = out.withColumns({f"__n{i}": count(F.col(text), v) for i, v in enumerate(versions)})  # a column each, so that none is counted twice
    rows = []
    for i, v in enumerate(versions):
        again = [] if revised is None else [F.when(F.col(text).eqNullSafe(F.col("__new")), F.col(f"__n{i}")).otherwise(count(F.col("__new"), v)).alias("revised_tokens")]
        rows.append(F.struct(F.lit(v).alias("tokenizer"), F.col(f"__n{i}").alias("tokens"), *again))
    out = out.withColumn("__c", F.array(*rows)).drop(text, "__new", *[f"__n{i}" for i in range(len(versions))])
    return out.select("*", F.inline("__c")).drop("__c")


def bpe_counts(docs: DataFrame, path: str, version: str, pattern: str, text: str = "text") -> DataFrame:
    """docs with tokenizer and tokens, counted with a public byte-level BPE: a ranks file (path, read on the driver and broadcast) and its split pattern."""
    with open(path, "rb") as lines:
        ranks = sent(docs.sparkSession, {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)})
    out = free_names(docs, "tokenizer", "tokens", "__bytes").withColumn("__bytes", F.coalesce(F.col(text), F.lit(""))).drop(text)

    def run(batches):
        import tiktoken

        coder = tiktoken.Encoding(version, pat_str=pattern, mergeable_ranks=pickle.loads(ranks.value), special_tokens={})
        for batch in batches:
            n = [len(coder.encode_ordinary(x.as_py())) for x in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array([version] * len(n), pa.string()), pa.array(n, pa.int64())], names=[*batch.schema.names[:-1], "tokenizer", "tokens"])

    return out.mapInArrow(run, T.StructType([*out.schema.fields[:-1], T.StructField("tokenizer", T.StringType()), T.StructField("tokens", T.LongType())]))


def signed(changes: DataFrame) -> DataFrame:
    """One row for each key that changes: the sums of signed documents and tokens."""
    op, tokens = F.col("op"), F.coalesce("tokens", F.lit(0))
    old = F.coalesce(F.col("old_tokens"), F.lit(0)) if "old_tokens" in changes.columns else F.lit(0)
    docs = F.when(op == "insert", 1).when(op == "delete", -1).when(op == "revise", 0).otherwise(F.raise_error(F.concat(F.lit("unknown op "), F.coalesce(op, F.lit("null")))))
    words = F.when(op == "insert", tokens).when(op == "delete", -tokens).otherwise(tokens - old)
    return changes.select(*KEYS, docs.cast("long").alias("d"), words.cast("long").alias("t")).groupBy(*KEYS).agg(F.sum("d").alias("n_docs"), F.sum("t").alias("n_tokens"))


class TokenRollup:
    """Totals in a folder with a subfolder for each batch. A compaction k has two: members-k, the batches it holds, and folded-k, their sums."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _committed(self) -> list[str]:
        """Names of the finished folders, by the file system the path is of."""
        jvm = self.spark._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(root):
            return []
        folders = [s.getPath() for s in fs.listStatus(root) if s.isDirectory()]
        return sorted(p.getName() for p in folders if fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))

    def _state(self) -> tuple[int, set[str], list[str]]:
        """Number of the last compaction (0: none), the batches it holds, and the folders whose sums count."""
        done = self._committed()
        last = max((int(n.removeprefix("folded-")) for n in done if n.startswith("folded-")), default=0)
        held = {r[0] for r in self.spark.read.text(f"{self.path}/members-{last}").collect()} if last else set()
        return last, held, [n for n in done if n.startswith("batch-") and n not in held] + [f"folded-{last}"] * bool(last)

    def commit(self, batch: str, changes: DataFrame) -> None:
        """Applies the batch, unless one of this name was committed before."""
        _, held, names = self._state()
        if f"batch-{batch}" not in held and f"batch-{batch}" not in names:
            signed(changes).write.mode("overwrite").parquet(f"{self.path}/batch-{batch}")

    def totals(self) -> DataFrame:
        """source, lang, tokenizer, n_docs, n_tokens; keys whose documents and tokens have all gone do not show."""
        names = self._state()[2]
        parts = self.spark.read.schema(SCHEMA).parquet(*[f"{self.path}/{n}" for n in names]) if names else self.spark.createDataFrame([], SCHEMA)
        return parts.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens")).where("n_docs <> 0 or n_tokens <> 0")

    def compact(self) -> None:
        """Folds all committed batches; until its last folder is there, readers see those of before."""
        last, held, names = self._state()
        if len(names) < 2:
            return
        held = sorted(held | {n for n in names if n.startswith("batch-")})
        self.spark.createDataFrame([(n,) for n in held], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/members-{last + 1}")
        self.totals().coalesce(1).write.mode("overwrite").parquet(f"{self.path}/folded-{last + 1}")
