"""URL filters: a blocked Bloom filter of listed keys passes possible hits to an exact hash join; DataFrame functions only.

Keys are canonical: lower-cased host, then path. A rule (host, path prefix) fits its host, all subdomains and every
path it is a prefix of, so a URL's candidates for rules are its host suffixes with its path's prefixes of the lengths
that rules have; a listed URL is a whole host and path without its closing slash. Each key sets 4 bits of one 64-bit
block, and there is a block for every four keys. The blocks are one array, a scalar subquery; beyond ARRAY_BLOCKS they
are rows that candidates meet by block number, sent along up to SENT_BLOCKS and shuffled from there on, so the filter
stays as sharp with any number of keys. The join removes its false positives.

Canonical form: host is what follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; the path
then runs up to ``?``, ``#`` or the end. Null URLs and those without ``://`` have an empty host and path and fit
nothing. The longest rule wins (host and path together; of equally long ones the longer host, then block before
allow). Repeated pages each get a row; clashing columns are replaced; empty tables and lists work.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HOT_ROWS, bounded_broadcast, free_names, looked_up, lowered, quoted, shared_table

BITS_PER_KEY = 16
ARRAY_BLOCKS, SENT_BLOCKS = 1 << 17, 1 << 21
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def canonical(df: DataFrame, url: str = "url") -> DataFrame:
    """df with host and path."""
    u = F.coalesce(F.col(url), F.lit(""))
    return free_names(df, "host", "path").withColumn("host", lowered(F.regexp_extract(u, PARTS, 1))).withColumn("path", F.regexp_extract(u, PARTS, 2))


def url_key(host, path):
    """The key of a whole URL."""
    return F.concat(F.lit("u "), host, F.regexp_replace(path, "/$", ""))


def rule_key(host, path):
    return F.concat(F.lit("r "), host, F.lit(" "), path)


def _bits(h):
    """Mask of 4 bits from a hash."""
    out = None
    for i in range(4):
        bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.shiftrightunsigned(h, 6 * i).bitwiseAND(F.lit(63)).cast("int"))
        out = bit if out is None else out.bitwiseOR(bit)
    return out


def bloom_blocks(keys: DataFrame, n: int, max_blocks: int | None = None) -> tuple[DataFrame, int]:
    """The filter's blocks that are not empty (b, m), and their number with the empty ones; n: number of keys (column key)."""
    blocks = max(1, -(-n * BITS_PER_KEY // 64))
    blocks = blocks if max_blocks is None else min(blocks, max_blocks)
    return keys.select(block_of("key", blocks).alias("b"), _bits(F.xxhash64("key")).alias("m")).groupBy("b").agg(F.bit_or("m").alias("m")), blocks


def block_of(key, blocks: int):
    return F.pmod(F.shiftrightunsigned(F.xxhash64(key), 24), F.lit(blocks)).cast("long")


def bloom(keys: DataFrame, n: int, max_blocks: int | None = None) -> tuple[DataFrame, int]:
    """The filter as a frame of one array, and its number of blocks; n: number of keys (column key)."""
    rows, blocks = bloom_blocks(keys, n, max_blocks)
    held = rows.agg(F.map_from_entries(F.collect_list(F.struct("b", "m"))).alias("m"))
    return held.select(F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda i: F.coalesce(F.try_element_at("m", i.cast("long")), F.lit(0).cast("long"))).alias("words")), blocks


def passes(key, words, blocks: int):
    """Whether the filter may hold the key."""
    mask = _bits(F.xxhash64(key))
    return F.get(words, block_of(key, blocks).cast("int")).bitwiseAND(mask) == mask


def sifted(candidates: DataFrame, keys: DataFrame, n: int) -> DataFrame:
    """Rows of candidates (column key) that a filter of the n keys lets pass."""
    if -(-n * BITS_PER_KEY // 64) <= ARRAY_BLOCKS:
        words, blocks = bloom(keys, n)
        return candidates.where(passes(F.col("key"), words.scalar(), blocks))
    rows, blocks = bloom_blocks(keys, n)
    mask = _bits(F.xxhash64("key"))
    return candidates.withColumn("b", block_of("key", blocks)).join(bounded_broadcast(rows, SENT_BLOCKS), "b").where(F.col("m").bitwiseAND(mask) == mask).drop("b", "m")


def filter_urls(pages: DataFrame, rules: DataFrame, listed: DataFrame | None = None, url: str = "url") -> DataFrame:
    """pages with host, path, rule (host and path of the one that wins, else null) and verdict.

    rules: host, path, verdict (allow or block). listed: url; these are blocked where no rule fits. All else is allowed.
    """
    seen = canonical(free_names(pages, "rule", "verdict"), url)
    rules = rules.where("host is not null and path is not null").groupBy(lowered(F.col("host")).alias("rule_host"), F.col("path").alias("rule_path")).agg(F.max("verdict").alias("rule_verdict"))
    entries = rules.select(rule_key(F.col("rule_host"), F.col("rule_path")).alias("key"), "rule_host", "rule_path", "rule_verdict")
    if listed is not None:
        urls = canonical(listed.select(F.col("url").alias("__u")), "__u").where("host <> ''").select(url_key(F.col("host"), F.col("path")).alias("key")).distinct()
        entries = entries.unionByName(urls, allowMissingColumns=True)
    lengths = rules.agg(F.collect_set(F.length("rule_path")).alias("n"))  # no more than the longest rule has characters

    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    prefixes = F.transform(F.filter("lengths", lambda n: n <= F.length("path")), lambda n: F.substring(F.col("path"), F.lit(1), n))
    candidates = F.concat(F.flatten(F.transform(suffixes, lambda s: F.transform(prefixes, lambda p: rule_key(s, p)))), F.array(url_key(F.col("host"), F.col("path"))))
    distinct = seen.where("host <> ''").groupBy("host", "path").agg(F.count("*").alias("pages"))
    maybe = sifted(distinct.withColumn("lengths", lengths.scalar()).select("host", "path", "pages", F.explode(candidates).alias("key")), entries, entries.count())
    size = F.coalesce(F.length("rule_host") + F.length("rule_path"), F.lit(-1))
    best = maybe.join(entries, "key").groupBy("host", "path", "pages").agg(F.max(F.struct(size.alias("n"), F.length("rule_host").alias("h"), F.coalesce("rule_verdict", F.lit("block")).alias("verdict"), F.concat("rule_host", "rule_path").alias("rule"))).alias("best"))
    # what no key fits is looked up in vain, but many pages with one such URL are to be spread, too
    often = distinct.where(F.col("pages") > HOT_ROWS).join(best.select("host", "path"), ["host", "path"], "left_anti")
    known = shared_table(best.unionByName(often, allowMissingColumns=True).withColumnsRenamed({"best": "__best", "pages": "__pages"}), "verdicts")
    out = looked_up(seen, known, ["host", "path"], "__pages", nowhere=F.col("host") == "")
    return out.select(*map(quoted, seen.columns), F.col("__best.rule").alias("rule"), F.coalesce("__best.verdict", F.lit("allow")).alias("verdict"))
