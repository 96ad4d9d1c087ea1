"""Mixing sources to target weights by Sainte-Lague apportionment, in DataFrame functions only.

A mix has ``T`` words, cut into equal blocks. Sources get blocks by highest quotients target / (2k + 1); each source's
blocks go to its shards in the same way, in proportion to the blocks each shard holds; a shard with n blocks and a
quota q passes q div n times over all its documents and once more over q mod n blocks, spread evenly over the shard's
documents in seeded order, from a seeded start. Blocks are never rows: quotients are ranked only near the margin, which
a bound on the divisor gives, and the words taken from a document come from sums in closed form.

Targets: shares by weight of ``factor`` x all words; none above ``cap`` x its source's words; what is cut is shared anew
by weight until no target is above.

Defined cases: a null text has size 0; the null source is a source, and the last; documents without words get 0; a
source without words has target 0; repeated rows (same id and size) are neighbours in their shard and count as any
others; an empty table gives an empty result; of other columns nothing is read, so no name clashes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_broadcast, free_names, looked_up, n_words, shared_table

BLOCK_WORDS, SHARD_WORDS, MAX_SHARDS, SEED = 32, 1 << 17, 4096, "mix-1"


def _seeded(*parts, seed: str):
    """A long below 2^32 from text, as any SQL engine with md5 computes it."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("")) for p in parts], F.lit(seed))), 1, 8), 16, 10).cast("long")


def targets(sources: DataFrame, weights: tuple[int, ...] = (3, 1, 2), factor: float = 1.5, cap: int = 2) -> DataFrame:
    """sources (source, source_size) with weight and target. As many rows as sources: one window over them all."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int")).cast("long")
    out = sources.withColumn("weight", w)
    full = Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last())
    # sources fill up in the order of size per weight: those before the first that does not are at their cap
    out = out.withColumn("before", F.coalesce(F.sum("source_size").over(full.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    out = out.withColumn("rest", F.sum("weight").over(full.rowsBetween(0, Window.unboundedFollowing)))
    out = out.withColumn("total", F.sum("source_size").over(Window.partitionBy()))
    share = F.col("weight") * (factor * F.col("total") - cap * F.col("before")) / F.col("rest")
    out = out.withColumn("open", share <= cap * F.col("source_size"))
    out = out.withColumn("level_before", F.min(F.when(F.col("open"), F.col("before"))).over(Window.partitionBy()))
    out = out.withColumn("level_rest", F.max(F.when(F.col("open"), F.col("rest"))).over(Window.partitionBy()))
    level = F.col("weight") * (factor * F.col("total") - cap * F.col("level_before")) / F.col("level_rest")
    return out.withColumn("target", F.when(F.col("open"), level).otherwise((cap * F.col("source_size")).cast("double"))).select("source", "source_size", "weight", "target")


def apportion(votes: DataFrame, seats: str, vote: str, party: str, within: tuple[str, ...] = ()) -> DataFrame:
    """votes with ``quota``: the seats (a column, one value for each group ``within``) go by highest quotients vote / (2k + 1); ties by party, which is not null.

    With p parties, the divisor that gives all the seats lies between V / (seats + p/2) and V / (seats - p/2). The
    first gives at most as many as there are, and between the two there are few more than p quotients to rank.
    """
    group = Window.partitionBy(*within)
    v = votes.withColumn("__p", F.count(F.when(F.col(vote) > 0, 1)).over(group)).withColumn("__v", F.sum(vote).over(group).cast("double"))
    floor = lambda seats_: F.greatest(F.lit(0), F.floor(F.col(vote) * F.greatest(seats_, F.lit(0.0)) / F.col("__v") + 0.5))
    v = v.withColumn("__low", F.when(F.col(vote) > 0, F.greatest(F.lit(0), floor(F.col(seats) - F.col("__p") / 2 - 1) - 1)).otherwise(0).cast("long"))
    v = v.withColumn("__high", F.when(F.col(vote) > 0, floor(F.col(seats) + F.col("__p") / 2 + 1) + 1).otherwise(0).cast("long"))
    v = v.withColumn("__left", F.col(seats) - F.sum("__low").over(group))
    k = v.where("__high > __low").select(*votes.columns, "__left", F.explode(F.sequence(F.col("__low"), F.col("__high") - 1)).alias("__k"))
    ranked = k.withColumn("__n", F.row_number().over(group.orderBy((F.col(vote) / (2 * F.col("__k") + 1)).desc(), party)))
    more = ranked.where("__n <= __left").groupBy(*within, party).agg(F.count("*").alias("__more"))
    more = more.select(*[F.col(c).alias(f"__on_{c}") for c in (*within, party)], "__more")
    on = [F.col(c) == F.col(f"__on_{c}") for c in (*within, party)]
    return v.join(more, on, "left").select(*votes.columns, (F.col("__low") + F.coalesce("__more", F.lit(0))).alias("quota"))


def _div(a, b):
    return F.call_function("div", a, b)


def _taken_before(x):
    """Words that the last, partial pass takes from the first x words of a shard."""
    block = F.lit(BLOCK_WORDS).cast("long")
    k = _div(x, block)
    upto = lambda i: _div(i * F.col("__r") + F.col("__o"), F.col("__n"))
    return (upto(k) - upto(F.lit(0))) * block + (upto(k + 1) - upto(k)) * (x - k * block)


def mix(docs: DataFrame, weights: tuple[int, ...] = (3, 1, 2), factor: float = 1.5, cap: int = 2, seed: str = SEED, id_col: str = "doc_id", text: str = "text", source: str = "source", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, size, source_size, target, taken) for each document; the mix repeats a document up to ``cap`` times. factor: ``cap`` at most. keep: columns that go along."""
    rows = shared_table(docs.select(F.col(id_col).alias("__id"), F.col(source).alias("source"), n_words(F.col(text)).alias("size"), *keep), "sizes")
    goals = targets(rows.groupBy("source").agg(F.sum("size").alias("source_size")), weights, factor, cap)
    goals = goals.withColumn("sid", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    goals = shared_table(goals.withColumn("shards", F.greatest(F.lit(1), F.least(F.lit(MAX_SHARDS), F.ceil(F.col("source_size") / SHARD_WORDS))).cast("long")), "targets")
    hashed = rows.withColumn("h", _seeded(F.col("__id"), F.col("size"), seed=seed)).alias("d")
    placed = hashed.join(bounded_broadcast(goals, 10_000).alias("g"), F.col("d.source").eqNullSafe(F.col("g.source"))).select("__id", "size", "h", "sid", "source_size", "target", F.pmod("h", "shards").alias("shard"), *keep)
    shards = placed.groupBy("sid", "source_size", "target", "shard").agg(F.sum("size").alias("shard_size"))
    shards = shared_table(shards.withColumn("blocks", F.ceil(F.col("shard_size") / BLOCK_WORDS).cast("long")), "shards")
    total = goals.select(F.round(factor * F.sum("source_size") / BLOCK_WORDS).cast("long"))
    sources = shards.groupBy("sid", "target").agg(F.sum("blocks").alias("has")).withColumn("seats", total.scalar())
    sources = apportion(sources, "seats", "target", "sid").select("sid", F.least(F.col("quota"), cap * F.col("has")).alias("seats"))
    shares = shards.join(bounded_broadcast(sources, 10_000), "sid").select("sid", "shard", "blocks", "seats")
    s = apportion(shares, "seats", "blocks", "shard", ("sid",)).withColumn("__n", F.greatest(F.col("blocks"), F.lit(1)))
    s = s.select("sid", "shard", "__n", _div(F.col("quota"), F.col("__n")).alias("passes"), (F.col("quota") % F.col("__n")).alias("__r"), F.pmod(_seeded(F.col("sid"), F.col("shard"), seed=seed), "__n").alias("__o"))
    # words of a shard's documents up to each one, in seeded order
    line = Window.partitionBy("sid", "shard").orderBy("h", "__id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = placed.withColumn("upto", F.sum("size").over(line)).join(s, ["sid", "shard"])
    partial = F.when(F.col("__r") > 0, _taken_before(F.col("upto")) - _taken_before(F.col("upto") - F.col("size"))).otherwise(0)
    return out.select(F.col("__id").alias(id_col), "size", "source_size", "target", (F.col("passes") * F.col("size") + partial).cast("long").alias("taken"), *keep)


def mix_documents(docs: DataFrame, *args, **kw) -> DataFrame:
    """docs with size, source_size, target and taken: the corpus as it is to be read, each text with the words that the mix takes of it.

    Rows are numbered in a written copy, so that repeated and null ids keep their own figures. Arguments as of ``mix``.
    """
    added = ("size", "source_size", "target", "taken")
    numbered = shared_table(free_names(docs, *added, "__row").withColumn("__row", F.monotonically_increasing_id()), "numbered")
    found = shared_table(mix(numbered, *args, keep=("__row",), **kw).select("__row", *added, F.lit(1).alias("__n")), "mixed")
    return looked_up(numbered, found, ["__row"], "__n", 1 << 20).drop("__row")
