"""Measures of balance, locality, messages and throughput; each a frame with a row for each group.

Throughput is either measured, as queries by wall-clock seconds on the cluster at hand, or modelled from rows, messages
and evaluations at logical peers; modelled figures say so and carry their parameters.
"""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from statistics import median

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.histogram import Histogram
from ..plans.ring import Ring, assign, moves
from ..sources.shared import sent, shared_table
from .feeding import hinted
from .regionquery import hops, query_plan, relevant_batch


def region_counts(assigned: DataFrame, h: Histogram) -> DataFrame:
    """(region_id, depth, n) for every leaf, empty ones too."""
    n = assigned.groupBy("region_id").agg(F.count("*").alias("n"))
    return h.leaves_df(assigned.sparkSession).select("region_id", "depth").join(n, "region_id", "left").withColumn("n", F.coalesce("n", F.lit(0)))


def balance(counts: DataFrame, scheme: str, threshold: int | None = None, by: str = "region_id") -> DataFrame:
    """Spread of n over all groups: leaves, empty, overfull, min, max, mean, sd, cv, p50, p95, max/mean, Gini."""
    i = F.row_number().over(Window.orderBy("n", by))
    over = F.count_if(F.col("n") > (threshold if threshold is not None else 1 << 62))
    one = counts.withColumn("i", i).agg(F.count("*").alias("leaves"), F.count_if(F.col("n") == 0).alias("empty"), over.alias("overfull"), F.min("n").alias("min_n"), F.max("n").alias("max_n"), F.avg("n").alias("m"), F.stddev_pop("n").alias("s"), F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY n)").alias("p50"), F.expr("percentile_disc(0.95) WITHIN GROUP (ORDER BY n)").alias("p95"), F.sum("n").alias("t"), F.sum(F.col("i") * F.col("n")).alias("w"))
    gini = F.when(F.col("t") > 0, (2 * F.col("w") - (F.col("leaves") + 1) * F.col("t")) / (F.col("leaves") * F.col("t")))
    ratio = lambda a: F.when(F.col("m") > 0, F.round(a / F.col("m"), 6))
    return one.select(F.lit(scheme).alias("scheme"), "leaves", "empty", "overfull", "min_n", "max_n", F.round("m", 6).alias("mean_n"), F.round("s", 6).alias("sd"), ratio(F.col("s")).alias("cv"), F.col("p50").cast("long").alias("p50"), F.col("p95").cast("long").alias("p95"), ratio(F.col("max_n")).alias("imbalance"), F.round(gini, 6).alias("gini"))


def depth_profile(h: Histogram, spark: SparkSession) -> DataFrame:
    """(depth, leaves, inner)."""
    rows: dict[int, list[int]] = {}
    for n in h.walk():
        rows.setdefault(n.depth, [0, 0])[bool(n.children)] += 1
    return spark.createDataFrame([(d, *x) for d, x in sorted(rows.items())], "depth int, leaves long, inner long")


def sample_error(full: DataFrame, sample: DataFrame, h: Histogram) -> DataFrame:
    """(region_id, share_full, share_sample, abs_err) from rows with region_id."""
    a, b = region_counts(full, h).select("region_id", F.col("n").alias("f")), region_counts(sample, h).select("region_id", F.col("n").alias("s"))
    whole = Window.partitionBy()
    out = a.join(b, "region_id").withColumn("share_full", F.col("f") / F.sum("f").over(whole)).withColumn("share_sample", F.col("s") / F.sum("s").over(whole))
    return out.select("region_id", F.round("share_full", 6).alias("share_full"), F.round("share_sample", 6).alias("share_sample"), F.round(F.abs(F.col("share_full") - F.col("share_sample")), 6).alias("abs_err"))


def chi_square(errors: DataFrame) -> DataFrame:
    """(max_abs_err, chi2) of ``sample_error``, over regions that hold rows."""
    e = F.col("share_full") - F.col("share_sample")
    return errors.agg(F.max("abs_err").alias("max_abs_err"), F.round(F.sum(F.when(F.col("share_full") > 0, e * e / F.col("share_full"))), 6).alias("chi2"))


def peer_balance(counts: DataFrame, owners: list[tuple], ring: Ring) -> DataFrame:
    """(peer, n_regions, n_rows) for every peer of the ring, from region counts."""
    spark = counts.sparkSession
    own = spark.createDataFrame([(o[0], o[2]) for o in owners], "region_id long, peer string")
    held = own.join(counts.select("region_id", "n"), "region_id", "left").groupBy("peer").agg(F.count("*").alias("n_regions"), F.sum(F.coalesce("n", F.lit(0))).alias("n_rows"))
    return ring.df(spark).select("peer").join(held, "peer", "left").select("peer", F.coalesce("n_regions", F.lit(0)).alias("n_regions"), F.coalesce("n_rows", F.lit(0)).alias("n_rows"))


def histogram_size(h: Histogram, answer_bytes: int, spark: SparkSession) -> DataFrame:
    """(leaves, bytes, answer_bytes, ratio): the histogram as it is sent against the bytes that queries return."""
    size = h.wire_bytes()
    return spark.createDataFrame([(len(h.leaves), size, answer_bytes, round(size / answer_bytes, 9) if answer_bytes else None)], "leaves long, bytes long, answer_bytes long, ratio double")


def join_copies(h: Histogram, ring: Ring, answer_bytes: int, spark: SparkSession) -> DataFrame:
    """(peer, source, bytes, share_of_answers): peers join in the order of their names' numbers, and each gets the histogram from the nearest one that is there."""
    there, out, size = [], [], h.wire_bytes()
    for name, key in sorted(ring.peers, key=lambda p: (len(p[0]), p[0])):
        if there:
            source = min(there, key=lambda p: (min(abs(p[1] - key), ring.m - abs(p[1] - key)), p[1]))[0]
            out.append((name, source, size, round(size / answer_bytes, 9) if answer_bytes else None))
        there.append((name, key))
    return spark.createDataFrame(out, "peer string, source string, bytes long, share_of_answers double")


def query_profile(rows: DataFrame, h: Histogram, owners: list[tuple], queries: DataFrame) -> DataFrame:
    """``query_plan`` with rows_scanned (of all its regions), rows_hit and precision; rows have cells and region_id."""
    plan = query_plan(queries, h, owners)
    hits = relevant_batch(queries, h)
    counts = rows.groupBy("region_id").agg(F.count("*").alias("n"))
    scanned = hits.join(counts, "region_id", "left").groupBy("query_id").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("rows_scanned"))
    inside = [(F.col(c) >= F.get("lo", i)) & (F.col(c) < F.get("hi", i)) for i, c in enumerate(h.space.cells)]
    found = rows.join(hits.join(queries, "query_id"), "region_id")
    for test in inside:
        found = found.where(test)
    found = found.groupBy("query_id").agg(F.count("*").alias("rows_hit"))
    out = plan.join(scanned, "query_id").join(found, "query_id", "left").withColumn("rows_hit", F.coalesce("rows_hit", F.lit(0)))
    return out.withColumn("precision", F.when(F.col("rows_scanned") > 0, F.round(F.col("rows_hit") / F.col("rows_scanned"), 6)))


def recall(answer: DataFrame, truth: DataFrame) -> DataFrame:
    """(missing, extra) rows of an answer against a full scan."""
    lost = truth.exceptAll(answer).select(F.lit(1).alias("m"), F.lit(0).alias("e"))
    return lost.union(answer.exceptAll(truth).select(F.lit(0), F.lit(1))).agg(F.coalesce(F.sum("m"), F.lit(0)).alias("missing"), F.coalesce(F.sum("e"), F.lit(0)).alias("extra"))


def colocation(pairs: DataFrame, assigned: DataFrame, key: str, owners: list[tuple], scheme: str) -> DataFrame:
    """(scheme, pairs, same_region, same_peer) of near pairs (left_id < right_id); assigned: key and region_id."""
    spark = pairs.sparkSession
    own = sent(spark.createDataFrame([(o[0], o[2]) for o in owners], "region_id long, peer string"), len(owners))
    at = assigned.select(F.col(key).alias("k"), "region_id").join(own, "region_id")
    a, b = (at.select(F.col("k").alias(f"{s}_id"), F.col("region_id").alias(f"{s}_r"), F.col("peer").alias(f"{s}_p")) for s in ("left", "right"))
    both = pairs.where("left_id < right_id").join(a, "left_id").join(b, "right_id")
    return both.agg(F.count("*").alias("pairs"), F.count_if(F.col("left_r") == F.col("right_r")).alias("same_region"), F.count_if(F.col("left_p") == F.col("right_p")).alias("same_peer")).select(F.lit(scheme).alias("scheme"), "pairs", "same_region", "same_peer")


def moved(h: Histogram, before: Ring, after: Ring, spark: SparkSession) -> DataFrame:
    """(regions, rows) that change hands when a peer joins or leaves."""
    return moves(h, before, after, spark).agg(F.count("*").alias("regions"), F.coalesce(F.sum("rows"), F.lit(0)).alias("rows"))


def routing(spark: SparkSession, peers: list[int]) -> DataFrame:
    """(model, n_peers, hops): modelled, not measured."""
    return spark.createDataFrame([(m, n, round(hops(n, m), 6)) for m in ("prefix", "ring") for n in peers], "model string, n_peers int, hops double")


def measured_throughput(spark: SparkSession, schemes: dict, repeats: int = 3, clients: int = 8) -> DataFrame:
    """(scheme, queries, seconds, qps): median wall-clock of repeats after one warm-up; each scheme is a list of queries, of which ``clients`` are in flight at a time."""
    rows = []
    for scheme, jobs in schemes.items():
        took = []
        for _ in range(repeats + 1):
            with ThreadPoolExecutor(clients) as pool:
                began = time.perf_counter()
                list(pool.map(lambda job: job(), jobs))
                took.append(time.perf_counter() - began)
        s = median(took[1:])
        rows.append((scheme, len(jobs), s, len(jobs) / s))
    return spark.createDataFrame(rows, "scheme string, queries long, seconds double, qps double")


def peer_work(rows: DataFrame, h: Histogram, owners: list[tuple], queries: DataFrame, alpha: int, latency: int) -> DataFrame:
    """(peer, evaluations, messages, rows, work): work = rows scanned + alpha x evaluations + latency x messages. Modelled."""
    own = hinted(queries.sparkSession.createDataFrame([(o[0], o[2]) for o in owners], "region_id long, peer string"), h)
    counts = rows.groupBy("region_id").agg(F.count("*").alias("n"))
    s = relevant_batch(queries, h).join(own, "region_id").join(counts, "region_id", "left")
    one = s.groupBy("peer", "query_id").agg(F.count("*").alias("m"), F.coalesce(F.sum("n"), F.lit(0)).alias("r"))
    return one.groupBy("peer").agg(F.count("*").alias("evaluations"), F.sum("m").alias("messages"), F.sum("r").alias("rows")).withColumn("work", F.col("rows") + alpha * F.col("evaluations") + latency * F.col("messages"))


def modelled_throughput(work: DataFrame, central_work: DataFrame, scheme: str, peers: int) -> DataFrame:
    """(scheme, n_peers, work_total, work_max, speedup, efficiency) against one server; central_work: one row, work. Modelled."""
    one = work.agg(F.coalesce(F.sum("work"), F.lit(0)).alias("work_total"), F.max("work").alias("work_max"))
    speedup = central_work.select("work").scalar() / F.col("work_max")
    return one.select(F.lit(scheme).alias("scheme"), F.lit(peers).alias("n_peers"), "work_total", "work_max", F.round(speedup, 6).alias("speedup"), F.round(speedup / peers, 6).alias("efficiency"))


def fleet_throughput(rows: DataFrame, h: Histogram, queries: DataFrame, fleets: dict[int, list[tuple]], latencies: dict[str, int], alpha: int, table: DataFrame) -> DataFrame:
    """(setting, n_peers, work_max, speedup_plain, speedup_indexed, per_peer) for fleets (number of peers to owners) and networks.

    Against one server that scans its table for each query, and one that reads no more than the regions a query meets;
    both get one message a query. per_peer is speedup_plain by peers. Modelled.
    """
    spark = queries.sparkSession
    own = hinted(spark.createDataFrame([(n, o[0], o[2]) for n, owners in fleets.items() for o in owners], "n_peers int, region_id long, peer string"), h)
    counts = rows.groupBy("region_id").agg(F.count("*").alias("n"))
    met = shared_table(relevant_batch(queries, h).join(counts, "region_id", "left").withColumn("n", F.coalesce("n", F.lit(0))), "met")
    one = met.join(own, "region_id").groupBy("n_peers", "peer", "query_id").agg(F.count("*").alias("m"), F.sum("n").alias("r"))
    load = one.groupBy("n_peers", "peer").agg(F.count("*").alias("e"), F.sum("m").alias("m"), F.sum("r").alias("r"))
    networks = F.explode(F.array(*[F.struct(F.lit(k).alias("setting"), F.lit(x).alias("x")) for k, x in latencies.items()]))
    work = load.withColumn("l", networks).select("n_peers", "peer", "l.*", (F.col("r") + alpha * F.col("e") + F.col("l.x") * F.col("m")).alias("w"))
    out = work.groupBy("setting", "n_peers", "x").agg(F.max("w").alias("work_max"))
    k, total, indexed = queries.agg(F.count("*")).scalar(), table.agg(F.count("*")).scalar(), met.agg(F.sum("n")).scalar()
    out = out.withColumn("plain", k * (total + alpha + F.col("x"))).withColumn("indexed", indexed + k * (alpha + F.col("x")))
    return out.select("setting", "n_peers", "work_max", F.round(F.col("plain") / F.col("work_max"), 6).alias("speedup_plain"), F.round(F.col("indexed") / F.col("work_max"), 6).alias("speedup_indexed"), F.round(F.col("plain") / F.col("work_max") / F.col("n_peers"), 6).alias("per_peer"))


def load_skew(work: DataFrame) -> DataFrame:
    """(peer, evaluations, rows, share): share of all work."""
    return work.select("peer", "evaluations", "rows", F.round(F.col("work") / F.sum("work").over(Window.partitionBy()), 6).alias("share"))


def xmatch_cost(left: DataFrame, copies: DataFrame, joined: DataFrame, pairs: DataFrame) -> DataFrame:
    """(left_rows, right_copies, candidates, pairs)."""
    count = lambda df, name: df.select(F.lit(name).alias("k")).groupBy("k").agg(F.count("*").alias("n"))
    all_ = count(left, "left_rows").union(count(copies, "right_copies")).union(count(joined, "candidates")).union(count(pairs, "pairs"))
    one = all_.agg(F.map_from_entries(F.collect_list(F.struct("k", "n"))).alias("m"))
    return one.select(*[F.coalesce(F.try_element_at("m", F.lit(k)), F.lit(0)).alias(k) for k in ("left_rows", "right_copies", "candidates", "pairs")])


def build_cost(spark: SparkSession, steps: dict, train: DataFrame) -> tuple[DataFrame, dict]:
    """(step, seconds, rows, leaves, inner_nodes) of functions that train histograms one after the other, and what they returned."""
    rows, out, n = [], {}, train.count()
    for name, run in steps.items():
        began = time.perf_counter()
        h = out[name] = run()
        rows.append((name, time.perf_counter() - began, n, len(h.leaves), sum(1 for x in h.walk() if x.children)))
    return spark.createDataFrame(rows, "step string, seconds double, rows long, leaves long, inner_nodes long"), out


def shape(h: Histogram, spark: SparkSession) -> DataFrame:
    """(region_id, aspect, volume): longest by shortest side, and share of the space, in cells."""
    rows = []
    for n in h.leaves:
        sides = [b - a for a, b in zip(n.lo, n.hi)]
        volume = 1.0
        for s in sides:
            volume *= s / h.space.side
        rows.append((n.region_id, max(sides) / min(sides), volume))
    return spark.createDataFrame(rows, "region_id long, aspect double, volume double")


def ring_spread(h: Histogram, r: Ring) -> dict[str, int]:
    """Number of regions of each peer."""
    out = {n: 0 for n, _ in r.peers}
    for _, _, p, _ in assign(h, r):
        out[p] += 1
    return out
