"""The experiments: training, feeding, the ring, region and near queries, cross-matches, comparisons of schemes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import Dim, Space
from ..operators import adapt, baselines, measures, sqlapi, state
from ..operators.feeding import feed_archives, feed_cost, hinted, lookup, placed
from ..operators.regionquery import Area, coordinator, descent_profile, dispatch, near, nearest, query_plan, region_aggregate, region_query, region_query_batch, relevant, relevant_batch, route_trace
from ..operators.xmatch import Catalog, candidates, region_candidates, xmatch, xmatch_many, xmatch_regions
from ..plans.histogram import Histogram, build_median, build_midpoint, build_range, build_topdown, build_uniform, degeneracy, group_drift, leaves_by, training_set
from ..plans.ring import assign, assign_asof, join_peer, leave_peer, make_ring, moves, owners_df, region_keys
from ..sources.planes import EVENTS, PLANES, quarantine, sky, table
from ..streaming.feed import assign_stream
from . import query
from . import sqltext as S
from .context import at, boxes, line_boxes, owners, rows, store, trained, tree

DAY = 86_400_000_000


# ---- training

def _leaf_rows(h: Histogram, spark) -> DataFrame:
    return h.leaves_df(spark).select("region_id", "depth", "z_lo", "z_hi", F.col("train_count").alias("n"))


@query("SELECT event_type AS archive, count(*) AS n_sample FROM events WHERE CAST('0x' || substr(md5(event_id || '|train'), 1, 8) AS BIGINT) % 10000 < 1000 GROUP BY event_type")
def train_sample(spark, sf):
    return training_set(table(spark, sf, "events"), 0.1, key=["event_id"]).groupBy(F.col("event_type").alias("archive")).agg(F.count("*").alias("n_sample"))


TARGETS = {"events": 160, "fine": 640, "lines": 160, "sky": 40, "orders": 160, "accounts": 40, "parts": 40, "ties": 160, "texts": 40, "cube": 64}
for _plane, _target in TARGETS.items():
    query(f"WITH {S.points(_plane)},{S.tree(_plane, _target)} SELECT region_id, depth, z_lo, z_hi, n FROM leaf", f"tree_budget_{_plane}")(lambda spark, sf, p=_plane, t=_target: _leaf_rows(tree(spark, sf, p, t), spark))
for _target in (40, 79, 640):
    query(f"WITH {S.points('events')},{S.tree('events', _target)} SELECT region_id, depth, z_lo, z_hi, n FROM leaf", f"tree_budget_events_{_target}")(lambda spark, sf, t=_target: _leaf_rows(tree(spark, sf, "events", t), spark))
for _plane, _limit in (("events", 100), ("events", 250), ("lines", 1000)):
    query(f"WITH {S.points(_plane)},{S.tree(_plane, threshold=_limit)} SELECT region_id, depth, z_lo, z_hi, n FROM leaf", f"tree_threshold_{_plane}_{_limit}")(lambda spark, sf, p=_plane, t=_limit: _leaf_rows(tree(spark, sf, p, None, t), spark))


@query(f"WITH {S.points('events')},{S.tree('events', threshold=100)} SELECT region_id, depth, z_lo, z_hi, n FROM leaf")
def tree_topdown(spark, sf):
    return _leaf_rows(build_topdown(table(spark, sf, "events"), EVENTS, 100), spark)


@query(f"WITH {S.points('events', where='''CAST('0x' || substr(md5(event_id || '|train'), 1, 8) AS BIGINT) % 10000 < 1000''')},{S.tree('events', 160)} SELECT region_id, depth, z_lo, z_hi, n FROM leaf")
def tree_budget_sample(spark, sf):
    """Trained on a tenth of the rows."""
    return _leaf_rows(build_midpoint(training_set(table(spark, sf, "events"), 0.1, key=["event_id"]), EVENTS, 160), spark)


@query(f"""WITH {S.points('events')}, w AS (SELECT *, (sum(n) OVER (ORDER BY c0)) * 2 >= sum(n) OVER () AS k FROM (SELECT c0, count(*) AS n FROM pts GROUP BY c0)),
v AS (SELECT *, (sum(n) OVER (ORDER BY c1)) * 2 >= sum(n) OVER () AS k FROM (SELECT c1, count(*) AS n FROM pts GROUP BY c1)),
m AS (SELECT (SELECT min(c0) + 1 FROM w WHERE k) AS m0, (SELECT min(c1) + 1 FROM v WHERE k) AS m1)
SELECT CAST((CASE WHEN c0 >= m0 THEN 1 ELSE 0 END) + (CASE WHEN c1 >= m1 THEN 2 ELSE 0 END) AS BIGINT) AS region_id, count(*) AS n FROM pts, m GROUP BY ALL""")
def tree_median_one_level(spark, sf):
    h = tree(spark, sf, "events", 4, kind="median")
    return lookup(rows(spark, sf, "events"), h).groupBy("region_id").agg(F.count("*").alias("n"))


_EV = S.points("events")


@query(f"WITH {_EV},{S.median('events', 160)} SELECT region_id, depth, lo0, hi0, lo1, hi1, n FROM leaf")
def tree_median(spark, sf):
    h = tree(spark, sf, "events", 160, kind="median")
    return h.leaves_df(spark).select("region_id", "depth", F.get("lo", 0).alias("lo0"), F.get("hi", 0).alias("hi0"), F.get("lo", 1).alias("lo1"), F.get("hi", 1).alias("hi1"), F.col("train_count").alias("n"))


@query(f"WITH {_EV},{S.median('events', threshold=250)} SELECT region_id, depth, lo0, hi0, lo1, hi1, n FROM leaf")
def tree_median_threshold(spark, sf):
    h = tree(spark, sf, "events", None, 250, kind="median")
    return h.leaves_df(spark).select("region_id", "depth", F.get("lo", 0).alias("lo0"), F.get("hi", 0).alias("hi0"), F.get("lo", 1).alias("lo1"), F.get("hi", 1).alias("hi1"), F.col("train_count").alias("n"))


_ORDERS = {"z": "region_id", "hilbert": "h", "rowmajor": "lo1, lo0", "random-1": "md5('random-1|' || depth || '|' || prefix)"}


def _curve(curve: str, p: str) -> str:
    """CTEs of the midpoint tree's leaves numbered along a curve: {p}leaf."""
    source = f"(SELECT old_id, depth, prefix, lo0, hi0, lo1, hi1, n, h FROM ({S.hilbert('leaf')}))" if curve == "hilbert" else "leaf"
    return f"{p}leaf AS MATERIALIZED (SELECT row_number() OVER (ORDER BY {_ORDERS[curve]}) - 1 AS region_id, depth, prefix, lo0, hi0, lo1, hi1, n FROM {source})"


@query(f"WITH {_EV},{S.tree('events', 160)},{_curve('hilbert', 'b')} SELECT region_id, depth, prefix, n FROM bleaf")
def tree_hilbert(spark, sf):
    """Leaves in Hilbert order instead of Z order."""
    return tree(spark, sf, "events", curve="hilbert").leaves_df(spark).select("region_id", "depth", "prefix", F.col("train_count").alias("n"))


@query(f"""WITH {_EV},{S.tree('events', 160)},{S.regions()},{S.boxes(32)}, q AS (SELECT region_id, count(*) AS q FROM qb JOIN leaf ON {S.OVERLAP} GROUP BY region_id),
wp AS (SELECT reg.*, 1 + coalesce(q, 0) AS wt FROM reg LEFT JOIN q USING (region_id)),{S.tree('events', 160, pts='wp', p='w', count='sum(wt)')} SELECT region_id, depth, z_lo, z_hi, n FROM wleaf""")
def tree_weighted(spark, sf):
    """Rows weighted by the queries that touch their region."""
    h = adapt.build_weighted(table(spark, sf, "events"), EVENTS, boxes(spark, sf, 32), tree(spark, sf, "events"), 160, placed)
    return _leaf_rows(h, spark)


@query(f"WITH {S.points('events')},{S.tree('events', 160)} SELECT depth, count(*) FILTER (WHERE leaf) AS leaves, count(*) FILTER (WHERE NOT leaf) AS inner_nodes FROM (SELECT depth, true AS leaf FROM leaf UNION ALL SELECT depth, false FROM inn) GROUP BY depth")
def depth_profile(spark, sf):
    return measures.depth_profile(trained(spark, sf, "events"), spark).withColumnRenamed("inner", "inner_nodes")


@query(f"WITH {S.points('ties')},{S.tree('ties', threshold=100)} SELECT depth, count(*) AS leaves, count(*) FILTER (WHERE n = 0) AS empty, count(*) FILTER (WHERE n > 100) AS overfull FROM leaf GROUP BY depth")
def degenerate_tree(spark, sf):
    h = tree(spark, sf, "ties", None, 100)
    return h.leaves_df(spark).groupBy("depth").agg(F.count("*").alias("leaves"), F.count_if(F.col("train_count") == 0).alias("empty"), F.count_if(F.col("train_count") > 100).alias("overfull"))


@query(f"WITH {S.points('ties')},{S.tree('ties', threshold=100)} SELECT count(*) AS leaves, count(*) FILTER (WHERE n = 0) AS empty, count(*) FILTER (WHERE n > 100) AS overfull, count(*) FILTER (WHERE depth = 10) AS at_finest, max(depth) AS max_depth FROM leaf")
def degeneracy_report(spark, sf):
    return degeneracy(tree(spark, sf, "ties", None, 100), spark)


BY_VALUE = Space((Dim("user", "user_id", 0, 1 << 20), Dim("value", "value", 0, 1024)))
_DRIFT = f"""WITH pts AS (SELECT day, {S.curve(2, 10)} AS z FROM (SELECT date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, {S.cell(BY_VALUE.dims[0], 10)} AS c0, {S.cell(BY_VALUE.dims[1], 10)} AS c1 FROM events)),
lv AS (SELECT day, CAST(l AS INTEGER) AS depth, z >> CAST(2 * (10 - l) AS BIGINT) AS prefix, count(*) AS n FROM pts, range(0, 11) g(l) WHERE z IS NOT NULL GROUP BY ALL),
inn AS (SELECT day, depth, prefix FROM (SELECT *, row_number() OVER (PARTITION BY day ORDER BY n DESC, depth, prefix << CAST(2 * (10 - depth) AS BIGINT)) AS rk FROM lv WHERE depth < 10 AND n >= 2) WHERE rk <= 13),
ch AS (SELECT day, depth + 1 AS depth, prefix * 4 + j AS prefix FROM inn, range(0, 4) g(j) UNION ALL SELECT DISTINCT day, 0, 0 FROM lv),
leaf AS (SELECT * FROM ch WHERE NOT EXISTS (SELECT 1 FROM inn WHERE inn.day = ch.day AND inn.depth = ch.depth AND inn.prefix = ch.prefix)),
d AS (SELECT coalesce(a.day + 1, b.day) AS day, a.day IS NOT NULL AS was, b.day IS NOT NULL AS is_ FROM leaf a FULL JOIN leaf b ON b.day = a.day + 1 AND b.depth = a.depth AND b.prefix = a.prefix)"""


@query(f"{_DRIFT} SELECT day, count(*) FILTER (WHERE was AND is_) AS kept, count(*) FILTER (WHERE NOT is_) AS gone, count(*) FILTER (WHERE NOT was) AS fresh FROM d GROUP BY day HAVING bool_or(was) AND bool_or(is_)")
def tree_drift(spark, sf):
    """A tree of 40 leaves for each day: regions that it shares with that of the day before, that have gone, and new ones."""
    e = table(spark, sf, "events").withColumn("day", F.datediff("ts", F.lit("2024-01-01").cast("date")).cast("long"))
    return group_drift(leaves_by(e, BY_VALUE, "day", 40), "day")


@query(f"""WITH {S.points('events')},{S.tree('events', 160)}, smp AS (SELECT * FROM pts WHERE CAST('0x' || substr(md5(event_id || '|train'), 1, 8) AS BIGINT) % 10000 < 1000),
a AS (SELECT region_id, count(pts.z) AS f FROM leaf LEFT JOIN pts ON z >= z_lo AND z < z_hi GROUP BY region_id), b AS (SELECT region_id, count(smp.z) AS s FROM leaf LEFT JOIN smp ON z >= z_lo AND z < z_hi GROUP BY region_id)
SELECT region_id, round(f / sum(f) OVER (), 6) AS share_full, round(s / sum(s) OVER (), 6) AS share_sample, round(abs(f / sum(f) OVER () - s / sum(s) OVER ()), 6) AS abs_err FROM a JOIN b USING (region_id)""")
def sample_error(spark, sf):
    full = at(spark, sf, "events")
    return measures.sample_error(full, training_set(full, 0.1, key=["event_id"]), tree(spark, sf, "events"))


_SHARE = "CAST('0x' || substr(md5(event_id || '|train'), 1, 8) AS BIGINT) % 10000"


def _sampled(share: float, p: str, leaf: str = "a") -> str:
    """CTEs of a tree trained on a share of the rows, and of all rows in its leaves: {leaf}leaf."""
    pts = f"{p}smp AS (SELECT * FROM pts WHERE {_SHARE} < {round(share * 10_000)})"
    return f"{pts},{S.tree('events', 160, pts=f'{p}smp', p=p)}, {leaf}leaf AS MATERIALIZED (SELECT x.region_id, depth, prefix, lo0, hi0, lo1, hi1, coalesce(c.n, 0) AS n FROM {p}leaf x LEFT JOIN (SELECT region_id, count(*) AS n FROM pts JOIN {p}leaf ON z >= z_lo AND z < z_hi GROUP BY region_id) c USING (region_id))"


@query(f"WITH {_EV},{_sampled(0.01, 'x', 'a')},{_sampled(0.1, 'y', 'b')},{_sampled(1.0, 'w', 'c')} " + " UNION ALL ".join(S.balance(f"{p}leaf", f"sample {f:g}") for p, f in zip("abc", (0.01, 0.1, 1.0))))
def sample_sizes(spark, sf):
    """Spread of all rows over trees trained on 1, 10 and 100 % of them."""
    p = rows(spark, sf, "events")
    out = None
    for f in (0.01, 0.1, 1.0):
        h = build_midpoint(training_set(p, f, key=["event_id"]), EVENTS, 160)
        one = measures.balance(measures.region_counts(lookup(p, h), h), f"sample {f:g}")
        out = one if out is None else out.union(one)
    return out


_FACTORS = (1, 5, 10, 20)


@query(f"WITH {_EV},{S.peers(16)}," + ",".join(f"{S.tree('events', 16 * f, p=f'f{f}')},{S.owners(p=f'f{f}', name=f'o{f}')}, h{f} AS (SELECT CAST(coalesce(sum(n), 0) AS BIGINT) AS n FROM peers LEFT JOIN o{f} USING (peer) LEFT JOIN f{f}leaf USING (region_id) GROUP BY peer)" for f in _FACTORS) + " " + " UNION ALL ".join(S.balance(f"h{f}", f"factor {f}") for f in _FACTORS))
def bucket_factors(spark, sf):
    """Peers' balance for 1, 5, 10 and 20 buckets a peer, 16 peers."""
    out = None
    for f in _FACTORS:
        h = tree(spark, sf, "events", 16 * f)
        own = assign(h, make_ring(16))
        counts = measures.region_counts(lookup(rows(spark, sf, "events"), h), h)
        one = measures.balance(measures.peer_balance(counts, own, make_ring(16)).withColumnRenamed("n_rows", "n"), f"factor {f}", by="peer")
        out = one if out is None else out.union(one)
    return out


@query(f"WITH {_EV},{S.tree('events', 160)},{S.median('events', 160, p='m')} " + " UNION ALL ".join(f"SELECT '{k}' AS scheme, min(greatest(hi0 - lo0, hi1 - lo1) / least(hi0 - lo0, hi1 - lo1)) AS min_aspect, max(greatest(hi0 - lo0, hi1 - lo1) / least(hi0 - lo0, hi1 - lo1)) AS max_aspect, round(sum((hi0 - lo0) / 1024 * (hi1 - lo1) / 1024), 9) AS volume FROM {p}leaf" for k, p in (("midpoint", ""), ("median", "m"))))
def region_shapes(spark, sf):
    """Aspect ratios of midpoint and median regions."""
    parts = [measures.shape(tree(spark, sf, "events", 160, kind=k), spark).agg(F.min("aspect").alias("min_aspect"), F.max("aspect").alias("max_aspect"), F.round(F.sum("volume"), 9).alias("volume")).select(F.lit(k).alias("scheme"), "*") for k in ("midpoint", "median")]
    return parts[0].union(parts[1])


_WIRE = "(SELECT CAST(sum(length(depth || ':' || prefix) + 1) AS BIGINT) FROM leaf)"
_ANSWERS = "(SELECT CAST(sum(length(event_type) + length(props) + 32) AS BIGINT) FROM qb JOIN pts ON c0 >= q0 AND c0 < h0 AND c1 >= q1 AND c1 < h1)"


def _answer_bytes(spark, sf) -> int:
    """Bytes of the rows that a batch of boxes returns: texts, and eight for each other column."""
    answer = region_query_batch(store(spark, sf, "events"), tree(spark, sf, "events"), boxes(spark, sf, 32))
    return answer.agg(F.sum(F.length("event_type") + F.length("props") + 32)).first()[0] or 0


@query(f"WITH {_EV},{S.tree('events', 160)},{S.boxes(32)} SELECT (SELECT count(*) FROM leaf) AS leaves, {_WIRE} AS bytes, {_ANSWERS} AS answer_bytes, round({_WIRE} / {_ANSWERS}, 9) AS ratio")
def histogram_size(spark, sf):
    """The histogram as it is sent against the bytes that a batch of region queries returns."""
    return measures.histogram_size(tree(spark, sf, "events"), _answer_bytes(spark, sf), spark)


@query(f"""WITH {_EV},{S.tree('events', 160)},{S.boxes(32)}, p AS (SELECT i, 'peer-' || i AS peer, CAST('0x' || substr(md5('peer-' || i), 1, 8) AS BIGINT) AS k FROM range(0, 16) g(i)),
f AS (SELECT a.i, a.peer, b.peer AS source, row_number() OVER (PARTITION BY a.i ORDER BY least(abs(a.k - b.k), 4294967296 - abs(a.k - b.k)), b.k) AS rk FROM p a JOIN p b ON b.i < a.i)
SELECT peer, source, {_WIRE} AS bytes, round({_WIRE} / {_ANSWERS}, 9) AS share_of_answers FROM f WHERE rk = 1""")
def histogram_copies(spark, sf):
    """Peers join one after the other; each gets its copy of the histogram from the nearest that is there."""
    return measures.join_copies(tree(spark, sf, "events"), make_ring(16), _answer_bytes(spark, sf), spark)


# ---- feeding

_FED = f"WITH {S.points('events')},{S.tree('events', 160)},{S.regions()},{S.peers(16)},{S.owners()}"


@query(f"{_FED} SELECT event_id, region_id FROM reg")
def lookup_regions(spark, sf):
    return at(spark, sf, "events").select("event_id", "region_id")


@query(f"WITH {S.points('events')},{S.tree('events', 40)},{S.regions()} SELECT event_id, region_id FROM reg")
def lookup_case(spark, sf):
    """The lookup compiled into conditions."""
    return lookup(rows(spark, sf, "events"), tree(spark, sf, "events", 40), "case").select("event_id", "region_id")


@query(f"WITH {_EV},{S.median('events', 160)} SELECT event_id, region_id FROM pts JOIN leaf ON c0 >= lo0 AND c0 < hi0 AND c1 >= lo1 AND c1 < hi1")
def lookup_boxes(spark, sf):
    """The lookup by boxes, in a median tree."""
    return lookup(rows(spark, sf, "events"), tree(spark, sf, "events", 160, kind="median")).select("event_id", "region_id")


@query(f"{_FED} SELECT region_id, count(*) AS n FROM reg GROUP BY region_id")
def feed_counts(spark, sf):
    return store(spark, sf, "events").groupBy("region_id").agg(F.count("*").alias("n"))


@query(f"WITH {S.points('lines')},{S.tree('lines', 160)},{S.regions()} SELECT region_id, count(*) AS n FROM reg GROUP BY region_id")
def feed_counts_lines(spark, sf):
    return store(spark, sf, "lines").groupBy("region_id").agg(F.count("*").alias("n"))


@query(f"{_FED} SELECT peer, count(*) AS n FROM reg JOIN own USING (region_id) GROUP BY peer")
def feed_peers(spark, sf):
    return lookup(rows(spark, sf, "events"), tree(spark, sf, "events"), owners=owners(spark, sf, "events")).groupBy("peer").agg(F.count("*").alias("n"))


@query(f"{_FED} SELECT 'single' AS mode, count(*) AS messages FROM reg UNION ALL SELECT 'bulk', count(*) FROM (SELECT DISTINCT event_type, region_id FROM reg)")
def feed_messages(spark, sf):
    return feed_cost(at(spark, sf, "events"), "event_type")


@query(f"WITH {S.points('accounts')},{S.tree('accounts', 40)},{S.regions()} SELECT archive, region_id, count(*) AS n FROM reg GROUP BY ALL")
def feed_archives_counts(spark, sf):
    """Two archives of different shape in one space."""
    c, s = table(spark, sf, "customer"), table(spark, sf, "supplier")
    fed = feed_archives({"c": (c, {"x": "cast(c_nationkey AS double)", "y": "c_acctbal"}), "s": (s, {"x": "cast(s_nationkey AS double)", "y": "s_acctbal"})}, PLANES["accounts"][0], tree(spark, sf, "accounts", 40))
    return fed.groupBy("archive", "region_id").agg(F.count("*").alias("n"))


@query(f"{_FED} SELECT region_id, count(*) AS n FROM reg GROUP BY region_id")
def stream_feed(spark, sf):
    """Fed as a stream; the same counts as in one batch."""
    from ..sources.shared import shared_path

    source, out = shared_path(spark, "stream-in"), shared_path(spark, "stream-out")
    e = table(spark, sf, "events")
    e.write.parquet(source)
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 4).parquet(source)
    fed = assign_stream(stream, tree(spark, sf, "events")).select("event_id", "region_id")
    fed.writeStream.format("parquet").option("path", out).option("checkpointLocation", shared_path(spark, "stream-log")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).groupBy("region_id").agg(F.count("*").alias("n"))


@query(f"{_FED} SELECT region_id, count(*) AS n FROM reg GROUP BY region_id")
def stream_store(spark, sf):
    """Fed continuously into a store by region: all rows, all of them once more, and one that is older than the watermark."""
    from ..sources.shared import shared_path
    from ..streaming.feed import feed_stream

    source, out = shared_path(spark, "stream-in"), shared_path(spark, "stream-store")
    e = table(spark, sf, "events").coalesce(1)
    for part in (e, e, e.where("ts < TIMESTAMP_NTZ'2024-01-02 00:00:00'").limit(1).withColumn("event_id", F.lit(-1).cast("long"))):
        part.write.mode("append").parquet(source)
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(source)
    feed_stream(stream, tree(spark, sf, "events"), out, shared_path(spark, "stream-log"), "event_id", "ts").awaitTermination()
    return spark.read.parquet(out).groupBy(F.col("region_id").cast("long").alias("region_id")).agg(F.count("*").alias("n"))


# ---- the ring

@query(f"{_FED} SELECT region_id, region_key, peer, dist FROM own")
def ring_assign(spark, sf):
    return owners_df(spark, owners(spark, sf, "events"))


@query(f"{_FED} SELECT region_id, region_key, peer, dist FROM own")
def ring_assign_asof(spark, sf):
    """The same by windows over regions and peers as frames."""
    regions = spark.createDataFrame(region_keys(tree(spark, sf, "events")), "region_id long, region_key long")
    return assign_asof(regions, make_ring(16).df(spark))


@query(f"WITH {S.points('events')},{S.tree('events', 640)},{S.peers(64)},{S.owners()} SELECT peer, count(own.peer) AS n_regions FROM peers LEFT JOIN own USING (peer) GROUP BY peer")
def ring_spread(spark, sf):
    h = tree(spark, sf, "events", 640)
    spread = measures.ring_spread(h, make_ring(64))
    return spark.createDataFrame(list(spread.items()), "peer string, n_regions long")


@query(f"WITH {S.points('events')},{S.tree('events', 160)}, peers AS (SELECT 'peer-' || i AS peer, i * 4294967296 // 16 AS peer_key FROM range(0, 16) g(i)),{S.owners()} SELECT peer, count(*) AS n_regions FROM own GROUP BY peer")
def ring_even(spark, sf):
    """Peers at equal distances, to set hashed places against."""
    return owners_df(spark, assign(tree(spark, sf, "events"), make_ring(16, "even"))).groupBy("peer").agg(F.count("*").alias("n_regions"))


@query(f"WITH {S.points('events')},{S.tree('events', 160)},{S.peers(16)},{S.peers(16, 'more', 'peer-new')},{S.owners()},{S.owners(peers_='more', name='own2')} SELECT own.region_id, own.peer AS old_peer, own2.peer AS new_peer, leaf.n AS n FROM own JOIN own2 USING (region_id) JOIN leaf USING (region_id) WHERE own.peer <> own2.peer")
def ring_join_moves(spark, sf):
    r = make_ring(16)
    return moves(tree(spark, sf, "events"), r, join_peer(r, "peer-new"), spark).withColumnRenamed("rows", "n")


@query(f"WITH {S.points('events')},{S.tree('events', 160)},{S.peers(16)}, fewer AS (SELECT * FROM peers WHERE peer <> 'peer-3'),{S.owners()},{S.owners(peers_='fewer', name='own2')} SELECT own.region_id, own.peer AS old_peer, own2.peer AS new_peer, leaf.n AS n FROM own JOIN own2 USING (region_id) JOIN leaf USING (region_id) WHERE own.peer <> own2.peer")
def ring_leave_moves(spark, sf):
    r = make_ring(16)
    return moves(tree(spark, sf, "events"), r, leave_peer(r, "peer-3"), spark).withColumnRenamed("rows", "n")


@query(f"""{_FED}, nb AS (SELECT peer, coalesce(lag(peer) OVER w, (SELECT arg_max(peer, peer_key) FROM peers)) AS pred, coalesce(lead(peer) OVER w, (SELECT arg_min(peer, peer_key) FROM peers)) AS succ FROM peers WINDOW w AS (ORDER BY peer_key, peer))
SELECT nb.peer, count(region_id) AS n_regions, min(region_id) AS first_region, max(region_id) AS last_region, any_value(pred) AS pred, any_value(succ) AS succ FROM nb LEFT JOIN own USING (peer) GROUP BY nb.peer""")
def peer_state(spark, sf):
    return state.peer_states(trained(spark, sf, "events"), make_ring(16), spark)


@query(f"{_FED} SELECT peers.peer, count(own.region_id) AS n_regions, CAST(coalesce(sum(leaf.n), 0) AS BIGINT) AS n_rows FROM peers LEFT JOIN own USING (peer) LEFT JOIN leaf USING (region_id) GROUP BY peers.peer")
def peer_balance(spark, sf):
    h = tree(spark, sf, "events")
    return measures.peer_balance(measures.region_counts(at(spark, sf, "events"), h), owners(spark, sf, "events"), make_ring(16))


# ---- region queries

BOX = Area((10 * DAY, 10.0), (15 * DAY, 40.0))
_BOX = "ts >= TIMESTAMP '2024-01-11' AND ts < TIMESTAMP '2024-01-16' AND value >= 10 AND value < 40"


@query(f"SELECT event_id, value FROM events WHERE {_BOX}")
def region_box(spark, sf):
    return region_query(store(spark, sf, "events"), tree(spark, sf, "events"), BOX, columns=["event_id", "value"])


@query(f"SELECT event_id, value FROM events WHERE {_BOX}")
def region_box_covered(spark, sf):
    """Regions wholly inside skip the exact test."""
    return region_query(store(spark, sf, "events"), tree(spark, sf, "events"), BOX, columns=["event_id", "value"], exact_only_on_border=True)


@query(f"SELECT event_id, value FROM events WHERE {_BOX}")
def region_box_median(spark, sf):
    """The same area in a median histogram."""
    h = tree(spark, sf, "events", 160, kind="median")
    return region_query(lookup(rows(spark, sf, "events"), h), h, BOX, columns=["event_id", "value"])


@query("SELECT l_orderkey, l_linenumber, l_quantity, l_extendedprice FROM lineitem WHERE l_quantity >= 10 AND l_quantity < 14 AND l_extendedprice >= 20000 AND l_extendedprice < 30000")
def region_box_lines(spark, sf):
    return region_query(store(spark, sf, "lines"), tree(spark, sf, "lines"), Area((10.0, 20000.0), (14.0, 30000.0)), columns=["l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice"])


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1996-03-01' AND o_totalprice >= 100000 AND o_totalprice < 200000")
def region_box_orders(spark, sf):
    return region_query(store(spark, sf, "orders"), tree(spark, sf, "orders"), Area((365 * DAY, 100000.0), (425 * DAY, 200000.0)), columns=["o_orderkey", "o_totalprice"])


@query(f"SELECT event_id, value FROM events WHERE {_BOX}")
def region_box_fine(spark, sf):
    """On cells a thousand times as fine."""
    return region_query(store(spark, sf, "fine"), tree(spark, sf, "fine"), BOX, columns=["event_id", "value"])


@query(f"WITH {S.points('fine')},{S.tree('fine', threshold=20)} SELECT count(*) AS leaves, max(depth) AS max_depth, count(*) FILTER (WHERE n > 20) AS overfull FROM leaf")
def degeneracy_fine(spark, sf):
    """A threshold that the coarse cells could not meet everywhere."""
    return degeneracy(tree(spark, sf, "fine", None, 20), spark).select("leaves", "max_depth", "overfull")


for _half in (32, 8):
    query(f"WITH {S.points('events')},{S.boxes(_half)} SELECT query_id, count(*) AS n FROM qb JOIN pts ON c0 >= q0 AND c0 < h0 AND c1 >= q1 AND c1 < h1 GROUP BY query_id", f"region_box_batch_{_half}")(
        lambda spark, sf, half=_half: region_query_batch(store(spark, sf, "events"), tree(spark, sf, "events"), boxes(spark, sf, half)).groupBy("query_id").agg(F.count("*").alias("n"))
    )


@query(f"WITH {S.points('lines')}, qb AS (SELECT i AS query_id, (i * 37) % 960 AS q0, (i * 37) % 960 + 64 AS h0, (i * 91) % 768 AS q1, (i * 91) % 768 + 64 AS h1 FROM range(0, 200) g(i)) SELECT query_id, count(*) AS n FROM qb JOIN pts ON c0 >= q0 AND c0 < h0 AND c1 >= q1 AND c1 < h1 GROUP BY query_id")
def region_box_batch_lines(spark, sf):
    return region_query_batch(store(spark, sf, "lines"), tree(spark, sf, "lines"), line_boxes(spark)).groupBy("query_id").agg(F.count("*").alias("n"))


@query(f"SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events WHERE {_BOX} AND event_type = 'purchase' AND CAST(json_extract_string(props, '$.k') AS BIGINT) < 50")
def region_where(spark, sf):
    """Area and predicates on other attributes, one of them inside JSON."""
    k = F.get_json_object("props", "$.k").cast("long")
    return region_query(store(spark, sf, "events"), tree(spark, sf, "events"), BOX, "event_type = 'purchase' AND cast(get_json_object(props, '$.k') AS bigint) < 50").select("event_id", k.alias("k"))


@query("SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem WHERE l_quantity >= 10 AND l_quantity < 20 AND l_extendedprice >= 0 AND l_extendedprice < 30000 AND l_shipdate >= TIMESTAMP '1997-01-01' GROUP BY l_returnflag")
def region_where_lines(spark, sf):
    return region_aggregate(store(spark, sf, "lines"), tree(spark, sf, "lines"), Area((10.0, 0.0), (20.0, 30000.0)), ["l_returnflag"], [F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity")], "l_shipdate >= TIMESTAMP_NTZ'1997-01-01'")


@query(f"WITH {S.points('events')},{S.tree('events', 160)},{S.regions()} SELECT region_id, count(*) AS n, round(sum(value), 4) AS total FROM reg WHERE {_BOX} GROUP BY region_id")
def region_aggregates(spark, sf):
    return region_aggregate(store(spark, sf, "events"), tree(spark, sf, "events"), BOX, ["region_id"], [F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")])


@query("SELECT obj_id, archive, round(sqrt((x - 12) * (x - 12) + (y - 4000) * (y - 4000)), 6) AS dist FROM (SELECT c_custkey AS obj_id, 'c' AS archive, c_nationkey AS x, c_acctbal AS y FROM customer UNION ALL SELECT s_suppkey, 's', s_nationkey, s_acctbal FROM supplier) WHERE sqrt((x - 12) * (x - 12) + (y - 4000) * (y - 4000)) <= 150")
def near_planar(spark, sf):
    return near(store(spark, sf, "accounts", 40), tree(spark, sf, "accounts", 40), (12.0, 4000.0), 150.0).select("obj_id", "archive", F.round("dist", 6).alias("dist"))


def _near_sky(ra: float, dec: float, radius: float) -> str:
    arc = f"degrees(2 * asin(least(1.0, sqrt(pow(sin(radians({dec} - \"dec\") / 2), 2) + cos(radians(\"dec\")) * cos(radians({dec})) * pow(sin(radians({ra} - ra) / 2), 2)))))"
    return f"SELECT vec_id, round({arc}, 6) AS dist FROM ({S.SOURCES['sky']}) WHERE {arc} <= {radius}"


@query(_near_sky(1.0, 10.0, 30.0))
def near_sky(spark, sf):
    """An area that wraps around right ascension 0."""
    return near(store(spark, sf, "sky", 40), tree(spark, sf, "sky", 40), (1.0, 10.0), 30.0, "sky").select("vec_id", F.round("dist", 6).alias("dist"))


@query(_near_sky(100.0, 80.0, 35.0))
def near_sky_pole(spark, sf):
    return near(store(spark, sf, "sky", 40), tree(spark, sf, "sky", 40), (100.0, 80.0), 35.0, "sky").select("vec_id", F.round("dist", 6).alias("dist"))


@query("SELECT obj_id, archive, dist FROM (SELECT obj_id, archive, round(sqrt((x - 7) * (x - 7) + (y - 1000) * (y - 1000)), 6) AS dist FROM (SELECT c_custkey AS obj_id, 'c' AS archive, c_nationkey AS x, c_acctbal AS y FROM customer UNION ALL SELECT s_suppkey, 's', s_nationkey, s_acctbal FROM supplier)) ORDER BY dist, obj_id LIMIT 10")
def nearest_accounts(spark, sf):
    """The ten nearest objects to a point."""
    return nearest(store(spark, sf, "accounts", 40), tree(spark, sf, "accounts", 40), (7.0, 1000.0), 10, "obj_id").select("obj_id", "archive", F.round("dist", 6).alias("dist"))


@query(f"WITH {S.points('events')},{S.tree('events', 160)},{S.regions()} SELECT event_id, region_id, value FROM reg WHERE c0 >= 300 AND c0 < 420 AND c1 >= 10 AND c1 < 60")
def region_sql(spark, sf):
    return sqlapi.run_sql(spark, sqlapi.PREDEFINED["box"], {"events_at": at(spark, sf, "events")}, x0=300, x1=420, y0=10, y1=60)


@query(f"WITH {S.points('events')},{S.tree('events', 160)} SELECT 'midpoint' AS histogram, region_id FROM leaf WHERE lo0 < 496 AND hi0 > 330 AND lo1 < 40 AND hi1 > 10")
def compare_query_midpoint(spark, sf):
    both = state.compare_query(BOX, {"midpoint": trained(spark, sf, "events"), "median": tree(spark, sf, "events", 160, kind="median")}, spark)
    return both.where("histogram = 'midpoint'").select("histogram", "region_id")


_MET = "lo0 < 496 AND hi0 > 330 AND lo1 < 40 AND hi1 > 10"


@query(f"WITH {_EV},{S.tree('events', 160)},{S.median('events', 160, p='m')},{S.uniform('events', 3, p='u')} " + " UNION ALL ".join(f"SELECT '{k}' AS histogram, region_id FROM {p}leaf WHERE {_MET}" for k, p in (("midpoint", ""), ("median", "m"), ("uniform", "u"))))
def compare_query(spark, sf):
    """One query in three histograms."""
    return state.compare_query(BOX, {"midpoint": tree(spark, sf, "events"), "median": tree(spark, sf, "events", 160, kind="median"), "uniform": tree(spark, sf, "events", 3, kind="uniform")}, spark).select("histogram", "region_id")


@query("SELECT event_id, round(sqrt(pow(CAST(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-13') AS DOUBLE), 2) + pow(value - 25, 2)), 3) AS dist FROM events ORDER BY sqrt(pow(CAST(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-13') AS DOUBLE), 2) + pow(value - 25, 2)), event_id LIMIT 10")
def op_knn(spark, sf):
    """The ten events nearest to a moment and a value."""
    return nearest(store(spark, sf, "events"), tree(spark, sf, "events"), (float(12 * DAY), 25.0), 10, "event_id").select("event_id", F.round("dist", 3).alias("dist"))


# ---- coordination

_BATCH = f"{_FED},{S.boxes(32)},{S.hits()}"
_PLAN = f"""{_BATCH}, rn AS (SELECT *, CASE WHEN region_id - lag(region_id, 1, -2) OVER (PARTITION BY query_id ORDER BY region_id) > 1 THEN 1 ELSE 0 END AS f FROM s),
pl AS (SELECT query_id, count(*) AS n_regions, count(DISTINCT peer) AS n_peers, CAST(sum(f) AS BIGINT) AS n_runs FROM rn GROUP BY query_id)"""


@query(f"{_PLAN} SELECT query_id, n_regions, n_peers, n_peers = 1 AS single_peer, n_runs, n_regions AS sent, n_peers AS evaluated, n_regions - n_peers AS suppressed FROM pl")
def query_plans(spark, sf):
    return query_plan(boxes(spark, sf, 32), tree(spark, sf, "events"), owners(spark, sf, "events"))


@query(f"{_BATCH} SELECT query_id, arg_min(peer, region_id) AS coordinator FROM s GROUP BY query_id")
def coordinators(spark, sf):
    """Policy first, for a batch."""
    own = owners_df(spark, owners(spark, sf, "events")).select("region_id", "peer")
    h = tree(spark, sf, "events")
    return relevant_batch(boxes(spark, sf, 32), h).join(hinted(own, h), "region_id").groupBy("query_id").agg(F.min_by("peer", "region_id").alias("coordinator"))


@query(f"{_FED}, s AS (SELECT region_id, peer FROM leaf JOIN own USING (region_id) WHERE lo0 < 496 AND hi0 > 330 AND lo1 < 40 AND hi1 > 10) SELECT 'first' AS policy, arg_min(peer, region_id) AS coordinator FROM s UNION ALL SELECT 'most_regions', (SELECT peer FROM s GROUP BY peer ORDER BY count(*) DESC, peer LIMIT 1)")
def coordinator_policies(spark, sf):
    h = trained(spark, sf, "events")
    own, s = assign(h, make_ring(16)), relevant(h, BOX.boxes(EVENTS))
    return spark.createDataFrame([(p, coordinator(s, own, p)) for p in ("first", "most_regions")], "policy string, coordinator string")


@query(f"{_FED}, s AS (SELECT region_id, peer FROM leaf JOIN own USING (region_id) WHERE lo0 < 496 AND hi0 > 330 AND lo1 < 40 AND hi1 > 10) SELECT true AS dedup, count(*) AS sent, count(DISTINCT peer) AS evaluated, count(*) - count(DISTINCT peer) AS suppressed FROM s UNION ALL SELECT false, count(*), count(*), 0 FROM s")
def dispatch_dedup(spark, sf):
    h = trained(spark, sf, "events")
    own, s = assign(h, make_ring(16)), relevant(h, BOX.boxes(EVENTS))
    return spark.createDataFrame([(d, *dispatch(s, own, d)) for d in (True, False)], "dedup boolean, sent long, evaluated long, suppressed long")


@query(f"""{_FED}, s AS (SELECT region_id, peer FROM leaf JOIN own USING (region_id) WHERE lo0 < 496 AND hi0 > 330 AND lo1 < 40 AND hi1 > 10), l AS (SELECT arg_min(peer, region_id) AS p FROM s)
SELECT 1 AS step, 'peer-0' AS sender, p AS receiver, 'query' AS what FROM l UNION ALL SELECT 2, p, peer, 'region ' || region_id FROM s, l UNION ALL SELECT 3, peer, p, 'result' FROM (SELECT DISTINCT peer FROM s), l WHERE peer <> p UNION ALL SELECT 4, p, 'client', 'answer' FROM l""")
def route_traces(spark, sf):
    h, own = tree(spark, sf, "events"), owners(spark, sf, "events")
    return route_trace(spark, relevant(h, BOX.boxes(EVENTS)), own, "peer-0")


@query(f"{_PLAN}, sc AS (SELECT query_id, CAST(coalesce(sum(n), 0) AS BIGINT) AS rows_scanned FROM s JOIN leaf USING (region_id) GROUP BY query_id), ht AS (SELECT query_id, count(*) AS rows_hit FROM qb JOIN pts ON c0 >= q0 AND c0 < h0 AND c1 >= q1 AND c1 < h1 GROUP BY query_id) SELECT query_id, n_regions, n_peers, n_runs, rows_scanned, coalesce(rows_hit, 0) AS rows_hit, round(rows_hit / rows_scanned, 6) AS precision FROM pl JOIN sc USING (query_id) LEFT JOIN ht USING (query_id)")
def query_profiles(spark, sf):
    p = measures.query_profile(at(spark, sf, "events"), tree(spark, sf, "events"), owners(spark, sf, "events"), boxes(spark, sf, 32))
    return p.select("query_id", "n_regions", "n_peers", "n_runs", "rows_scanned", "rows_hit", "precision")


@query(f"SELECT count(*) AS answered, CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra FROM events WHERE {_BOX}")
def answer_recall(spark, sf):
    """Region answers against a full scan: how many rows, none missing, none extra."""
    answer = region_query(store(spark, sf, "events"), tree(spark, sf, "events"), BOX, columns=["event_id"])
    diff = measures.recall(answer, baselines.central(table(spark, sf, "events"), BOX, EVENTS).select("event_id"))
    return answer.agg(F.count("*").alias("answered")).join(diff, F.lit(True))


@query("SELECT model, n_peers, round(CASE WHEN n_peers = 1 THEN 0 WHEN model = 'prefix' THEN ln(n_peers) / ln(16) ELSE log2(n_peers) / 2 END, 6) AS hops FROM (VALUES ('prefix'), ('ring')) m(model), (VALUES (1), (4), (16), (64), (100)) n(n_peers)")
def routing_hops(spark, sf):
    return measures.routing(spark, [1, 4, 16, 64, 100])


# ---- cross-matches

def _clicks(spark, sf, kind: str, where: str = "true") -> Catalog:
    return Catalog(table(spark, sf, "events").where(F.col("event_type") == kind).where(where), "event_id", ("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts)", "value"))


_GAP = "abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 AND abs(a.value - b.value) <= 2.0"
_TOL = (600_000_000, 2.0)


@query(f"SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND {_GAP}")
def xmatch_box(spark, sf):
    return xmatch(_clicks(spark, sf, "click"), _clicks(spark, sf, "purchase"), _TOL, "box").select("left_id", "right_id")


@query(f"SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND {_GAP}")
def xmatch_pattern(spark, sf):
    """The same through the SQL pattern."""
    e = table(spark, sf, "events").withColumn("secs", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) / 1e6D"))
    return sqlapi.run_sql(spark, sqlapi.PREDEFINED["pairs"], {"clicks": e.where("event_type = 'click'"), "purchases": e.where("event_type = 'purchase'")})


@query(f"SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND {_GAP}")
def xmatch_by_region(spark, sf):
    """On stored rows, with copies of the right side in all regions within reach."""
    a, b = _sides(spark, sf)
    return xmatch_regions(a, b, tree(spark, sf, "events"), (1, 2), F.expr(_NEAR), _REACH).select("left_id", "right_id")


_NEAR = "abs(u1 - u2) <= 600000000 AND abs(v1 - v2) <= 2.0"
_REACH = [("u1", "u2", 600_000_000.0), ("v1", "v2", 2.0)]


def _sides(spark, sf) -> tuple[DataFrame, DataFrame]:
    p = rows(spark, sf, "events").select("event_id", "event_type", "value", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts)").alias("us"), "c0", "c1", "z")
    a = p.where("event_type = 'click'").withColumnsRenamed({"event_id": "left_id", "value": "v1", "us": "u1"}).drop("event_type")
    return a, p.where("event_type = 'purchase'").withColumnsRenamed({"event_id": "right_id", "value": "v2", "us": "u2"}).drop("event_type")


@query("""SELECT a.l_orderkey AS left_key, a.l_linenumber AS left_line, b.l_orderkey AS right_key, b.l_linenumber AS right_line, count(*) AS n FROM lineitem a JOIN lineitem b
ON a.l_returnflag = 'A' AND b.l_returnflag = 'R' AND abs(a.l_quantity - b.l_quantity) <= 0 AND abs(a.l_extendedprice - b.l_extendedprice) <= 2 GROUP BY ALL""")
def xmatch_by_region_lines(spark, sf):
    """Rows of lineitem have no key: repeated ones are matched as often as they are there."""
    names = ("l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice")
    p = rows(spark, sf, "lines").select(*names, "l_returnflag", "c0", "c1", "z")
    a = p.where("l_returnflag = 'A'").withColumnsRenamed(dict(zip(names, ("left_key", "left_line", "q1", "p1")))).drop("l_returnflag")
    b = p.where("l_returnflag = 'R'").withColumnsRenamed(dict(zip(names, ("right_key", "right_line", "q2", "p2")))).drop("l_returnflag")
    pairs = xmatch_regions(a, b, tree(spark, sf, "lines"), (1, 1), F.expr("q1 = q2 AND abs(p1 - p2) <= 2"), [("q1", "q2", 0.0), ("p1", "p2", 2.0)])
    return pairs.groupBy("left_key", "left_line", "right_key", "right_line").agg(F.count("*").alias("n"))


@query("""WITH a AS (SELECT event_id, CAST(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS DOUBLE) AS u, value AS v, event_type FROM events)
SELECT count(*) FILTER (WHERE near) AS pairs, count(*) >= count(*) FILTER (WHERE near) AS enough FROM (SELECT abs(x.u - y.u) <= 600000000 AND abs(x.v - y.v) <= 2.0 AS near FROM a x JOIN a y ON x.event_type = 'click' AND y.event_type = 'purchase' AND abs(x.u - y.u) <= 1800000000 AND abs(x.v - y.v) <= 6.0)""")
def xmatch_region_candidates(spark, sf):
    """Pairs that the cross-match by region finds, and whether its candidates stay below twice those of the one by cells."""
    a, b = _sides(spark, sf)
    mine = region_candidates(a, b, tree(spark, sf, "events"), (1, 2), _REACH)
    cells = candidates(_clicks(spark, sf, "click"), _clicks(spark, sf, "purchase"), _TOL, "box")[2].agg(F.count("*").alias("c"))
    return mine.agg(F.count_if(F.expr(_NEAR)).alias("pairs"), F.count("*").alias("m")).select("pairs", (F.col("m") <= 2 * cells.scalar()).alias("enough"))


@query("SELECT c_custkey AS left_id, s_suppkey AS right_id, round(abs(c_acctbal - s_acctbal), 6) AS dist FROM customer JOIN supplier ON c_nationkey = s_nationkey AND abs(c_acctbal - s_acctbal) <= 25")
def xmatch_accounts(spark, sf):
    a, b = Catalog(table(spark, sf, "customer"), "c_custkey", ("c_nationkey", "c_acctbal")), Catalog(table(spark, sf, "supplier"), "s_suppkey", ("s_nationkey", "s_acctbal"))
    return xmatch(a, b, (0, 25.0), "box").select("left_id", "right_id", F.round("dist", 6).alias("dist"))


_ARC = "degrees(2 * asin(least(1.0, sqrt(pow(sin(radians(b.\"dec\" - a.\"dec\") / 2), 2) + cos(radians(a.\"dec\")) * cos(radians(b.\"dec\")) * pow(sin(radians(b.ra - a.ra) / 2), 2)))))"
_SKY = f"WITH sky AS ({S.SOURCES['sky']}), pairs AS (SELECT a.vec_id AS left_id, b.vec_id AS right_id, {_ARC} AS dist FROM sky a JOIN sky b ON a.label = 0 AND b.label = 1 AND {_ARC} <= 8)"
_BEST = f"{_SKY}, best AS (SELECT left_id, arg_min(right_id, (dist, right_id)) AS right_id, min(dist) AS dist FROM pairs GROUP BY left_id)"


def _sky_match(spark, sf, mode):
    a, b = (Catalog(sky(spark, sf).where(f"label = {i}"), "vec_id", ("ra", "dec")) for i in (0, 1))
    out = xmatch(a, b, 8.0, "sky", mode)
    return out.withColumn("dist", F.round("dist", 6)) if "dist" in out.columns else out


query(f"{_SKY} SELECT left_id, right_id, round(dist, 6) AS dist FROM pairs", "xmatch_sky_all")(lambda spark, sf: _sky_match(spark, sf, "all"))
query(f"{_BEST} SELECT left_id, right_id, round(dist, 6) AS dist FROM best", "xmatch_sky_best")(lambda spark, sf: _sky_match(spark, sf, "best"))
query(f"{_BEST}, back AS (SELECT right_id, arg_min(left_id, (dist, left_id)) AS left_id FROM pairs GROUP BY right_id) SELECT best.left_id, best.right_id, round(dist, 6) AS dist FROM best JOIN back ON best.left_id = back.left_id AND best.right_id = back.right_id", "xmatch_sky_mutual")(lambda spark, sf: _sky_match(spark, sf, "mutual"))
query(f"{_SKY} SELECT vec_id AS left_id FROM sky WHERE label = 0 AND vec_id NOT IN (SELECT left_id FROM pairs)", "xmatch_sky_anti")(lambda spark, sf: _sky_match(spark, sf, "anti"))
query(f"{_SKY} SELECT vec_id AS left_id FROM sky WHERE label = 0 AND vec_id IN (SELECT left_id FROM pairs)", "xmatch_sky_semi")(lambda spark, sf: _sky_match(spark, sf, "semi"))
query(f"{_SKY} SELECT vec_id AS left_id, right_id, round(dist, 6) AS dist FROM sky LEFT JOIN pairs ON left_id = vec_id WHERE label = 0", "xmatch_sky_outer")(lambda spark, sf: _sky_match(spark, sf, "left"))


@query(f"SELECT a.event_id AS id_0, b.event_id AS id_1, c.event_id AS id_2 FROM events a JOIN events b ON a.event_type = 'purchase' AND b.event_type = 'click' AND {_GAP} JOIN events c ON c.event_type = 'view' AND {_GAP.replace('b.', 'c.')}")
def xmatch_three(spark, sf):
    return xmatch_many([_clicks(spark, sf, k) for k in ("purchase", "click", "view")], _TOL, "box")


@query(f"SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND {_GAP} WHERE a.ts >= TIMESTAMP '2024-01-11' AND a.ts < TIMESTAMP '2024-01-16' AND a.value >= 10 AND a.value < 40")
def xmatch_in_area(spark, sf):
    """The left side from an area's regions, the right side from the area grown by the tolerances."""
    h, s = tree(spark, sf, "events"), store(spark, sf, "events")
    us = ("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts)", "value")
    wide = Area(tuple(x - t for x, t in zip(BOX.lo, _TOL)), tuple(x + t + 1 for x, t in zip(BOX.hi, _TOL)))
    return xmatch(Catalog(region_query(s, h, BOX, "event_type = 'click'"), "event_id", us), Catalog(region_query(s, h, wide, "event_type = 'purchase'"), "event_id", us), _TOL, "box").select("left_id", "right_id")


@query(f"SELECT (SELECT count(*) FROM events WHERE event_type = 'click') AS left_rows, (SELECT count(*) FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND {_GAP}) AS pairs")
def xmatch_costs(spark, sf):
    a, b = _clicks(spark, sf, "click"), _clicks(spark, sf, "purchase")
    left, copies, joined = candidates(a, b, _TOL, "box")
    return measures.xmatch_cost(left, copies, joined, xmatch(a, b, _TOL, "box")).select("left_rows", "pairs")


@query(f"WITH {S.points('events')},{S.tree('events', 160)},{S.regions()} SELECT region_id, count(*) AS n, round(count(*) / any_value((hi0 - lo0) * (hi1 - lo1)), 6) AS density FROM reg JOIN (SELECT region_id, lo0, hi0, lo1, hi1 FROM leaf) USING (region_id) GROUP BY region_id")
def density_map(spark, sf):
    cells = F.aggregate(F.zip_with("lo", "hi", lambda a, b: b - a), F.lit(1).cast("long"), lambda x, y: x * y)
    h = tree(spark, sf, "events")
    box = h.leaves_df(spark).select("region_id", cells.alias("area"))
    return at(spark, sf, "events").groupBy("region_id").agg(F.count("*").alias("n")).join(hinted(box, h), "region_id").select("region_id", "n", F.round(F.col("n") / F.col("area"), 6).alias("density"))


@query(f"SELECT a.event_id AS left_id, round(avg(b.value) FILTER (WHERE b.event_type = 'click'), 6) AS click, round(avg(b.value) FILTER (WHERE b.event_type = 'view'), 6) AS \"view\" FROM events a JOIN events b ON a.event_type = 'purchase' AND b.event_type IN ('click', 'view') AND {_GAP} GROUP BY a.event_id")
def energy_profile(spark, sf):
    """Mean value of an object's matches in each archive, archives as columns."""
    b = _clicks(spark, sf, "click").df.union(_clicks(spark, sf, "view").df)
    pairs = xmatch(_clicks(spark, sf, "purchase"), Catalog(b, "event_id", ("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts)", "value")), _TOL, "box")
    return pairs.join(b.select(F.col("event_id").alias("right_id"), "event_type", "value"), "right_id").groupBy("left_id").pivot("event_type", ["click", "view"]).agg(F.round(F.avg("value"), 6))


# ---- schemes compared

def _bal(p: str, scheme: str) -> str:
    return f"SELECT '{scheme}' AS scheme, count(*) AS leaves, count(*) FILTER (WHERE n = 0) AS empty, max(n) AS max_n, round(stddev_pop(n) / avg(n), 6) AS cv FROM {p}leaf"


@query(f"""WITH {S.points('events')},{S.tree('events', 160, p='m')}, uleaf AS (SELECT k, count(z) AS n FROM range(0, 64) g(k) LEFT JOIN pts ON z >> 14 = k GROUP BY k),
hleaf AS (SELECT k, count(event_id) AS n FROM range(0, 160) g(k) LEFT JOIN events ON CAST('0x' || substr(md5(CAST(event_id AS VARCHAR)), 1, 8) AS BIGINT) % 160 = k GROUP BY k)
{_bal('m', 'midpoint')} UNION ALL {_bal('u', 'uniform')} UNION ALL {_bal('h', 'hash')}""")
def compare_balance(spark, sf):
    p, parts = rows(spark, sf, "events"), []
    for scheme, h in (("midpoint", tree(spark, sf, "events")), ("uniform", tree(spark, sf, "events", 3, kind="uniform"))):
        parts.append(measures.balance(measures.region_counts(lookup(p, h), h), scheme))
    counts = spark.range(160).select(F.col("id").alias("region_id")).join(baselines.hash_placement(p, 160, ["event_id"]).groupBy("region_id").agg(F.count("*").alias("n")), "region_id", "left").fillna(0)
    parts.append(measures.balance(counts, "hash"))
    return parts[0].union(parts[1]).union(parts[2]).select("scheme", "leaves", "empty", "max_n", "cv")


SCHEMES = (("midpoint", "midpoint", 160), ("median", "median", 160), ("uniform", "uniform", 3), ("range", "range", 160))


def _schemes(plane: str) -> str:
    """CTEs of all schemes' leaves with their rows: mleaf, dleaf, uleaf, rleaf."""
    return f"{S.points(plane)},{S.tree(plane, 160, p='m')},{S.median(plane, 160, p='d')},{S.uniform(plane, 3, p='u')},{S.slabs(plane, 160, p='r')}"


def _balances(spark, sf, plane: str) -> DataFrame:
    p, out = rows(spark, sf, plane), None
    for scheme, kind, t in SCHEMES:
        h = tree(spark, sf, plane, t, kind=kind)
        one = measures.balance(measures.region_counts(lookup(p, h), h), scheme)
        out = one if out is None else out.union(one)
    return out


for _plane, _name in (("events", "compare_balance_all"), ("lines", "compare_balance_lines"), ("ties", "compare_balance_ties")):
    query(f"WITH {_schemes(_plane)} " + " UNION ALL ".join(S.balance(f"{p}leaf", k) for p, (k, *_) in zip("mdur", SCHEMES)), _name)(lambda spark, sf, plane=_plane: _balances(spark, sf, plane))


def _loc(own: str, s: str, scheme: str) -> str:
    return f"SELECT '{scheme}' AS scheme, round(avg(r), 6) AS mean_regions, round(avg(p), 6) AS mean_peers, round(avg(CASE WHEN p = 1 THEN 1.0 ELSE 0.0 END), 6) AS single_share FROM (SELECT query_id, count(*) AS r, count(DISTINCT peer) AS p FROM {s} GROUP BY query_id)"


@query(f"""{_FED}, own2 AS (SELECT region_id, peer FROM (SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY least(abs(k - peer_key), 4294967296 - abs(k - peer_key)), peer_key) AS rk FROM (SELECT region_id, CAST('0x' || substr(md5(depth || ':' || prefix), 1, 8) AS BIGINT) AS k FROM leaf), peers) WHERE rk = 1),
{S.boxes(32)},{S.hits()},{S.hits('s2', own='own2')} {_loc('own', 's', 'curve')} UNION ALL {_loc('own2', 's2', 'random')}""")
def compare_locality(spark, sf):
    """Peers a query meets with leaves along the curve, and with leaves hashed onto the ring."""
    h, q, out = tree(spark, sf, "events"), boxes(spark, sf, 32), None
    for scheme, own in (("curve", owners(spark, sf, "events")), ("random", baselines.random_owners(h, make_ring(16)))):
        p = query_plan(q, h, own)
        one = p.agg(F.round(F.avg("n_regions"), 6).alias("mean_regions"), F.round(F.avg("n_peers"), 6).alias("mean_peers"), F.round(F.avg(F.col("single_peer").cast("double")), 6).alias("single_share")).select(F.lit(scheme).alias("scheme"), "*")
        out = one if out is None else out.union(one)
    return out


def _run_means(p: str, curve: str) -> str:
    return f"SELECT '{curve}' AS curve, round(avg(r), 6) AS mean_runs, round(avg(k), 6) AS mean_peers FROM (SELECT query_id, CAST(sum(f) AS BIGINT) AS r, count(DISTINCT peer) AS k FROM (SELECT *, CASE WHEN region_id - lag(region_id, 1, -2) OVER (PARTITION BY query_id ORDER BY region_id) > 1 THEN 1 ELSE 0 END AS f FROM {p}s) GROUP BY query_id)"


@query(f"WITH {_EV},{S.tree('events', 160)},{S.boxes(32)},{S.peers(16)}," + ",".join(f"{_curve(c, p)},{S.owners(p=p, name=f'{p}own')},{S.hits(f'{p}s', p=p, own=f'{p}own')}" for p, c in zip("wxyv", _ORDERS)) + " " + " UNION ALL ".join(_run_means(p, c) for p, c in zip("wxyv", _ORDERS)))
def compare_curves(spark, sf):
    """Runs of ids and peers for Z, Hilbert, row-major and random numbering of the same leaves."""
    q, out = boxes(spark, sf, 32), None
    for curve in _ORDERS:
        h = tree(spark, sf, "events", curve=curve)
        p = query_plan(q, h, assign(h, make_ring(16)))
        one = p.agg(F.round(F.avg("n_runs"), 6).alias("mean_runs"), F.round(F.avg("n_peers"), 6).alias("mean_peers")).select(F.lit(curve).alias("curve"), "*")
        out = one if out is None else out.union(one)
    return out


_WORK = "wk AS (SELECT peer, sum(n) + 50 * count(DISTINCT query_id) + 5 * count(*) AS w FROM s JOIN leaf USING (region_id) GROUP BY peer), cw AS (SELECT (SELECT count(*) FROM events) * (SELECT count(*) FROM qb) + 55 * (SELECT count(*) FROM qb) AS w)"


def _central(spark, sf, q: DataFrame, source: str = "events") -> DataFrame:
    n = table(spark, sf, source).agg(F.count("*").alias("n"))
    return q.agg(F.count("*").alias("k")).select((F.col("k") * n.scalar() + 55 * F.col("k")).alias("work"))


@query(f"{_FED},{S.boxes(32)},{S.hits()}, {_WORK} SELECT 'midpoint' AS scheme, 16 AS n_peers, CAST(sum(wk.w) AS BIGINT) AS work_total, CAST(max(wk.w) AS BIGINT) AS work_max, round(any_value(cw.w) / max(wk.w), 6) AS speedup, round(any_value(cw.w) / max(wk.w) / 16, 6) AS efficiency FROM wk, cw")
def compare_throughput_midpoint(spark, sf):
    h, q = tree(spark, sf, "events"), boxes(spark, sf, 32)
    return measures.modelled_throughput(measures.peer_work(at(spark, sf, "events"), h, owners(spark, sf, "events"), q, 50, 5), _central(spark, sf, q), "midpoint", 16)


_RANDOM = "CAST('0x' || substr(md5(depth || ':' || prefix), 1, 8) AS BIGINT)"


def _throughputs(plane: str, source: str, queries: str) -> str:
    """SQL of the modelled throughput of all schemes."""
    names = [*zip("mdur", (k for k, *_ in SCHEMES)), ("x", "random")]
    ctes = [f"{S.owners(p=p, name=f'{p}own')},{S.met(f'{p}s', p=p, own=f'{p}own')}" for p in "mdur"]
    ctes.append(f"{S.owners(p='m', name='xown', key=_RANDOM)},{S.met('xs', p='m', own='xown')}")
    one = lambda p, k: f"SELECT '{k}' AS scheme, 16 AS n_peers, CAST(sum(w) AS BIGINT) AS work_total, max(w) AS work_max, round(any_value(c.w0) / max(w), 6) AS speedup, round(any_value(c.w0) / max(w) / 16, 6) AS efficiency FROM {S.work(f'{p}s')}, c"
    return f"WITH {_schemes(plane)},{queries},{S.peers(16)},{','.join(ctes)}, c AS (SELECT {S.server(f'(SELECT count(*) FROM {source})')} AS w0) " + " UNION ALL ".join(one(p, k) for p, k in names)


def _throughput(spark, sf, plane: str, source: str, q: DataFrame) -> DataFrame:
    p, out = rows(spark, sf, plane), None
    for scheme, kind, t in (*SCHEMES, ("random", "midpoint", 160)):
        h = tree(spark, sf, plane, t, kind=kind)
        own = assign(h, make_ring(16), "random" if scheme == "random" else "curve")
        one = measures.modelled_throughput(measures.peer_work(lookup(p, h), h, own, q, 50, 5), _central(spark, sf, q, source), scheme, 16)
        out = one if out is None else out.union(one)
    return out


@query(_throughputs("events", "events", S.boxes(32)))
def compare_throughput(spark, sf):
    """Modelled throughput of midpoint, median, uniform, slab and random-mapped histograms against one server."""
    return _throughput(spark, sf, "events", "events", boxes(spark, sf, 32))


_LINE_BOXES = "qb AS (SELECT i AS query_id, (i * 37) % 960 AS q0, (i * 37) % 960 + 64 AS h0, (i * 91) % 768 AS q1, (i * 91) % 768 + 64 AS h1 FROM range(0, 200) g(i))"


@query(_throughputs("lines", "lineitem", _LINE_BOXES))
def compare_throughput_lines(spark, sf):
    """The same for 200 boxes all over the plane of lines."""
    return _throughput(spark, sf, "lines", "lineitem", line_boxes(spark))


# ---- the set-up of the demonstration: ten regions a peer, up to a hundred peers, a tree of a tenth of the rows

LATENCIES = {"local": 5, "wide": 500}
FLEET = (1, 4, 16, 64, 100)
_FLEET = ",".join(f"{S.peers(n, f'p{n}')},{S.owners(p='', peers_=f'p{n}', name=f'o{n}')},{S.met(f's{n}', own=f'o{n}')}" for n in FLEET)


def _setting(n: int, name: str, latency: int) -> str:
    plain = S.server("(SELECT count(*) FROM events)", latency=latency)
    indexed = f"(SELECT CAST(sum(n) AS BIGINT) + (SELECT count(*) FROM qb) * {50 + latency} FROM s1)"
    return f"SELECT '{name}' AS setting, {n} AS n_peers, max(w) AS work_max, round({plain} / max(w), 6) AS speedup_plain, round({indexed} / max(w), 6) AS speedup_indexed, round({plain} / max(w) / {n}, 6) AS per_peer FROM {S.work(f's{n}', latency)}"


@query(f"WITH {_EV},{S.tree('events', 1000)},{S.boxes(32)},{_FLEET} " + " UNION ALL ".join(_setting(n, k, x) for n in FLEET for k, x in LATENCIES.items()))
def throughput_settings(spark, sf):
    """Modelled throughput of 1 to 100 peers over 1,000 regions, with messages of a local and of a wide-area network, against
    one server that scans and one that reads what regions name; per_peer above 1 is super-linear."""
    h, n = tree(spark, sf, "events", 1000), table(spark, sf, "events")
    return measures.fleet_throughput(at(spark, sf, "events", 1000), h, boxes(spark, sf, 32), {k: assign(h, make_ring(k)) for k in FLEET}, LATENCIES, 50, n)


def _demo(p: str, name: str) -> str:
    return f"""SELECT '{name}' AS trained_on, (SELECT count(*) FROM {p}leaf) AS leaves, (SELECT max(n) FROM {p}leaf) AS max_n, (SELECT round(stddev_pop(n) / avg(n), 6) FROM {p}leaf) AS cv,
(SELECT round(avg(r), 6) FROM (SELECT count(*) AS r FROM {p}s_ GROUP BY query_id)) AS mean_regions, (SELECT round(avg(k), 6) FROM (SELECT count(DISTINCT peer) AS k FROM {p}s_ GROUP BY query_id)) AS mean_peers,
(SELECT max(w) FROM {S.work(f'{p}s_')}) AS work_max, (SELECT round(any_value({S.server('(SELECT count(*) FROM events)')}) / max(w), 6) FROM {S.work(f'{p}s_')}) AS speedup"""


@query(f"WITH {_EV},{_sampled(0.1, 'y', 't')},{_sampled(1.0, 'w', 'b')},{S.boxes(32)},{S.peers(16)},{S.owners(p='t', name='town')},{S.owners(p='b', name='bown')},{S.met('ts_', p='t', own='town')},{S.met('bs_', p='b', own='bown')} {_demo('t', 'a tenth')} UNION ALL {_demo('b', 'all')}")
def compare_training(spark, sf):
    """Balance, locality and modelled throughput of a tree trained on a tenth of the rows, beside one trained on all."""
    p, q, out = rows(spark, sf, "events"), boxes(spark, sf, 32), None
    for name, share in (("a tenth", 0.1), ("all", 1.0)):
        h = build_midpoint(training_set(p, share, key=["event_id"]), EVENTS, 160)
        own, fed = assign(h, make_ring(16)), lookup(p, h)
        b = measures.balance(measures.region_counts(fed, h), name).select(F.col("scheme").alias("trained_on"), "leaves", "max_n", "cv")
        plan = query_plan(q, h, own).agg(F.round(F.avg("n_regions"), 6).alias("mean_regions"), F.round(F.avg("n_peers"), 6).alias("mean_peers"))
        work = measures.modelled_throughput(measures.peer_work(fed, h, own, q, 50, 5), _central(spark, sf, q), name, 16).select("work_max", "speedup")
        one = b.join(plan, F.lit(True)).join(work, F.lit(True))  # one row each
        out = one if out is None else out.union(one)
    return out


_SCALE = " UNION ALL ".join(f"SELECT 'midpoint' AS scheme, {n} AS n_peers, CAST(sum(w) AS BIGINT) AS work_total, CAST(max(w) AS BIGINT) AS work_max FROM (SELECT peer, sum(n) + 50 * count(DISTINCT query_id) + 5 * count(*) AS w FROM s{n} JOIN leaf USING (region_id) GROUP BY peer)" for n in (1, 4, 16, 64))
_RINGS = ",".join(f"{S.peers(n, f'p{n}')},{S.owners(peers_=f'p{n}', name=f'o{n}')},{S.hits(f's{n}', own=f'o{n}')}" for n in (1, 4, 16, 64))


@query(f"WITH {S.points('events')},{S.tree('events', 160)},{S.boxes(32)},{_RINGS} {_SCALE}")
def throughput_scaling(spark, sf):
    """Modelled work of the busiest peer with 1, 4, 16 and 64 peers."""
    q, h, p, out = boxes(spark, sf, 32), tree(spark, sf, "events"), at(spark, sf, "events"), None
    for n in (1, 4, 16, 64):
        one = measures.modelled_throughput(measures.peer_work(p, h, assign(h, make_ring(n)), q, 50, 5), _central(spark, sf, q), "midpoint", n).drop("speedup", "efficiency")
        out = one if out is None else out.union(one)
    return out


@query(f"""{_FED}, pr AS (SELECT a.event_id AS l, b.event_id AS r FROM pts a JOIN pts b ON a.event_type = 'click' AND b.event_type = 'click' AND a.event_id < b.event_id AND {_GAP}),
w AS (SELECT event_id, region_id, peer FROM reg JOIN own USING (region_id)) SELECT 'midpoint' AS scheme, count(*) AS pairs, count(*) FILTER (WHERE x.region_id = y.region_id) AS same_region, count(*) FILTER (WHERE x.peer = y.peer) AS same_peer FROM pr JOIN w x ON x.event_id = l JOIN w y ON y.event_id = r""")
def colocation(spark, sf):
    """Near pairs that share a region and a peer."""
    c = _clicks(spark, sf, "click")
    return measures.colocation(xmatch(c, c, _TOL, "box"), at(spark, sf, "events"), "event_id", owners(spark, sf, "events"), "midpoint")


_INNER = f"{S.unzip('(prefix << CAST(2 * (10 - depth) AS BIGINT))', 0, 2, 10)} AS lo0, {S.unzip('(prefix << CAST(2 * (10 - depth) AS BIGINT))', 1, 2, 10)} AS lo1, 1 << (10 - depth) AS w"


@query(f"WITH {_EV},{S.tree('events', 160)},{S.boxes(32)}, ib AS (SELECT {_INNER} FROM inn), v AS (SELECT query_id, count(*) AS k FROM qb JOIN ib ON lo0 < h0 AND q0 < lo0 + w AND lo1 < h1 AND q1 < lo1 + w GROUP BY query_id), r AS (SELECT query_id, count(*) AS regions FROM qb JOIN leaf ON {S.OVERLAP} GROUP BY query_id) SELECT query_id, 1 + 4 * coalesce(k, 0) AS nodes, coalesce(regions, 0) AS regions FROM qb LEFT JOIN v USING (query_id) LEFT JOIN r USING (query_id)")
def descent_cost(spark, sf):
    """Nodes a descent looks at, where the tree itself is spread over peers, against regions met, for each query of a batch."""
    return descent_profile(boxes(spark, sf, 32), tree(spark, sf, "events"))


@query(f"{_FED},{S.boxes(32)},{S.hits()}, {_WORK}, ev AS (SELECT peer, count(DISTINCT query_id) AS evaluations, CAST(sum(n) AS BIGINT) AS n FROM s JOIN leaf USING (region_id) GROUP BY peer) SELECT peer, evaluations, n AS rows_scanned, round(w / (SELECT sum(w) FROM wk), 6) AS share FROM ev JOIN wk USING (peer)")
def load_skew(spark, sf):
    """Each peer's share of the work of a batch."""
    work = measures.peer_work(at(spark, sf, "events"), tree(spark, sf, "events"), owners(spark, sf, "events"), boxes(spark, sf, 32), 50, 5)
    return measures.load_skew(work).withColumnRenamed("rows", "rows_scanned")


@query(f"SELECT event_id, value FROM events WHERE {_BOX}")
def central_box(spark, sf):
    """One server's scan."""
    return baselines.central(table(spark, sf, "events"), BOX, EVENTS).select("event_id", "value")


@query(f"SELECT event_id, value FROM events WHERE {_BOX}")
def central_sorted_box(spark, sf):
    """One server's table sorted along the curve."""
    from ..sources.shared import shared_path

    path = shared_path(spark, "sorted")
    baselines.central_sorted(rows(spark, sf, "events"), path, 8)
    return baselines.central(spark.read.parquet(path), BOX, EVENTS).select("event_id", "value")


@query(f"SELECT vec_id FROM ({S.SOURCES['sky']}) WHERE (ra >= 350 OR ra < 20) AND \"dec\" >= -30 AND \"dec\" < 45")
def region_box_wrapped(spark, sf):
    """A box across right ascension 0."""
    return region_query(store(spark, sf, "sky", 40), tree(spark, sf, "sky", 40), Area((350.0, -30.0), (380.0, 45.0)), columns=["vec_id"])


@query("SELECT c_custkey AS left_id, s_suppkey AS right_id FROM customer JOIN supplier ON sqrt((c_nationkey - s_nationkey) * (c_nationkey - s_nationkey) + (c_acctbal - s_acctbal) * (c_acctbal - s_acctbal)) <= 10")
def xmatch_planar(spark, sf):
    a, b = Catalog(table(spark, sf, "customer"), "c_custkey", ("c_nationkey", "c_acctbal")), Catalog(table(spark, sf, "supplier"), "s_suppkey", ("s_nationkey", "s_acctbal"))
    return xmatch(a, b, 10.0).select("left_id", "right_id")


@query("SELECT c_custkey AS left_id, s_suppkey AS right_id FROM customer JOIN supplier ON sqrt((c_nationkey - s_nationkey) * (c_nationkey - s_nationkey) + (c_acctbal - s_acctbal) * (c_acctbal - s_acctbal)) <= 10")
def xmatch_nested_loop(spark, sf):
    """The baseline: every pair of places is tested."""
    from ..operators.xmatch import xmatch_naive

    a, b = Catalog(table(spark, sf, "customer"), "c_custkey", ("c_nationkey", "c_acctbal")), Catalog(table(spark, sf, "supplier"), "s_suppkey", ("s_nationkey", "s_acctbal"))
    return xmatch_naive(a, b, 10.0).select("left_id", "right_id")


def _sql_cells(x: str, t: float) -> tuple[str, str, str]:
    """Cell of x, and the first and last cell within t of it."""
    low, high = f"(({x} - {t}) / {2 * t})", f"(({x} + {t}) / {2 * t})"
    return f"CAST(floor({x} / {2 * t}) AS BIGINT)", f"CAST(floor({low} - greatest(1e-9, abs({low}) * 1e-15)) AS BIGINT)", f"CAST(floor({high} + greatest(1e-9, abs({high}) * 1e-15)) AS BIGINT)"


_U, _V = _sql_cells("u", 600_000_000.0), _sql_cells("v", 2.0)


@query(f"""WITH e AS (SELECT event_id, ts, value, event_type, CAST(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS DOUBLE) AS u, value AS v FROM events),
l AS (SELECT {_U[0]} AS k0, {_V[0]} AS k1 FROM e WHERE event_type = 'click'), r0 AS (SELECT unnest(range({_U[1]}, {_U[2]} + 1)) AS k0, {_V[1]} AS a, {_V[2]} AS b FROM e WHERE event_type = 'purchase'),
r AS (SELECT k0, unnest(range(a, b + 1)) AS k1 FROM r0)
SELECT (SELECT count(*) FROM l) AS left_rows, (SELECT count(*) FROM r) AS right_copies, (SELECT count(*) FROM l JOIN r USING (k0, k1)) AS candidates, (SELECT count(*) FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND {_GAP}) AS pairs""")
def xmatch_candidates(spark, sf):
    """Copies and candidates beside the pairs that remain."""
    a, b = _clicks(spark, sf, "click"), _clicks(spark, sf, "purchase")
    left, copies, joined = candidates(a, b, _TOL, "box")
    return measures.xmatch_cost(left, copies, joined, xmatch(a, b, _TOL, "box"))


@query()
def build_costs(spark, sf):
    """Seconds to train trees, as measured here, on how many rows, and the cells and leaves these became."""
    e = table(spark, sf, "events")
    return measures.build_cost(spark, {"midpoint": lambda: build_midpoint(e, EVENTS, 160), "median": lambda: build_median(e, EVENTS, 160), "uniform": lambda: build_uniform(e, EVENTS, 3), "range": lambda: build_range(e, EVENTS, 160)}, e)[0]


# ---- hot spots

def _hot(spark, sf):
    """Queries that crowd: boxes around purchases of one day."""
    p = rows(spark, sf, "events").where("event_type = 'purchase' AND c0 BETWEEN 330 AND 363")
    low, high = (F.array(*[f(F.col(c) + s * 16, F.lit(e)) for c in ("c0", "c1")]) for f, s, e in ((F.greatest, -1, 0), (F.least, 1, 1024)))
    return p.select(F.col("event_id").alias("query_id"), low.alias("lo"), high.alias("hi"))


def _loads(spark, sf, change=None):
    h, ring = tree(spark, sf, "events"), make_ring(16)
    load = adapt.region_load(_hot(spark, sf), h, h.leaves_df(spark).select("region_id", F.col("train_count").alias("n")))
    own = assign(h, ring)
    own = change(own, load, ring) if change else own
    return spark.createDataFrame(sorted(adapt.peer_load(own, load, ring).items()), "peer string, load double")


_HOT = f"""{_FED}, qb AS (SELECT event_id AS query_id, greatest(c0 - 16, 0) AS q0, least(c0 + 16, 1024) AS h0, greatest(c1 - 16, 0) AS q1, least(c1 + 16, 1024) AS h1 FROM pts WHERE event_type = 'purchase' AND c0 BETWEEN 330 AND 363),
load AS (SELECT region_id, any_value(leaf.n) * count(*) AS x FROM qb JOIN leaf ON {S.OVERLAP} GROUP BY region_id)"""
_REPLICAS = """ord AS (SELECT peer, row_number() OVER (ORDER BY peer_key, peer) - 1 AS i FROM peers), hot AS (SELECT region_id FROM load WHERE x > 0 ORDER BY x DESC, region_id LIMIT 10),
held AS (SELECT region_id, peer FROM own UNION ALL SELECT region_id, o2.peer FROM own JOIN hot USING (region_id) JOIN ord o1 ON o1.peer = own.peer CROSS JOIN range(1, 4) g(s) JOIN ord o2 ON o2.i = (o1.i + s) % 16)"""
query(f"{_HOT} SELECT peers.peer, CAST(coalesce(sum(x), 0) AS DOUBLE) AS load FROM peers LEFT JOIN own USING (peer) LEFT JOIN load USING (region_id) GROUP BY peers.peer", name="hotspot_load")(lambda spark, sf: _loads(spark, sf))
query(f"{_HOT},{_REPLICAS} SELECT peers.peer, round(coalesce(sum(x / k), 0), 6) AS load FROM peers LEFT JOIN held USING (peer) LEFT JOIN (SELECT region_id, count(*) AS k FROM held GROUP BY region_id) USING (region_id) LEFT JOIN load USING (region_id) GROUP BY peers.peer", name="hotspot_replicated")(lambda spark, sf: _loads(spark, sf, lambda o, x, r: adapt.replicate(o, x, r, 10, 3)).withColumn("load", F.round("load", 6)))
query(name="hotspot_traded")(lambda spark, sf: _loads(spark, sf, lambda o, x, r: adapt.trade(o, x, r)))


# ---- the worked example: own coordinates

TOY = [(1.0, 1.0), (2.0, 3.0), (4.6, 1.2), (5.5, 1.4), (6.5, 0.5), (5.2, 2.5), (7.1, 3.3), (1.0, 6.0), (3.0, 5.0), (2.0, 7.0), (6.0, 6.0)]
TOY_SPACE = Space((Dim("x", "x", 0, 8), Dim("y", "y", 0, 8)), 3)
TOY_PEERS = (("a", 644245094), ("b", 1932735283), ("c", 3006477107), ("d", 3951369912))


@query("SELECT * FROM (VALUES (0, 2, 'd', false), (1, 2, 'a', true), (2, 1, 'a', false), (3, 1, 'b', true), (4, 1, 'b', false), (5, 3, 'c', false), (6, 1, 'd', false)) t(region_id, n, peer, hit)")
def toy_seven_regions(spark, sf):
    from ..plans.ring import Ring

    h = build_midpoint(spark.createDataFrame(TOY, "x double, y double"), TOY_SPACE, threshold=3)
    hit = relevant(h, Area((4.5, 1.0), (5.5, 3.0)).boxes(TOY_SPACE))
    peer = {o[0]: o[2] for o in assign(h, Ring(TOY_PEERS))}
    return spark.createDataFrame([(n.region_id, n.count, peer[n.region_id], n.region_id in hit) for n in h.leaves], "region_id int, n int, peer string, hit boolean")


@query("""SELECT reason, count(*) AS n FROM (SELECT CASE WHEN ts IS NULL THEN 'null' WHEN ts < TIMESTAMP '2024-01-01' OR ts >= TIMESTAMP '2024-02-01' THEN 'out_of_domain' WHEN value IS NULL THEN 'null' WHEN isnan(value) THEN 'nan' WHEN value < 0 OR value >= 100 THEN 'out_of_domain' ELSE 'ok' END AS reason
FROM (SELECT ts, value FROM events UNION ALL VALUES (NULL, 1.0), (TIMESTAMP '2024-01-05', NULL), (TIMESTAMP '2024-01-05', 'NaN'::DOUBLE), (NULL, 'NaN'::DOUBLE), (TIMESTAMP '2023-12-31', 5.0), (TIMESTAMP '2024-01-05', -1.0), (TIMESTAMP '2024-01-05', 100.0))) GROUP BY reason""")
def op_quarantine(spark, sf):
    """Rows that a space with a tighter domain would clamp or leave out, nulls and NaN among them."""
    odd = spark.sql("""SELECT * FROM VALUES (CAST(NULL AS TIMESTAMP_NTZ), 1.0D), (TIMESTAMP_NTZ'2024-01-05 00:00:00', NULL), (TIMESTAMP_NTZ'2024-01-05 00:00:00', double('NaN')), (CAST(NULL AS TIMESTAMP_NTZ), double('NaN')),
        (TIMESTAMP_NTZ'2023-12-31 00:00:00', 5.0D), (TIMESTAMP_NTZ'2024-01-05 00:00:00', -1.0D), (TIMESTAMP_NTZ'2024-01-05 00:00:00', 100.0D) AS t(ts, value)""")
    both = table(spark, sf, "events").select("ts", "value").union(odd)
    return quarantine(both, Space((Dim("ts", "ts", "2024-01-01 00:00:00", days=31), Dim("value", "value", 0, 100))))


# ---- wall-clock, as measured here

def _areas(plane: str, n: int) -> list[Area]:
    """n boxes all over a plane's rows."""
    if plane == "events":
        return [Area(((i * 7 % 29) * DAY, i * 11 % 60 + 0.0), ((i * 7 % 29 + 2) * DAY, i * 11 % 60 + 20.0)) for i in range(n)]
    return [Area((i * 7 % 44 + 1.0, i * 911 % 90 * 1000.0), (i * 7 % 44 + 5.0, i * 911 % 90 * 1000.0 + 8000.0)) for i in range(n)]


def measured(spark, sf, plane: str, queries: int, repeats: int, clients: int = 8) -> DataFrame:
    """Queries a second with ``clients`` in flight: over stored regions, over one table, and over one sorted along the curve."""
    h, s, space = tree(spark, sf, plane), store(spark, sf, plane), PLANES[plane][0]
    whole, line = baselines.central_tables(rows(spark, sf, plane), spark)
    areas = _areas(plane, queries)
    schemes = {
        "regions": [lambda a=a: region_query(s, h, a).count() for a in areas],
        "central": [lambda a=a: baselines.central(whole, a, space).count() for a in areas],
        "central, sorted": [lambda a=a: baselines.central(line, a, space).count() for a in areas],
    }
    return measures.measured_throughput(spark, schemes, repeats, clients)


@query()
def throughput_measured(spark, sf):
    """Wall-clock throughput of 24 boxes for two planes. Differs from run to run."""
    parts = [measured(spark, sf, p, 24, 1).select(F.lit(p).alias("plane"), "*") for p in ("events", "lines")]
    return parts[0].union(parts[1])


@query(f"{_FED}, b AS (SELECT count(*) AS n FROM (SELECT DISTINCT event_type, region_id FROM reg)) SELECT count(*) AS single, any_value(b.n) AS bulk, count(*) / any_value(b.n) AS rows_per_message FROM reg, b")
def bulk_or_single(spark, sf):
    """Messages of both ways to feed, for archives as gateways, and how many rows one bulk message carries."""
    m = {r["mode"]: r.messages for r in feed_cost(at(spark, sf, "events"), "event_type").collect()}
    return spark.createDataFrame([(m["single"], m["bulk"], m["single"] / m["bulk"])], "single long, bulk long, rows_per_message double")


@query(f"""{_FED}, own2 AS (SELECT region_id, peer FROM (SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY least(abs(k - peer_key), 4294967296 - abs(k - peer_key)), peer_key) AS rk FROM (SELECT region_id, {_RANDOM} AS k FROM leaf), peers) WHERE rk = 1),
{S.boxes(32)},{S.hits()},{S.hits('s2', own='own2')} SELECT 'hashed objects' AS scheme, 16.0 AS mean_peers UNION ALL SELECT 'hashed leaves', avg(k) FROM (SELECT count(DISTINCT peer) AS k FROM s2 GROUP BY query_id) UNION ALL SELECT 'curve', avg(k) FROM (SELECT count(DISTINCT peer) AS k FROM s GROUP BY query_id)""")
def placement_comparison(spark, sf):
    """Mean peers that a query meets when objects are hashed (all of them), leaves are hashed, and leaves follow the curve."""
    h, q, n = tree(spark, sf, "events"), boxes(spark, sf, 32), 16
    out = spark.createDataFrame([("hashed objects", float(n))], "scheme string, mean_peers double")
    for scheme, own in (("hashed leaves", baselines.random_owners(h, make_ring(n))), ("curve", assign(h, make_ring(n)))):
        out = out.union(query_plan(q, h, own).agg(F.avg("n_peers").alias("mean_peers")).select(F.lit(scheme).alias("scheme"), "mean_peers"))
    return out
