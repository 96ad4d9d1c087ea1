"""Small queries for the operators around the methods: joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.space import great_circle, interleave, md5_key, register_sql, ring_distance, unmorton
from ..operators import sqlapi
from ..operators.regionquery import Area, region_query, relevant
from ..operators.xmatch import Catalog, xmatch
from ..plans.ring import neighbours_of, owners_df
from ..sources.planes import EVENTS, accounts, sky, table, to_common, union_archives
from ..sources.shared import shared_path
from ..streaming.feed import assign_stream, window_counts
from . import query
from . import sqltext as S
from .context import at, boxes, owners, rows, store, trained, tree

DAY = 86_400_000_000
BOX = Area((10 * DAY, 10.0), (15 * DAY, 40.0))
OTHER = Area((12 * DAY, 20.0), (20 * DAY, 80.0))
REG = f"WITH {S.points('events')},{S.tree('events', 160)},{S.regions()}"
OWN = f"{REG},{S.peers(16)},{S.owners()}"
_MEET = {"a": "lo0 < 496 AND hi0 > 330 AND lo1 < 40 AND hi1 > 10", "b": "lo0 < 661 AND hi0 > 396 AND lo1 < 80 AND hi1 > 20"}
US = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts)"


def _regions(spark, sf, area: Area) -> DataFrame:
    return spark.createDataFrame([(r,) for r in relevant(tree(spark, sf, "events"), area.boxes(EVENTS))], "region_id long")


def _areas(spark, h) -> list[DataFrame]:
    """Regions of one tree that each of two areas meets."""
    return [spark.createDataFrame([(r,) for r in relevant(h, a.boxes(EVENTS))], "region_id long") for a in (BOX, OTHER)]


_USERS = "peers AS (SELECT peer, CAST('0x' || substr(md5(peer), 1, 8) AS BIGINT) AS peer_key FROM (SELECT DISTINCT 'user-' || user_id AS peer FROM events WHERE user_id IS NOT NULL))"


def _users(spark, sf) -> DataFrame:
    """(peer, peer_key): each user a peer."""
    ids = table(spark, sf, "events").where("user_id IS NOT NULL").select(F.concat(F.lit("user-"), F.col("user_id").cast("string")).alias("peer"))
    return ids.distinct().withColumn("peer_key", md5_key(F.col("peer")))


def _catalog(spark, sf, kind: str) -> Catalog:
    return Catalog(table(spark, sf, "events").where(F.col("event_type") == kind), "event_id", (US, "value"))


# ---- sources, projections, filters

@query("SELECT archive, count(*) AS n, min(y) AS min_y, max(y) AS max_y FROM (SELECT 'c' AS archive, c_acctbal AS y FROM customer UNION ALL SELECT 's', s_acctbal FROM supplier) GROUP BY archive")
def op_union_archives(spark, sf):
    parts = [to_common(table(spark, sf, "customer"), "c", "c_custkey", {"y": "c_acctbal"}, ("c_mktsegment",)), to_common(table(spark, sf, "supplier"), "s", "s_suppkey", {"y": "s_acctbal"})]
    return union_archives(parts).groupBy("archive").agg(F.count("*").alias("n"), F.min("y").alias("min_y"), F.max("y").alias("max_y"))


@query("SELECT p_partkey FROM part WHERE (p_size BETWEEN 10 AND 20 AND p_type IN (SELECT min(p_type) FROM part UNION SELECT max(p_type) FROM part)) OR p_name LIKE '%e%' AND p_retailprice >= 950")
def op_filter_mixed(spark, sf):
    p = table(spark, sf, "part")
    ends = p.agg(F.min("p_type").alias("a"), F.max("p_type").alias("b"))
    a, b = ends.select("a").scalar(), ends.select("b").scalar()
    return p.where((F.col("p_size").between(10, 20) & ((F.col("p_type") == a) | (F.col("p_type") == b))) | (F.col("p_name").like("%e%") & (F.col("p_retailprice") >= 950))).select("p_partkey")


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL")
def op_json_predicate(spark, sf):
    return table(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT fmt, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders, (VALUES ('csv'), ('json'), ('orc')) f(fmt) GROUP BY fmt")
def op_file_formats(spark, sf):
    """An archive written to and read from other formats."""
    from ..sources.planes import read

    o, out = table(spark, sf, "orders").select("o_orderkey", "o_totalprice"), None
    for fmt in ("csv", "json", "orc"):
        path = shared_path(spark, fmt)
        o.write.format(fmt).save(path)
        one = read(spark, path, fmt, "o_orderkey long, o_totalprice double").select(F.lit(fmt).alias("fmt"), "o_orderkey")
        out = one if out is None else out.union(one)
    return out.groupBy("fmt").agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("keys"))


# ---- joins

@query(f"{OWN} SELECT peer, count(*) AS n FROM reg JOIN own USING (region_id) GROUP BY peer")
def op_join_broadcast(spark, sf):
    own = F.broadcast(owners_df(spark, owners(spark, sf, "events")).select("region_id", "peer"))
    return at(spark, sf, "events").join(own, "region_id").groupBy("peer").agg(F.count("*").alias("n"))


@query(f"WITH {S.points('orders')},{S.tree('orders', 160)},{S.regions()} SELECT region_id, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM reg JOIN lineitem ON l_orderkey = o_orderkey WHERE o_totalprice >= 100000 AND o_totalprice < 200000 AND o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01' GROUP BY region_id")
def op_join_sortmerge(spark, sf):
    o = region_query(at(spark, sf, "orders"), tree(spark, sf, "orders"), Area((365 * DAY, 100000.0), (731 * DAY, 200000.0)))
    both = o.select("o_orderkey", "region_id").hint("merge").join(table(spark, sf, "lineitem").select("l_orderkey", "l_extendedprice", "l_discount"), F.col("o_orderkey") == F.col("l_orderkey"))
    return both.groupBy("region_id").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("SELECT c_custkey, s_suppkey FROM customer JOIN supplier ON abs(c_acctbal - s_acctbal) <= 5")
def op_join_theta_band(spark, sf):
    """A band join on one coordinate, by bands as wide as the tolerance."""
    return xmatch(Catalog(table(spark, sf, "customer"), "c_custkey", ("c_acctbal",)), Catalog(table(spark, sf, "supplier"), "s_suppkey", ("s_acctbal",)), 5.0).select(F.col("left_id").alias("c_custkey"), F.col("right_id").alias("s_suppkey"))


_HAS = "EXISTS (SELECT 1 FROM events b WHERE b.event_type = 'purchase' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 AND abs(a.value - b.value) <= 2.0)"
query(f"SELECT event_id AS left_id FROM events a WHERE event_type = 'click' AND {_HAS}", "op_join_semi")(lambda spark, sf: xmatch(_catalog(spark, sf, "click"), _catalog(spark, sf, "purchase"), (600_000_000, 2.0), "box", "semi"))
query(f"SELECT event_id AS left_id FROM events a WHERE event_type = 'click' AND NOT {_HAS}", "op_join_anti")(lambda spark, sf: xmatch(_catalog(spark, sf, "click"), _catalog(spark, sf, "purchase"), (600_000_000, 2.0), "box", "anti"))


@query(f"WITH {S.points('accounts')},{S.tree('accounts', 160)},{S.regions()}, a AS (SELECT region_id, count(*) AS n_a FROM reg WHERE archive = 'c' GROUP BY region_id), b AS (SELECT region_id, count(*) AS n_b FROM reg WHERE archive = 's' GROUP BY region_id) SELECT coalesce(a.region_id, b.region_id) AS region_id, n_a, n_b FROM a FULL JOIN b ON a.region_id = b.region_id")
def op_join_outer(spark, sf):
    p = at(spark, sf, "accounts")
    a, b = (p.where(F.col("archive") == x).groupBy("region_id").agg(F.count("*").alias(n)) for x, n in (("c", "n_a"), ("s", "n_b")))
    return a.join(b, "region_id", "full")


_ACC = "(SELECT c_custkey AS obj_id, c_nationkey AS x, c_acctbal AS y FROM customer)"


@query(f"SELECT p.probe, o.obj_id FROM (VALUES (1, 3, 100), (2, 7, 2000), (3, 12, 4000), (4, 18, 6000), (5, 24, 9000)) p(probe, px, py) JOIN {_ACC} o ON sqrt((o.x - px) * (o.x - px) + (o.y - py) * (o.y - py)) <= 60")
def op_join_lateral(spark, sf):
    """A SQL table function for each of a few probes."""
    accounts(spark, sf).where("archive = 'c'").createOrReplaceTempView("zonering_objects")
    sqlapi.register_near(spark, "zonering_objects")
    return spark.sql("SELECT p.probe, o.obj_id FROM VALUES (1, 3D, 100D), (2, 7D, 2000D), (3, 12D, 4000D), (4, 18D, 6000D), (5, 24D, 9000D) AS p(probe, px, py), LATERAL near_objects(p.px, p.py, 60D) AS o")


@query(f"{REG} SELECT event_id, (SELECT max(b.event_id) FROM reg b WHERE b.region_id = a.region_id AND b.event_type = 'click' AND (b.ts, b.event_id) = (SELECT (c.ts, c.event_id) FROM reg c WHERE c.region_id = a.region_id AND c.event_type = 'click' AND c.ts < a.ts ORDER BY c.ts DESC, c.event_id DESC LIMIT 1)) AS prev_id FROM reg a WHERE event_type = 'purchase'")
def op_join_asof(spark, sf):
    """For each purchase the last earlier click of its region; no join, a window over both."""
    p = at(spark, sf, "events").where("event_type IN ('click', 'purchase')").select("region_id", "event_id", "event_type", "ts")
    line = Window.partitionBy("region_id").orderBy("ts", F.col("event_type") == "click", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return p.withColumn("prev_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(line)).where("event_type = 'purchase'").select("event_id", "prev_id")


# ---- aggregates

@query(f"{REG} SELECT region_id, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 9) AS mean, min(value) AS low, max(value) AS high, round(stddev_pop(value), 4) AS sd FROM reg GROUP BY region_id")
def op_agg_region(spark, sf):
    return at(spark, sf, "events").groupBy("region_id").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.round(F.avg("value"), 9).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"), F.round(F.stddev_pop("value"), 4).alias("sd"))


@query(f"{REG} SELECT region_id, count(DISTINCT user_id) AS users FROM reg GROUP BY region_id")
def op_agg_distinct(spark, sf):
    return at(spark, sf, "events").groupBy("region_id").agg(F.countDistinct("user_id").alias("users"))


@query()
def op_agg_approx(spark, sf):
    return at(spark, sf, "events").groupBy("region_id").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query(f"{REG} SELECT region_id, quantile_disc(value, 0.5) AS med FROM reg GROUP BY region_id")
def op_agg_percentile(spark, sf):
    return at(spark, sf, "events").groupBy("region_id").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY value)").alias("med"))


@query(f"{REG} SELECT event_type, arg_max(event_id, (value, event_id)) AS top_id, round(corr(c0, value), 6) AS r FROM reg GROUP BY event_type")
def op_agg_extremes(spark, sf):
    return at(spark, sf, "events").groupBy("event_type").agg(F.max_by("event_id", F.struct("value", "event_id")).alias("top_id"), F.round(F.corr("c0", "value"), 6).alias("r"))


@query(f"WITH {S.points('events')} SELECT CASE WHEN GROUPING(p1) = 1 THEN 0 WHEN GROUPING(p2) = 1 THEN 1 ELSE 2 END AS depth, p1, p2, count(*) AS n FROM (SELECT z >> 18 AS p1, z >> 16 AS p2 FROM pts) GROUP BY ROLLUP (p1, p2)")
def op_rollup_tree(spark, sf):
    """Counts of the tree's first levels by rollup."""
    p = rows(spark, sf, "events").select(F.shiftright("z", 18).alias("p1"), F.shiftright("z", 16).alias("p2"))
    return p.rollup("p1", "p2").agg(F.count("*").alias("n"), (2 - F.grouping("p1") - F.grouping("p2")).cast("int").alias("depth")).select("depth", "p1", "p2", "n")


@query(f"{REG} SELECT event_type, region_id, count(*) AS n FROM reg GROUP BY CUBE (event_type, region_id)")
def op_cube_archive(spark, sf):
    return at(spark, sf, "events").cube("event_type", "region_id").agg(F.count("*").alias("n"))


@query(f"{OWN} SELECT event_type, peer, count(*) AS n FROM reg JOIN own USING (region_id) GROUP BY GROUPING SETS ((event_type), (peer), ())")
def op_grouping_sets(spark, sf):
    own = F.broadcast(owners_df(spark, owners(spark, sf, "events")).select("region_id", "peer"))
    p = at(spark, sf, "events").join(own, "region_id").select("event_type", "peer")
    kind, peer = F.col("event_type"), F.col("peer")
    return p.groupingSets([[kind], [peer], []], kind, peer).agg(F.count("*").alias("n")).select("event_type", "peer", "n")


@query(f"{REG} SELECT region_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase, count(*) FILTER (WHERE event_type = 'view') AS \"view\" FROM reg WHERE event_type IN ('click', 'purchase', 'view') GROUP BY region_id")
def op_pivot_archive(spark, sf):
    kinds = ["click", "purchase", "view"]
    return at(spark, sf, "events").where(F.col("event_type").isin(kinds)).groupBy("region_id").pivot("event_type", kinds).agg(F.count("event_id")).fillna(0)


# ---- windows

@query(f"WITH {S.points('lines')},{S.tree('lines', 160)},{S.regions()} SELECT region_id, l_orderkey, l_linenumber, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey) AS rk FROM reg) WHERE rk = 1")
def op_win_rank(spark, sf):
    line = Window.partitionBy("region_id").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber", "l_partkey")
    return at(spark, sf, "lines").withColumn("rk", F.row_number().over(line)).where("rk = 1").select("region_id", "l_orderkey", "l_linenumber", "l_extendedprice")


_SOME = f"{REG}, smp AS (SELECT * FROM reg WHERE region_id IN (SELECT region_id FROM leaf WHERE {_MEET['a']}))"


@query(f"{_SOME} SELECT event_id, round(avg(value) OVER (PARTITION BY region_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 6) AS mean FROM smp")
def op_win_frame_rows(spark, sf):
    line = Window.partitionBy("region_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    return at(spark, sf, "events").join(F.broadcast(_regions(spark, sf, BOX)), "region_id").select("event_id", F.round(F.avg("value").over(line), 6).alias("mean"))


@query(f"{_SOME} SELECT event_id, round(avg(value) OVER (PARTITION BY region_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW), 6) AS mean FROM smp")
def op_win_frame_range(spark, sf):
    line = Window.partitionBy("region_id").orderBy(F.expr(US)).rangeBetween(-3_600_000_000, 0)
    return at(spark, sf, "events").join(F.broadcast(_regions(spark, sf, BOX)), "region_id").select("event_id", F.round(F.avg("value").over(line), 6).alias("mean"))


@query(f"WITH {_USERS} SELECT peer, coalesce(lag(peer) OVER w, (SELECT peer FROM peers ORDER BY peer_key DESC, peer DESC LIMIT 1)) AS pred, coalesce(lead(peer) OVER w, (SELECT peer FROM peers ORDER BY peer_key, peer LIMIT 1)) AS succ FROM peers WINDOW w AS (ORDER BY peer_key, peer)")
def op_win_lag_ring(spark, sf):
    """Neighbours on a ring with a peer for each user."""
    return neighbours_of(_users(spark, sf))


@query(f"WITH {S.points('events')}, t AS (SELECT z, ntile(16) OVER (ORDER BY z, event_id) AS tile FROM pts) SELECT CAST(tile AS INTEGER) AS tile, count(*) AS n, min(z) AS z_lo, max(z) AS z_hi FROM t GROUP BY tile")
def op_win_ntile(spark, sf):
    """Equal slices along the curve: row numbers from sorted runs of prefixes, so that no window holds all rows."""
    p = rows(spark, sf, "events").select("event_id", "z", F.shiftright("z", 12).alias("g"))
    upto = p.groupBy("g").agg(F.count("*").alias("k")).withColumn("start", F.sum("k").over(Window.orderBy("g")) - F.col("k"))
    total = p.agg(F.count("*").alias("t"))
    n = F.row_number().over(Window.partitionBy("g").orderBy("z", "event_id")) - 1 + F.col("start")
    t = p.join(F.broadcast(upto), "g").withColumn("i", n).withColumn("t", total.scalar())
    size, more = F.expr("t div 16"), F.expr("t % 16")
    tile = F.when(F.col("i") < more * (size + 1), F.call_function("div", F.col("i"), size + 1)).otherwise(more + F.call_function("div", F.col("i") - more * (size + 1), F.greatest(size, F.lit(1)))) + 1
    return t.withColumn("tile", tile.cast("int")).groupBy("tile").agg(F.count("*").alias("n"), F.min("z").alias("z_lo"), F.max("z").alias("z_hi"))


@query(f"{OWN},{S.boxes(32)},{S.hits()} SELECT query_id, min(region_id) AS first, max(region_id) AS last FROM (SELECT query_id, region_id, region_id - row_number() OVER (PARTITION BY query_id ORDER BY region_id) AS g FROM s) GROUP BY query_id, g")
def op_win_islands(spark, sf):
    from ..operators.regionquery import relevant_batch

    line = Window.partitionBy("query_id").orderBy("region_id")
    s = relevant_batch(boxes(spark, sf, 32), tree(spark, sf, "events")).withColumn("g", F.col("region_id") - F.row_number().over(line))
    return s.groupBy("query_id", "g").agg(F.min("region_id").alias("first"), F.max("region_id").alias("last")).drop("g")


@query(f"{REG} SELECT region_id, n FROM (SELECT region_id, count(*) AS n FROM reg GROUP BY region_id) ORDER BY n DESC, region_id LIMIT 10")
def op_topk_regions(spark, sf):
    return at(spark, sf, "events").groupBy("region_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "region_id").limit(10)


# ---- sets

for _op, _sql in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):
    query(f"{REG} SELECT region_id FROM leaf WHERE {_MEET['a']} {_sql} SELECT region_id FROM leaf WHERE {_MEET['b']}", f"op_set_{_op}")(
        lambda spark, sf, op=_op: {"union": lambda a, b: a.union(b).distinct(), "intersect": lambda a, b: a.intersect(b), "except": lambda a, b: a.subtract(b)}[op](*_areas(spark, trained(spark, sf, "events")))
    )


# ---- functions

@query(f"WITH {S.points('events')} SELECT event_id, z, c0, c1, CAST(bit_count(z) AS INTEGER) AS ones FROM pts")
def op_fn_bits(spark, sf):
    p = rows(spark, sf, "events")
    c0, c1 = unmorton(F.col("z"), 2, 10)
    return p.select("event_id", "z", c0.alias("c0"), c1.alias("c1"), F.bit_count("z").alias("ones"))


@query(f"WITH {S.points('events')} SELECT event_id, z, c1 FROM pts")
def op_fn_sql(spark, sf):
    """Temporary SQL functions, inlined by the optimizer."""
    register_sql(spark)
    rows(spark, sf, "events").select("event_id", "value", "c0", "c1").createOrReplaceTempView("zonering_cells")
    return spark.sql("SELECT event_id, morton2(c0, c1) AS z, cell_of(value, 0D, 1024D, 10) AS c1 FROM zonering_cells")


@query(f"WITH {_USERS} SELECT peer, peer_key, least(peer_key, 4294967296 - peer_key) AS dist FROM peers")
def op_fn_ring(spark, sf):
    """Places of a ring with a peer for each user, and how far they are from its start."""
    return _users(spark, sf).withColumn("dist", ring_distance(F.col("peer_key"), F.lit(0), 1 << 32))


@query(f"SELECT vec_id, round(degrees(2 * asin(least(1.0, sqrt(pow(sin(radians(45 - \"dec\") / 2), 2) + cos(radians(\"dec\")) * cos(radians(45)) * pow(sin(radians(180 - ra) / 2), 2))))), 6) AS dist FROM ({S.SOURCES['sky']})")
def op_fn_sky(spark, sf):
    return sky(spark, sf).select("vec_id", F.round(great_circle(F.col("ra"), F.col("dec"), F.lit(180.0), F.lit(45.0)), 6).alias("dist"))


@query(f"WITH {S.points('events')},{S.tree('events', 160)} SELECT region_id, (hi0 - lo0) * (hi1 - lo1) AS volume, lo0 <= 400 AND hi0 > 400 AS holds FROM leaf")
def op_fn_array_box(spark, sf):
    sides = F.zip_with("lo", "hi", lambda a, b: b - a)
    return tree(spark, sf, "events").leaves_df(spark).select("region_id", F.aggregate(sides, F.lit(1).cast("long"), lambda x, y: x * y).alias("volume"), ((F.get("lo", 0) <= 400) & (F.get("hi", 0) > 400)).alias("holds"))


@query(f"{REG} SELECT CAST(epoch_us(date_trunc('day', ts)) AS BIGINT) AS day_us, region_id, count(*) AS n FROM reg GROUP BY ALL")
def op_fn_time_bucket(spark, sf):
    p = at(spark, sf, "events")
    day = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', w.start)")
    return p.groupBy(F.window("ts", "1 day").alias("w"), "region_id").agg(F.count("*").alias("n")).select(day.alias("day_us"), "region_id", "n")


@query(f"{REG}, e AS (SELECT region_id, epoch_us(ts) AS u FROM reg), w AS (SELECT region_id, ((u // 21600000000) - k) * 21600000000 AS s, u FROM e, range(0, 4) g(k)) SELECT s AS start_us, region_id, count(*) AS n FROM w GROUP BY ALL")
def op_fn_sliding(spark, sf):
    """A day's count every six hours."""
    start = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', w.start)")
    return at(spark, sf, "events").groupBy(F.window("ts", "1 day", "6 hours").alias("w"), "region_id").agg(F.count("*").alias("n")).select(start.alias("start_us"), "region_id", "n")


@query("SELECT user_id, min(u) AS start_us, count(*) AS n FROM (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY u ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, epoch_us(ts) AS u, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, g")
def op_sessions(spark, sf):
    start = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', w.start)")
    return table(spark, sf, "events").groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", start.alias("start_us"), "n")


# ---- streams, table functions, stores

def _stream(spark, sf, times: int = 1) -> DataFrame:
    e, path = table(spark, sf, "events").select("event_id", "user_id", "event_type", "ts", "value"), shared_path(spark, "events")
    for i in range(times):
        e.write.parquet(f"{path}/copy={i}")
    return spark.readStream.schema(e.schema).parquet(f"{path}/copy=*")


def _drained(spark, df: DataFrame, name: str, mode: str) -> DataFrame:
    """The stream's result once all input is read, from a table in the shared folder."""
    out = shared_path(spark, name)

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", shared_path(spark, f"{name}-log")).trigger(availableNow=True).start().awaitTermination()
    done = spark.read.parquet(out)
    return done.where(F.col("batch") == done.agg(F.max("batch")).scalar()).drop("batch") if mode == "complete" else done.drop("batch")


@query(f"{REG} SELECT CAST(epoch_us(date_trunc('day', ts)) AS BIGINT) AS day_us, region_id, count(*) AS n FROM reg GROUP BY ALL")
def op_stream_window(spark, sf):
    """Daily counts by region from a stream with a watermark."""
    w = _drained(spark, window_counts(_stream(spark, sf), tree(spark, sf, "events"), "ts"), "windows", "complete")
    day = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', window_start)")
    return w.select(day.alias("day_us"), "region_id", "n")


@query(f"{REG}, e AS (SELECT region_id, epoch_us(ts) AS u FROM reg), w AS (SELECT region_id, ((u // 21600000000) - k) * 21600000000 AS s, u FROM e, range(0, 4) g(k)) SELECT s AS start_us, region_id, count(*) AS n FROM w GROUP BY ALL")
def op_stream_sliding(spark, sf):
    w = _drained(spark, window_counts(_stream(spark, sf), tree(spark, sf, "events"), "ts", slide="6 hours"), "sliding", "complete")
    return w.select(F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', window_start)").alias("start_us"), "region_id", "n")


@query("SELECT user_id, min(u) AS start_us, count(*) AS n FROM (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY u ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, epoch_us(ts) AS u, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, g")
def op_stream_sessions(spark, sf):
    from ..streaming.feed import session_counts

    w = _drained(spark, session_counts(_stream(spark, sf), tree(spark, sf, "events"), "ts", "user_id"), "sessions", "complete")
    return w.select("user_id", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', session_start)").alias("start_us"), "n")


@query(f"{REG} SELECT region_id, count(*) AS n FROM reg GROUP BY region_id")
def op_stream_dedup(spark, sf):
    """Every event comes twice; ids seen within the watermark are dropped."""
    from ..streaming.feed import deduplicated

    s = deduplicated(_stream(spark, sf, 2), "event_id", "ts", "40 days")
    once = _drained(spark, assign_stream(s, tree(spark, sf, "events")).select("event_id", "region_id"), "once", "append")
    return once.groupBy("region_id").agg(F.count("*").alias("n"))


@query(f"{REG} SELECT region_id, count(*) AS n FROM reg GROUP BY region_id")
def op_stream_hot(spark, sf):
    from ..streaming.feed import hot_regions

    return _drained(spark, hot_regions(_stream(spark, sf), tree(spark, sf, "events")), "hot", "complete")


@query(f"WITH {S.points('events')},{S.tree('events', 160)}, nd AS (SELECT depth, prefix, true AS is_leaf FROM leaf UNION ALL SELECT depth, prefix, false FROM inn), bx AS (SELECT *, {S.unzip('(prefix << CAST(2 * (10 - depth) AS BIGINT))', 0, 2, 10)} AS x, {S.unzip('(prefix << CAST(2 * (10 - depth) AS BIGINT))', 1, 2, 10)} AS y, 1 << (10 - depth) AS s FROM nd), ht AS (SELECT *, x < 496 AND x + s > 330 AND y < 40 AND y + s > 10 AS hit FROM bx) SELECT a.depth, a.prefix, a.is_leaf, a.hit FROM ht a LEFT JOIN ht b ON b.depth = a.depth - 1 AND b.prefix = a.prefix >> 2 WHERE a.depth = 0 OR b.hit")
def op_udtf_descend(spark, sf):
    """Nodes that a descent looks at, from a Python table function."""
    sqlapi.register_descend(spark, trained(spark, sf, "events").to_json(), EVENTS)
    return spark.sql("SELECT * FROM descend(330, 496, 10, 40)")


@query(f"{REG} SELECT count(*) AS n, count(DISTINCT region_id) AS n_regions FROM reg WHERE region_id IN (SELECT region_id FROM leaf WHERE {_MEET['a']})")
def op_partition_prune(spark, sf):
    """Only the partitions of an area's regions are read from a store."""
    return store(spark, sf, "events").join(F.broadcast(_regions(spark, sf, BOX)), "region_id").agg(F.count("*").alias("n"), F.countDistinct("region_id").alias("n_regions"))


@query(f"WITH {S.points('events')},{S.tree('events', 160)} SELECT region_id, z_lo, z_hi - 1 AS z_last FROM leaf")
def op_fn_interleave(spark, sf):
    """The curve on the driver: positions of each leaf's first and last cell."""
    leaves = trained(spark, sf, "events").leaves
    return spark.createDataFrame([(n.region_id, interleave(n.lo, EVENTS.bits), interleave(tuple(x - 1 for x in n.hi), EVENTS.bits)) for n in leaves], "region_id long, z_lo long, z_last long")
