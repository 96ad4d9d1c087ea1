import random

import pytest
from pyspark.sql import functions as F

from zonering.functions.space import Dim, Space
from zonering.operators import adapt, baselines, measures, sqlapi, state
from zonering.operators import regionquery as q
from zonering.operators.feeding import feed, feed_cost, lookup, open_store, placed
from zonering.plans import ring
from zonering.plans.histogram import build_median, build_midpoint, build_range, group_drift, leaves_by
from zonering.sources.shared import shared_path

SPACE = Space((Dim("x", "x", 0, 16), Dim("y", "y", 0, 16)), 4)


@pytest.fixture(scope="module")
def pts(spark):
    rng = random.Random(4)
    rows = [(i, min(15.99, rng.expovariate(0.4)), rng.random() * 16) for i in range(500)]
    return spark.createDataFrame([*rows, (900, None, 1.0), (901, float("nan"), 1.0), (902, -5.0, 3.0), (903, 16.0, 16.0)], "id long, x double, y double").repartition(3).persist()


@pytest.fixture(scope="module")
def trees(pts):
    return {"midpoint": build_midpoint(pts, SPACE, 40), "median": build_median(pts, SPACE, 40), "range": build_range(pts, SPACE, 8), "one": build_midpoint(pts, SPACE, 1)}


@pytest.mark.parametrize("kind", ["midpoint", "median", "range", "one"])
def test_lookup_equals_the_walk(pts, trees, kind):
    h = trees[kind]
    rows = lookup(placed(pts, SPACE), h).collect()
    assert len(rows) == 504
    assert all(r.region_id == (None if r.c0 is None else h.find((r.c0, r.c1))) for r in rows)
    if h.aligned:
        assert sorted((r.id, r.region_id) for r in lookup(placed(pts, SPACE), h, "case").collect() if r.region_id is not None) == sorted((r.id, r.region_id) for r in rows if r.region_id is not None)
    else:
        with pytest.raises(ValueError):
            lookup(pts, h, "case")


def test_every_region_has_its_nearest_peer(spark, trees):
    h = trees["midpoint"]
    for n in (1, 4, 16, 64):
        r = ring.make_ring(n)
        own = ring.assign(h, r)
        for region, key, peer, dist in own:
            gaps = {p: min(abs(k - key), r.m - abs(k - key)) for p, k in r.peers}
            assert dist == gaps[peer] == min(gaps.values())
        regions = spark.createDataFrame(ring.region_keys(h), "region_id long, region_key long")
        assert sorted(tuple(x) for x in ring.assign_asof(regions, r.df(spark)).collect()) == own
    tie = ring.Ring((("a", 0), ("b", 100)), 200)
    assert [ring.assign(h, tie)[len(h.leaves) // 4][2]] == ["a"]


def test_joining_and_leaving(spark, trees):
    h, r = trees["midpoint"], ring.make_ring(8)
    more = ring.join_peer(r, "new")
    assert {x.new_peer for x in ring.moves(h, r, more, spark).collect()} <= {"new"}
    assert {x.old_peer for x in ring.moves(h, r, ring.leave_peer(r, "peer-2"), spark).collect()} <= {"peer-2"}
    assert ring.leave_peer(more, "new") == r
    assert measures.moved(h, r, more, spark).first().regions == ring.moves(h, r, more, spark).count()
    names = [n for n, _ in r.peers]
    assert ring.leaf_set(r, names[0], 1) == [names[-1], names[1]]
    assert [p for _, p in ring.make_ring(4, "even").peers] == [0, 1 << 30, 2 << 30, 3 << 30]


AREAS = [q.Area((1.0, 2.0), (5.5, 9.0)), q.Area((0.0, 0.0), (16.0, 16.0)), q.Area((3.0, 3.0), (3.0, 9.0)), q.Area((-9.0, -9.0), (1.0, 1.0)), q.Area((15.5, 15.5), (99.0, 99.0)), q.Area((2.2, 2.2), (2.3, 2.3)), q.Area(shape="planar", centre=(2.0, 8.0), radius=3.0), q.Area(shape="planar", centre=(0.0, 0.0), radius=0.0)]


@pytest.mark.parametrize("kind", ["midpoint", "median", "range", "one"])
@pytest.mark.parametrize("area", AREAS)
def test_region_answers_equal_a_scan(pts, trees, kind, area):
    h = trees[kind]
    fed = lookup(placed(pts, SPACE), h)
    want = sorted(r.id for r in baselines.central(pts, area, SPACE).collect())
    assert sorted(r.id for r in q.region_query(fed, h, area).collect()) == want
    assert sorted(r.id for r in q.region_query(fed, h, area, exact_only_on_border=True).collect()) == want
    r = measures.recall(q.region_query(fed, h, area, columns=["id"]), baselines.central(pts, area, SPACE).select("id")).first()
    assert (r.missing, r.extra) == (0, 0)


def test_relevant_regions(spark, trees):
    rng = random.Random(1)
    boxes = [(i, *zip(*[sorted(rng.sample(range(17), 2)) for _ in range(2)])) for i in range(60)]
    df = spark.createDataFrame([(i, list(lo), list(hi)) for i, lo, hi in boxes], "query_id long, lo array<long>, hi array<long>")
    for h in trees.values():
        got = {}
        for r in q.relevant_batch(df, h).collect():
            got.setdefault(r.query_id, []).append(r.region_id)
        for i, lo, hi in boxes:
            want = [n.region_id for n in h.leaves if all(a < y and x < b for a, b, x, y in zip(n.lo, n.hi, lo, hi))]
            assert sorted(got.get(i, [])) == want == q.relevant(h, [(lo, hi)])
    visits = q.descend(trees["midpoint"], [((0, 0), (1, 1))])
    assert sum(leaf and hit for *_, leaf, hit, _ in visits) == 1 and len(visits) <= 1 + 4 * 5
    assert q.runs([4, 1, 2, 9, 5]) == [(1, 2), (4, 5), (9, 9)]


def test_coordination(spark, trees):
    h, r = trees["midpoint"], ring.make_ring(5)
    own, s = ring.assign(h, r), [3, 4, 5, 20]
    peer = {o[0]: o[2] for o in own}
    assert q.coordinator(s, own, "first") == peer[3] and q.coordinator(s, own, "hash", "x") in {peer[i] for i in s}
    assert q.coordinator([], own) is None
    sent, done, saved = q.dispatch(s, own)
    assert sent == 4 and done == len({peer[i] for i in s}) and saved == sent - done and q.dispatch(s, own, False) == (4, 4, 0)
    trace = q.route_trace(spark, s, own, "peer-1").collect()
    assert len(trace) == 1 + 4 + (done - 1) + 1 and q.route_trace(spark, [], own, "peer-1").count() == 0
    with pytest.raises(ValueError):
        q.coordinator(s, own, "any")
    assert q.hops(1) == 0 and q.hops(256) == 2 and q.hops(16, "ring") == 2


def test_store_reads_only_its_regions(spark, pts, trees):
    h, path = trees["midpoint"], shared_path(spark, "store")
    feed(placed(pts, SPACE), h, path, ring.assign(h, ring.make_ring(4)))
    store = open_store(spark, path)
    assert store.count() == 504 and store.where("region_id IS NULL").count() == 2
    df = q.region_query(store, h, AREAS[0])
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "region_id" in plan.split("PartitionFilters: [")[1].split("]")[0]
    assert sorted(r.id for r in df.collect()) == sorted(r.id for r in baselines.central(pts, AREAS[0], SPACE).collect())


def test_nearest(pts, trees):
    for h in trees.values():
        fed = lookup(placed(pts, SPACE), h)
        got = [r.id for r in q.nearest(fed, h, (3.0, 3.0), 7, "id").collect()]
        want = sorted((((r.x - 3) ** 2 + (r.y - 3) ** 2) ** 0.5, r.id) for r in pts.collect() if r.x is not None and r.x == r.x)
        assert got == [i for _, i in want[:7]]
        assert q.nearest(fed, h, (3.0, 3.0), 10_000, "id").count() == 502


def test_nearest_beyond_the_domain(spark, pts, trees):
    far = spark.createDataFrame([(9001, 1e6, 3.0), (9002, None, 3.0), (9003, 2e6, 3.0)], "id long, x double, y double")
    for h in trees.values():
        fed = lookup(placed(far, SPACE), h)
        assert [r.id for r in q.nearest(fed, h, (3.0, 3.0), 3, "id").collect()] == [9001, 9003]


def test_areas_that_wrap():
    sky = Space((Dim("ra", "ra", 0, 360, periodic=True), Dim("dec", "dec", -90, 90)), 4)
    assert len(q.Area((350.0, 0.0), (370.0, 10.0)).boxes(sky)) == 2
    assert len(q.Area((-5.0, 0.0), (5.0, 10.0)).boxes(sky)) == 2
    assert q.Area((0.0, 0.0), (400.0, 10.0)).boxes(sky)[0][0][0] == 0
    assert q.Area(shape="sky", centre=(10.0, 85.0), radius=10.0).boxes(sky)[0][1][0] == 16


def test_measures(spark, pts, trees):
    h = trees["midpoint"]
    fed = lookup(placed(pts, SPACE), h).where("region_id IS NOT NULL")
    counts = measures.region_counts(fed, h)
    b = measures.balance(counts, "m").first()
    n = sorted(r.n for r in counts.collect())
    mean = sum(n) / len(n)
    assert (b.leaves, b.min_n, b.max_n) == (len(n), n[0], n[-1]) and b.cv == pytest.approx((sum((x - mean) ** 2 for x in n) / len(n)) ** 0.5 / mean, abs=1e-5)
    assert b.gini == pytest.approx(sum(abs(x - y) for x in n for y in n) / (2 * len(n) ** 2 * mean), abs=1e-5)
    own = ring.assign(h, ring.make_ring(4))
    assert sum(r.n_rows for r in measures.peer_balance(counts, own, ring.make_ring(4)).collect()) == 502
    assert measures.shape(h, spark).agg(F.sum("volume")).first()[0] == pytest.approx(1.0)
    assert {r["mode"]: r.messages for r in feed_cost(fed.withColumn("g", F.lit("a")), "g").collect()} == {"single": 502, "bulk": sum(x > 0 for x in n)}
    assert measures.chi_square(measures.sample_error(fed, fed, h)).first().chi2 == 0
    cost, made = measures.build_cost(spark, {"one": lambda: h}, pts)
    assert made == {"one": h} and cost.first().leaves == len(h.leaves) and cost.first().rows == pts.count()
    t = measures.measured_throughput(spark, {"scan": [lambda: pts.count()] * 3}, 1, 2).first()
    assert t.queries == 3 and t.qps > 0


def test_descent_profile_is_the_descent(spark, trees):
    h = trees["midpoint"]
    boxes = [(i, *(list(x) for x in a.boxes(SPACE)[0])) for i, a in enumerate(AREAS) if len(a.boxes(SPACE)) == 1]
    got = {r.query_id: (r.nodes, r.regions) for r in q.descent_profile(spark.createDataFrame(boxes, "query_id long, lo array<long>, hi array<long>"), h).collect()}
    for i, lo, hi in boxes:
        seen = q.descend(h, [(lo, hi)])
        assert got[i] == (len(seen), sum(leaf and hit for *_, leaf, hit, _ in seen))
    with pytest.raises(ValueError):
        q.descent_profile(spark.createDataFrame(boxes, "query_id long, lo array<long>, hi array<long>"), trees["median"])


def test_groups_get_trees_of_their_own(spark, pts):
    both = pts.where("id % 2 = 0").withColumn("g", F.lit(1).cast("long")).union(pts.where("id % 2 = 1 OR id < 100").withColumn("g", F.lit(2).cast("long")))
    got = leaves_by(both, SPACE, "g", 16)
    for g in (1, 2):
        h = build_midpoint(both.where(F.col("g") == g), SPACE, 16)
        assert sorted((r.depth, r.prefix, r.n) for r in got.where(F.col("g") == g).collect()) == sorted((n.depth, n.prefix, n.count) for n in h.leaves)
    a, b = ({(r.depth, r.prefix) for r in got.where(F.col("g") == g).collect()} for g in (1, 2))
    assert [tuple(r) for r in group_drift(got, "g").collect()] == [(2, len(a & b), len(a - b), len(b - a))]


def test_hash_placement_balances_without_locality(pts, trees):
    h = trees["midpoint"]
    hashed = baselines.hash_placement(placed(pts, SPACE), 40, ["id"])
    assert hashed.select("region_id").distinct().count() == 40
    assert baselines.descent_messages(h, AREAS[0]) > len(q.relevant(h, AREAS[0].boxes(SPACE)))


def test_load_moves_to_idle_peers(trees):
    h, r = trees["midpoint"], ring.make_ring(6)
    own = ring.assign(h, r)
    load = [(n.region_id, 100 if n.region_id < 5 else 1) for n in h.leaves]
    before = adapt.peer_load(own, load, r)
    for after in (adapt.trade(own, load, r), adapt.replicate(own, load, r, 5, 2)):
        now = adapt.peer_load(after, load, r)
        assert max(now.values()) <= max(before.values()) and sum(now.values()) == pytest.approx(sum(before.values()))
    assert sorted(o[0] for o in adapt.trade(own, load, r)) == [o[0] for o in own]


def test_state(spark, trees):
    h, r = trees["midpoint"], ring.make_ring(4)
    assert sum(x.n_regions for x in state.peer_states(h, r, spark).collect()) == len(h.leaves)
    one = state.peer_state(h, r, "peer-1", 1)
    assert one["regions"] == [o[0] for o in ring.assign(h, r) if o[2] == "peer-1"] and len(one["leaf_set"]) == 2
    assert {x.histogram for x in state.compare_query(AREAS[0], trees, spark).collect()} == set(trees)


def test_sql(spark):
    text = sqlapi.xmatch_sql("SELECT * FROM xmatch(a AS l, b AS r, x, y, 1, 2.5) WHERE l.x > 0")
    assert "XMATCH" not in text.upper().replace("XM_", "") and "JOIN" in text
    with pytest.raises(ValueError):
        sqlapi.xmatch_sql("SELECT * FROM XMATCH(a AS l, b AS r, x, y, 0, 2.5)")
    v = {"a": spark.createDataFrame([(1, 0.5)], "x int, y double")}
    assert sqlapi.run_sql(spark, "SELECT x FROM a WHERE y < :m", v, m=1.0).count() == 1


def test_neighbours_of_a_frame(spark):
    """Parts without a peer, equal keys, one peer alone."""
    from zonering.plans.ring import neighbours_of

    for keys in ([5], [7, 7], [0, 3, 3, 3, 40, 41, 999, 1023]):
        ring = sorted((k, f"p{i}") for i, k in enumerate(keys))
        names = [n for _, n in ring]
        got = neighbours_of(spark.createDataFrame([(n, k) for k, n in ring], "peer string, peer_key long"), 1024)
        assert sorted(map(tuple, got.collect())) == sorted((n, names[i - 1], names[(i + 1) % len(names)]) for i, n in enumerate(names))
