import random

import pytest
from pyspark.sql import functions as F

from zonering.functions.space import Dim, Space
from zonering.operators.feeding import placed
from zonering.operators.xmatch import Catalog, best_window, candidates, region_candidates, xmatch, xmatch_many, xmatch_naive, xmatch_regions
from zonering.plans.histogram import build_midpoint


def catalog(spark, rows):
    return Catalog(spark.createDataFrame(rows, "id long, x double, y double"), "id", ("x", "y"))


def plane(spark, seed, n):
    rng = random.Random(seed)
    rows = [(i, round(rng.random() * 10, 1), round(rng.random() * 10, 1)) for i in range(n)]
    return catalog(spark, [*rows, (500, None, 1.0), (501, float("nan"), 1.0)])


def pairs(df):
    return sorted((r.left_id, r.right_id) for r in df.collect())


@pytest.mark.parametrize("radius", [0.0, 0.1, 0.5, 30.0])
def test_planar_equals_nested_loop(spark, radius):
    a, b = plane(spark, 1, 120), plane(spark, 2, 120)
    assert pairs(xmatch(a, b, radius)) == pairs(xmatch_naive(a, b, radius))
    back = xmatch(b, a, radius).select(F.col("right_id").alias("left_id"), F.col("left_id").alias("right_id"))
    assert pairs(back) == pairs(xmatch(a, b, radius))


def test_nested_loop_spreads_over_tasks_and_tests_places_once(spark, monkeypatch):
    from zonering.operators import xmatch as module

    monkeypatch.setattr(module, "BLOCK", 7)
    rng = random.Random(5)
    sides = [[(i, float(rng.randrange(-3, 4)), round(rng.uniform(-5, 5), 1)) for i in range(n)] for n in (90, 60)]
    sides = [[*s, *[(i + 1000 * k, x, y) for k in (1, 2) for i, x, y in s], s[0], (7777, -0.0, 0.0), (None, 0.0, 0.0)] for s in sides]
    a, b = (catalog(spark, s) for s in sides)
    key = lambda p: tuple((x is None, x) for x in p)
    for radius in (0.0, 0.7):
        want = [(i, j) for i, x, y in sides[0] for j, u, v in sides[1] if ((x - u) ** 2 + (y - v) ** 2) ** 0.5 <= radius]
        got = xmatch_naive(a, b, radius)
        assert sorted(((r.left_id, r.right_id) for r in got.collect()), key=key) == sorted(want, key=key) and want
    one = Catalog(a.df.coalesce(1), a.key, a.coordinates)  # a file in one piece
    assert "REPARTITION_BY_NUM" in xmatch_naive(one, b, 0.7)._jdf.queryExecution().executedPlan().toString()
    assert xmatch_naive(a, Catalog(b.df.limit(0), b.key, b.coordinates), 0.7).count() == xmatch_naive(Catalog(a.df.limit(0), a.key, a.coordinates), b, 0.7).count() == 0


def sky(spark, seed):
    rng = random.Random(seed)
    rows = [(i, rng.random() * 360, rng.choice([rng.uniform(-90, 90), rng.uniform(85, 90), -90.0])) for i in range(150)]
    return catalog(spark, [*rows, (200, 0.0, 0.0), (201, 359.999, 0.001), (202, 180.0, 90.0), (203, 0.0, 90.0)])


@pytest.mark.parametrize("radius", [0.01, 3.0, 40.0, 120.0])
def test_sky_equals_nested_loop(spark, radius):
    a, b = sky(spark, 1), sky(spark, 2)
    assert pairs(xmatch(a, b, radius, "sky")) == pairs(xmatch_naive(a, b, radius, "sky"))


def test_modes(spark):
    a, b = plane(spark, 1, 100), plane(spark, 2, 100)
    every = xmatch(a, b, 0.6)
    best = xmatch(a, b, 0.6, mode="best")
    assert pairs(best) == pairs(best_window(every))
    back = {(r.right_id, r.left_id) for r in xmatch(b, a, 0.6, mode="best").select(F.col("left_id").alias("right_id"), F.col("right_id").alias("left_id")).collect()}
    assert set(pairs(xmatch(a, b, 0.6, mode="mutual"))) == {(x, y) for x, y in pairs(best) if (y, x) in back}
    has = {x for x, _ in pairs(every)}
    assert {r.left_id for r in xmatch(a, b, 0.6, mode="semi").collect()} == has
    assert {r.left_id for r in xmatch(a, b, 0.6, mode="anti").collect()} == {r.id for r in a.df.collect()} - has
    assert xmatch(a, b, 0.6, mode="left").count() == every.count() + xmatch(a, b, 0.6, mode="anti").count()
    with pytest.raises(ValueError):
        xmatch(a, b, 0.6, mode="some")


def test_box_and_many(spark):
    a, b, c = (plane(spark, i, 60) for i in (1, 2, 3))
    box = xmatch(a, b, (0.5, 1.0), "box")
    want = sorted((x.id, y.id) for x in a.df.collect() for y in b.df.collect() if x.x is not None and y.x is not None and abs(x.x - y.x) <= 0.5 and abs(x.y - y.y) <= 1.0)
    assert pairs(box) == want
    many = xmatch_many([a, b, c], 0.8)
    ab, ac = pairs(xmatch(a, b, 0.8)), pairs(xmatch(a, c, 0.8))
    assert sorted((r.id_0, r.id_1, r.id_2) for r in many.collect()) == sorted((i, j, k) for i, j in ab for x, k in ac if x == i)


def test_copies_are_few_and_no_nested_loop(spark):
    a, b = plane(spark, 1, 100), plane(spark, 2, 100)
    left, copies, joined = candidates(a, b, (0.503, 0.503))
    assert left.count() == 100 and copies.count() <= 4 * 100
    plan = xmatch(a, b, 0.5)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan and "Python" not in plan
    assert xmatch(catalog(spark, []), b, 0.5).count() == 0


def test_by_regions(spark):
    space = Space((Dim("x", "x", 0, 10), Dim("y", "y", 0, 10)), 6)
    a, b = plane(spark, 1, 150), plane(spark, 2, 150)
    h = build_midpoint(a.df, space, 40)
    left = placed(a.df, space).select(F.col("id").alias("left_id"), F.col("x").alias("x1"), F.col("y").alias("y1"), "c0", "c1", "z").where("z IS NOT NULL")
    right = placed(b.df, space).select(F.col("id").alias("right_id"), F.col("x").alias("x2"), F.col("y").alias("y2"), "c0", "c1", "z").where("z IS NOT NULL")
    got = xmatch_regions(left, right, h, (4, 4), F.expr("sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)) <= 0.6"))
    assert pairs(got) == pairs(xmatch_naive(a, b, 0.6))


def regional(rows, space, side, name):
    return placed(rows, space).select(F.col("id").alias(f"{name}_id"), F.col("x").alias(f"x{side}"), F.col("y").alias(f"y{side}"), "c0", "c1", "z").where("z IS NOT NULL")


@pytest.mark.parametrize("reach", [None, [("x1", "x2", 0.6), ("y1", "y2", 0.6)]])
def test_by_regions_keeps_repeated_rows(spark, reach):
    space = Space((Dim("x", "x", 0, 10), Dim("y", "y", 0, 10)), 6)
    a, b = plane(spark, 1, 80), plane(spark, 2, 80)
    left, right = a.df.union(a.df.limit(20)), b.df.union(b.df).union(b.df.limit(5))
    h = build_midpoint(left, space, 40)
    near = F.expr("sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)) <= 0.6")
    got = xmatch_regions(regional(left, space, 1, "left"), regional(right, space, 2, "right"), h, (4, 4), near, reach)
    assert pairs(got) == pairs(xmatch_naive(Catalog(left, "id", ("x", "y")), Catalog(right, "id", ("x", "y")), 0.6))


def test_candidates_by_regions_stay_near_those_by_cells(spark):
    """One region that holds everything: without cells inside it, all pairs would be candidates."""
    rng = random.Random(3)
    a, b = (catalog(spark, [(i, rng.random() * 10, rng.random() * 10) for i in range(600)]) for _ in range(2))
    space = Space((Dim("x", "x", 0, 10), Dim("y", "y", 0, 10)), 6)
    h = build_midpoint(a.df, space, 4)
    mine = region_candidates(regional(a.df, space, 1, "left"), regional(b.df, space, 2, "right"), h, (2, 2), [("x1", "x2", 0.2), ("y1", "y2", 0.2)]).count()
    assert mine <= 2 * candidates(a, b, (0.2, 0.2))[2].count() < 600 * 600 / 50


def test_large_coordinates_with_small_tolerances(spark):
    """Microseconds since 1970, a few apart: rounding of the quotients must not lose pairs."""
    base = 1_700_000_000_000_000
    a = Catalog(spark.createDataFrame([(i, base + 7 * i) for i in range(400)], "id long, t long"), "id", ("t",))
    b = Catalog(spark.createDataFrame([(i, base + 7 * i + i % 5 - 2) for i in range(400)], "id long, t long"), "id", ("t",))
    assert pairs(xmatch(a, b, (2,), "box")) == [(i, i) for i in range(400)]


def test_copies_near_a_pole_are_few(spark):
    right = Catalog(spark.createDataFrame([(i, 36.0 * i, 89.9999) for i in range(10)], "id long, x double, y double"), "id", ("x", "y"))
    left = Catalog(spark.createDataFrame([(1, 10.0, 89.9999)], "id long, x double, y double"), "id", ("x", "y"))
    radius = 1 / 3600
    assert candidates(left, right, (radius, radius), "sky")[1].count() <= 10 * 9
    assert pairs(xmatch(left, right, radius, "sky")) == pairs(xmatch_naive(left, right, radius, "sky"))
