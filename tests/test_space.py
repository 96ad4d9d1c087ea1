import math

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from zonering.functions import space as s
from zonering.sources import planes

TWO = s.Space((s.Dim("x", "x", 0, 8), s.Dim("y", "y", -4, 4)), 3)


def test_cells_and_borders(spark):
    rows = [(0.0, -4.0), (7.999, 3.999), (8.0, 4.0), (-1.0, 99.0), (None, 0.0), (float("nan"), 0.0), (float("inf"), 0.0), (4.0, None)]
    df = spark.createDataFrame(rows, "x double, y double")
    got = [(r.c0, r.c1) for r in s.with_cells(df, TWO).collect()]
    assert got == [(0, 0), (7, 7), (7, 7), (0, 7), (None, 4), (None, 4), (7, 4), (4, None)]
    assert {r.z for r in s.with_curve(s.with_cells(df, TWO), TWO).collect() if r.c0 is None or r.c1 is None} == {None}


def test_out_of_domain(spark):
    df = spark.createDataFrame([(0.0, 0.0), (8.0, 0.0), (None, 0.0)], "x double, y double")
    assert s.with_cells(df, TWO, "drop").count() == 2
    with pytest.raises(Exception, match="out of its domain"):
        s.with_cells(df, TWO, "error").collect()
    with pytest.raises(ValueError):
        s.with_cells(df, TWO, "wrap")


def test_periodic_and_time(spark):
    ring = s.Space((s.Dim("ra", "ra", 0, 360, periodic=True),), 2)
    got = [r.c0 for r in s.with_cells(spark.createDataFrame([(0.0,), (-1.0,), (359.9,), (360.0,), (725.0,)], "ra double"), ring).collect()]
    assert got == [0, 3, 3, 0, 0]
    time = s.Space((s.Dim("t", "t", "2024-01-01 00:00:00", days=4),), 2)
    df = spark.sql("SELECT explode(array(TIMESTAMP_NTZ'2024-01-01 00:00:00', TIMESTAMP_NTZ'2024-01-02 23:59:59.999999', TIMESTAMP_NTZ'2023-12-31 00:00:00', TIMESTAMP_NTZ'2024-02-01 00:00:00', NULL)) AS t")
    assert [r.c0 for r in s.with_cells(df, time).collect()] == [0, 1, 0, 3, None]


@given(st.integers(1, 3), st.data())
def test_interleave_orders_quadrants(d, data):
    cell = tuple(data.draw(st.integers(0, 31)) for _ in range(d))
    z = s.interleave(cell, 5)
    assert tuple(sum((z >> b * d + i & 1) << b for b in range(5)) for i in range(d)) == cell


def test_curve_columns_equal_the_driver(spark):
    df = spark.range(64).select((F.col("id") % 8).alias("c0"), F.floor(F.col("id") / 8).alias("c1"))
    rows = s.with_curve(df, TWO).collect()
    assert all(r.z == s.interleave((r.c0, r.c1), 3) for r in rows)
    assert sorted(r.z for r in s.with_curve(df, TWO, "rowmajor").collect()) == list(range(64))
    back = s.with_curve(df, TWO)
    x, y = s.unmorton(F.col("z"), 2, 3)
    assert back.where((x != F.col("c0")) | (y != F.col("c1"))).count() == 0


@pytest.mark.parametrize("bits", [1, 2, 4])
def test_hilbert_is_a_walk(bits):
    n = 1 << bits
    walk = sorted((s.hilbert(x, y, bits), x, y) for x in range(n) for y in range(n))
    assert [w[0] for w in walk] == list(range(n * n))
    assert all(abs(a[1] - b[1]) + abs(a[2] - b[2]) == 1 for a, b in zip(walk, walk[1:]))


def test_sky(spark):
    df = spark.createDataFrame([([1.0, 0.0, 0.0],), ([0.0, -1.0, 0.0],), ([0.0, 0.0, 2.0],), ([1.0, -1e-15, 0.0],)], "embedding array<float>")
    got = [(r.ra, r.dec) for r in s.with_sky(df).collect()]
    assert got[:3] == [(0.0, 0.0), (270.0, 0.0), (0.0, 90.0)] and 0 <= got[3][0] < 360
    pair = spark.createDataFrame([(359.0, 0.0, 1.0, 0.0), (0.0, 90.0, 123.0, 90.0), (10.0, -90.0, 10.0, 90.0)], "a double, b double, c double, d double")
    arcs = [r[0] for r in pair.select(s.great_circle(F.col("a"), F.col("b"), F.col("c"), F.col("d"))).collect()]
    assert arcs == pytest.approx([2.0, 0.0, 180.0], abs=1e-9)


def test_sql_functions(spark):
    s.register_sql(spark)
    r = spark.sql("SELECT morton2(5L, 3L) AS z, cell_of(4D, 0D, 8D, 3) AS c, great_circle(0D, 0D, 90D, 0D) AS a").first()
    assert (r.z, r.c, round(r.a, 9)) == (s.interleave((5, 3), 3), 4, 90.0)


def test_too_many_bits():
    with pytest.raises(ValueError):
        s.Space(TWO.dims, 32)


def test_planes_clamp_nothing(spark, sf):
    for name, (space, read, *_) in planes.PLANES.items():
        assert {r.reason for r in planes.quarantine(read(spark, sf), space).collect()} <= {"ok"}, name
    assert math.isclose(planes.SKY.dims[0].hi, 360)


def test_quarantine(spark):
    df = spark.createDataFrame([(None, 0.0), (float("nan"), 0.0), (9.0, 0.0), (1.0, 1.0)], "x double, y double")
    assert {r.reason: r.n for r in planes.quarantine(df, TWO).collect()} == {"null": 1, "nan": 1, "out_of_domain": 1, "ok": 1}
