import random

import pytest

from zonering.functions.space import Dim, Space
from zonering.plans import histogram as h

SPACE = Space((Dim("x", "x", 0, 16), Dim("y", "y", 0, 16)), 4)


def points(seed, n=60):
    rng = random.Random(seed)
    kind = seed % 3
    if kind == 0:
        return [(rng.random() * 16, rng.random() * 16) for _ in range(n)]
    if kind == 1:
        return [(min(15.9, rng.expovariate(1)), min(15.9, rng.expovariate(0.5))) for _ in range(n)]
    return [(rng.choice([1.0, 1.0, 9.0]), rng.choice([2.0, 3.0])) for _ in range(n)]


def frame(spark, pts):
    return spark.createDataFrame(pts, "x double, y double")


def boxes(tree):
    return [(n.lo, n.hi, n.count) for n in tree.leaves]


def inserted(pts, threshold, bits=4):
    """Literal insertion, point by point: a leaf that holds more than the threshold is split."""
    root = {"lo": (0, 0), "side": 1 << bits, "points": [], "kids": None}

    def split(n):
        half = n["side"] // 2
        n["kids"] = [{"lo": (n["lo"][0] + half * (j & 1), n["lo"][1] + half * (j >> 1)), "side": half, "points": [], "kids": None} for j in range(4)]
        for p in n["points"]:
            add(n, p)
        n["points"] = []

    def add(n, p):
        while n["kids"]:
            half = n["side"] // 2
            n = n["kids"][(p[0] >= n["lo"][0] + half) + 2 * (p[1] >= n["lo"][1] + half)]
        n["points"].append(p)
        if len(n["points"]) > threshold and n["side"] > 1:
            split(n)

    for x, y in pts:
        add(root, (int(x), int(y)))
    out = []

    def walk(n):
        if n["kids"]:
            for k in n["kids"]:
                walk(k)
        else:
            out.append((n["lo"], tuple(a + n["side"] for a in n["lo"]), len(n["points"])))

    walk(root)
    return out


def merged(pts, k, bits=4):
    """Greedy merging from the finest level: the lightest group of sibling leaves goes until k inner nodes are left."""
    cells = [(int(x), int(y)) for x, y in pts]
    count = lambda d, x, y: sum(1 for a, b in cells if a >> bits - d == x and b >> bits - d == y)
    inner = {(d, x, y): count(d, x, y) for d in range(bits) for x in range(1 << d) for y in range(1 << d)}
    inner = {n: c for n, c in inner.items() if c >= 2}
    z = lambda n: sum((n[1] >> b & 1) << 2 * b | (n[2] >> b & 1) << 2 * b + 1 for b in range(n[0])) << 2 * (bits - n[0])
    while len(inner) > k:
        ready = [n for n in inner if not any((n[0] + 1, 2 * n[1] + i, 2 * n[2] + j) in inner for i in (0, 1) for j in (0, 1))]
        del inner[min(ready, key=lambda n: (inner[n], -n[0], -z(n)))]
    return {(d, x, y) for d, x, y in inner}


@pytest.mark.parametrize("seed", range(6))
def test_threshold_equals_insertion_and_levels(spark, seed):
    pts = points(seed)
    for t in (1, 3, 10):
        want = inserted(pts, t)
        assert boxes(h.build_midpoint(frame(spark, pts), SPACE, threshold=t)) == want
        random.Random(0).shuffle(pts)
        assert inserted(pts, t) == want
    assert boxes(h.build_topdown(frame(spark, pts), SPACE, 3)) == inserted(pts, 3)


@pytest.mark.parametrize("seed", range(6))
def test_budget_equals_greedy_merging(spark, seed):
    pts = points(seed)
    for target in (4, 13, 31):
        tree = h.build_midpoint(frame(spark, pts), SPACE, target)
        got = {(n.depth, n.lo[0] >> 4 - n.depth, n.lo[1] >> 4 - n.depth) for n in tree.walk() if n.children}
        assert got == merged(pts, (target - 1) // 3)
        assert len(tree.leaves) == 1 + 3 * len(got)


@pytest.mark.parametrize("kind", ["midpoint", "median", "uniform", "range"])
def test_leaves_tile_the_space(spark, kind):
    pts = points(1, 200)
    df = frame(spark, pts)
    tree = {"midpoint": lambda: h.build_midpoint(df, SPACE, 40), "median": lambda: h.build_median(df, SPACE, 40), "uniform": lambda: h.build_uniform(df, SPACE, 2), "range": lambda: h.build_range(df, SPACE, 10)}[kind]()
    seen = {}
    for n in tree.leaves:
        for x in range(n.lo[0], n.hi[0]):
            for y in range(n.lo[1], n.hi[1]):
                assert (x, y) not in seen
                seen[x, y] = n.region_id
    assert len(seen) == 256 and sum(n.count for n in tree.leaves) == 200
    assert all(tree.find(c) == r for c, r in seen.items())
    for n in tree.leaves:
        assert n.count == sum(1 for x, y in pts if seen[int(x), int(y)] == n.region_id)
    if tree.aligned:
        ranges = [tree.z_range(n) for n in tree.leaves]
        assert ranges[0][0] == 0 and ranges[-1][1] == 256 and all(a[1] == b[0] for a, b in zip(ranges, ranges[1:]))


def test_median_splits_behind_the_median(spark):
    tree = h.build_median(frame(spark, [(0.0, 0.0)] * 5 + [(3.0, 1.0)] * 6 + [(9.0, 9.0)] * 2), SPACE, 4)
    assert tree.root.children[0].hi == (4, 2)
    same = h.build_median(frame(spark, [(15.5, 15.5)] * 9), SPACE, 4)
    assert same.root.children[0].hi == (8, 8)
    by_limit = h.build_median(frame(spark, points(0, 100)), SPACE, threshold=20)
    assert all(n.count <= 20 for n in by_limit.leaves)


def test_edges(spark):
    none = frame(spark, []).limit(0)
    assert len(h.build_midpoint(none, SPACE, 40).leaves) == 1
    assert len(h.build_median(none, SPACE, 40).leaves) == 1
    assert len(h.build_midpoint(frame(spark, [(1.0, 1.0)]), SPACE, 40).leaves) == 1
    same = h.build_midpoint(frame(spark, [(1.0, 1.0)] * 50), SPACE, threshold=3)
    r = h.degeneracy(same, spark).first()
    assert (r.leaves, r.empty, r.overfull, r.at_finest, r.max_depth) == (13, 12, 1, 4, 4)
    bad = frame(spark, [(None, 1.0), (float("nan"), 1.0), (2.0, 2.0)])
    assert sum(n.count for n in h.build_midpoint(bad, SPACE, 40).leaves) == 1
    assert len(h.build_midpoint(frame(spark, points(0)), SPACE, 3).leaves) == 1
    with pytest.raises(ValueError):
        h.build_midpoint(none, SPACE)


def test_dimensions(spark):
    for d in (1, 3):
        space = Space(tuple(Dim(f"x{i}", f"x{i}", 0, 1) for i in range(d)), 5)
        rng = random.Random(d)
        df = spark.createDataFrame([tuple(rng.random() ** 2 for _ in range(d)) for _ in range(200)], ", ".join(f"x{i} double" for i in range(d)))
        tree = h.build_midpoint(df, space, 30)
        k = (30 - 1) // ((1 << d) - 1)
        assert len(tree.leaves) == 1 + k * ((1 << d) - 1) and sum(n.count for n in tree.leaves) == 200
        assert len(h.build_median(df, space, 30).leaves) == len(tree.leaves)


def test_weights_json_and_curves(spark):
    pts = points(0, 100)
    df = frame(spark, pts).selectExpr("*", "if(x < 4, 50, 1) AS w")
    heavy = h.build_midpoint(df, SPACE, 13, weight="w")
    assert min(n.lo[0] for n in heavy.leaves if n.depth == max(m.depth for m in heavy.leaves)) < 4
    assert boxes(h.Histogram.from_json(SPACE, heavy.to_json())) == boxes(heavy)
    for curve in ("hilbert", "rowmajor", "random-1"):
        other = h.build_midpoint(df, SPACE, 40, curve=curve)
        assert sorted(n.region_id for n in other.leaves) == list(range(len(other.leaves)))
    hil = h.build_midpoint(df, SPACE, 64, curve="hilbert").leaves
    touch = lambda a, b: all(x <= q and p <= y for x, y, p, q in zip(a.lo, a.hi, b.lo, b.hi))
    assert all(touch(a, b) for a, b in zip(hil, hil[1:]))


def test_training_sets(spark, sf):
    df = spark.range(20_000).selectExpr("id", "cast(id % 3 as string) AS a")
    n = h.training_set(df, 0.1, key=["id"]).count()
    assert 1800 < n < 2200 and n == h.training_set(df.repartition(7), 0.1, key=["id"]).count()
    assert h.training_set(df, 1.0).count() == 20_000 and h.budget(16) == 160
    assert h.stratified_set(df, "a", {"0": 1.0}).count() == 6667


def test_reference_values(spark):
    """Leaf tables at sf0.01, by scratch code of the survey."""
    from zonering.sources.planes import EVENTS, TIES, table

    sf = "/root/testdata/sf0.01"
    e = table(spark, sf, "events")
    got = []
    for kw in ({"target": 40}, {"target": 160}, {"target": 640}, {"threshold": 100}, {"threshold": 250}):
        leaves = h.build_midpoint(e, EVENTS, **kw).leaves
        got.append((len(leaves), sum(n.count == 0 for n in leaves), max(n.count for n in leaves)))
    assert got == [(40, 2, 1152), (160, 4, 148), (640, 6, 38), (235, 4, 100), (91, 2, 223)]
    ties = h.build_midpoint(table(spark, sf, "lineitem"), TIES, threshold=100).leaves
    assert (len(ties), sum(n.count == 0 for n in ties), max(n.count for n in ties)) == (1915, 1816, 800)
    median = h.build_median(e, EVENTS, 160).leaves
    assert (len(median), sum(n.count == 0 for n in median), max(n.count for n in median), max(n.depth for n in median)) == (160, 0, 156, 4)
