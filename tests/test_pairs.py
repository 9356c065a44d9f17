"""Searches without an index, and every method against all pairs."""

import math
import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from pairloom.functions.cubes import Domain, cell, neighbours, pair_cube_exp, side_for
from pairloom.functions.metric import Metric
from pairloom.operators import baselines as B
from pairloom.operators import pairs as P
from pairloom.plans.methods import METHODS, CpPlan, closest_pair, cross_tag, greedy_matching, single_link
from pairloom.plans.scratch import cut


def rows(df):
    return [tuple(r) for r in df.collect()]


def frame(spark, pts):
    d = len(pts[0]) if pts else 2
    schema = "id long, " + ", ".join(f"x{j} double" for j in range(d))
    return cut(spark.createDataFrame([(i, *map(float, p)) for i, p in enumerate(pts)], schema))


def brute(pts, k, metric="euclidean"):
    def cmp(a, b):
        g = [abs(x - y) for x, y in zip(a, b)]
        return {"euclidean": sum(v * v for v in g), "manhattan": sum(g), "chebyshev": max(g), "minkowski": sum(v**3 for v in g)}[metric]

    top = sorted((cmp(pts[i], pts[j]), i, j) for i in range(len(pts)) for j in range(i + 1, len(pts)))[:k]
    back = {"euclidean": math.sqrt, "minkowski": lambda c: c ** (1 / 3)}.get(metric, float)
    return [(r + 1, a, b, round(back(c), 6)) for r, (c, a, b) in enumerate(top)]


def grid(n, d, width, seed):
    rng = random.Random(seed)
    return [tuple(rng.randrange(width) for _ in range(d)) for _ in range(n)]


def test_closure_example(spark):
    x = (0.07**2 - 0.08**2 + 0.04**2) / 0.08
    y = math.sqrt(0.07**2 - x * x)
    pts = cut(spark.createDataFrame([(1, 0.0, 0.0), (2, 0.04, 0.0), (3, x, y), (4, x, y + 0.09)], "id long, x0 double, x1 double"))
    np = P.nearest_pairs(P.all_nearest(pts))
    assert sorted((r.lo, r.hi) for r in np.collect()) == [(1, 2), (1, 3), (3, 4)]
    for search in (P.closure_search, P.closure_loop):
        assert [(r[1], r[2]) for r in rows(P.ranked(search(np, pts, 3), 3))] == [(1, 2), (1, 3), (2, 3)]


@pytest.mark.parametrize("method", [m for m in METHODS if m != "buffer"])
def test_methods_on_ties(spark, method):
    """Many equal distances and coincident points: the total order decides."""
    pts = grid(60, 2, 12, 7)
    for k in (1, 9, 50):
        assert rows(CpPlan(frame(spark, pts), k, method=method, tau=8).build()) == brute(pts, k), (method, k)


@pytest.mark.parametrize("pts", [[], [(1, 1)], [(1, 1), (4, 5)], [(3, 3)] * 6, [(i * i, 0) for i in range(12)], [(0, 0), (0, 0), (5, 5)]])
def test_small_and_degenerate_sets(spark, pts):
    df = frame(spark, pts)
    for method in ("closure", "closure_loop", "radius", "layers", "dense_tree", "halving", "boxes", "lists", "rtree", "ball"):
        assert rows(CpPlan(df, 4, method=method, tau=2).build()) == brute(pts, 4), method
    assert rows(CpPlan(df, 1_000, method="closure").build()) == brute(pts, 1_000)


@pytest.mark.parametrize("kind,metric", [("manhattan", Metric.manhattan()), ("chebyshev", Metric.chebyshev()), ("minkowski", Metric.minkowski(3))])
def test_metrics(spark, kind, metric):
    pts = grid(70, 3, 200, 3)
    for method in ("radius", "closure", "layers", "halving"):
        assert rows(CpPlan(frame(spark, pts), 12, metric, method, tau=5).build()) == brute(pts, 12, kind), method


def test_weighted_metric_scales_axes(spark):
    pts = grid(80, 2, 100, 5)
    metric = Metric.weighted([1, 40])
    got = rows(CpPlan(frame(spark, pts), 10, metric).build())
    far = sorted(((a[0] - b[0]) ** 2 + 40 * (a[1] - b[1]) ** 2, i, j) for i, a in enumerate(pts) for j, b in enumerate(pts) if i < j)[:10]
    assert [(r[1], r[2]) for r in got] == [(i, j) for _, i, j in far]


def test_one_and_six_axes(spark):
    for d, width in ((1, 900), (6, 40)):
        pts = grid(60, d, width, d)
        for method in ("radius", "closure", "dense_tree", "layers"):
            assert rows(CpPlan(frame(spark, pts), 15, method=method, tau=5).build()) == brute(pts, 15), (d, method)


def test_points_on_cell_borders(spark):
    """A ball from border to border meets three cells of an axis."""
    pts = [(6745, 1063), (6784, 1051), (6656, 1024), (6912, 1280)]
    met = P.grid_pairs(frame(spark, pts), 128.0)
    assert sorted((r.lo, r.hi) for r in met.collect()) == [(0, 1), (0, 2)] + ([(1, 2)] if math.dist(pts[1], pts[2]) <= 128 else [])
    lines = [(i * 64,) for i in range(9)]
    assert P.grid_pairs(frame(spark, lines), 128.0).count() == 8 + 7


def test_nearest(spark):
    pts = grid(80, 2, 30, 11)
    got = {r.id: (r.cmp, r.nn_id) for r in P.all_nearest(frame(spark, pts)).collect()}
    want = {i: min(((a[0] - b[0]) ** 2 + (a[1] - b[1]) ** 2, j) for j, b in enumerate(pts) if j != i) for i, a in enumerate(pts)}
    assert got == want
    mutual = {(r.lo, r.hi) for r in P.mutual_pairs(cut(P.all_nearest(frame(spark, pts)))).collect()}
    assert mutual == {(i, j) for i, (_, j) in want.items() if want[j][1] == i and i < j}
    k3 = {}
    for r in P.knn(frame(spark, pts), frame(spark, pts), 3).collect():
        k3.setdefault(r.id, []).append((r.rank, r.cmp, r.nn_id))
    for i, a in enumerate(pts):
        best = sorted(((a[0] - b[0]) ** 2 + (a[1] - b[1]) ** 2, j) for j, b in enumerate(pts) if j != i)[:3]
        assert [x[1:] for x in sorted(k3[i])] == best


def test_buffer(spark):
    pts = grid(120, 2, 500, 2)
    buf = B.PairBuffer(frame(spark, pts))
    assert math.isqrt(120) <= buf.held <= 2 * math.isqrt(120)
    assert rows(buf.query(8)) == brute(pts, 8)
    with pytest.raises(B.Unsupported):
        buf.query(10_000)
    half = frame(spark, pts).where("id % 2 = 0")
    buf.delete(frame(spark, pts).where("id % 2 = 1").select("id"))
    assert rows(buf.query(5)) == rows(B.cp_brute(half, 5))
    buf.insert(frame(spark, pts).where("id % 2 = 1"))
    assert rows(buf.query(8)) == brute(pts, 8)


def test_groups_tags_and_matching(spark):
    pts = grid(70, 2, 60, 4)
    df = cut(frame(spark, pts).withColumn("tag", (F.col("id") % 3).cast("string")))
    by = {}
    for g, rank, lo, hi, dist in rows(P.cp_by(df, "tag", 4)):
        by.setdefault(g, []).append((rank, lo, hi, dist))
    for g in "012":
        ids = [i for i in range(70) if i % 3 == int(g)]
        want = sorted((math.dist(pts[i], pts[j]) ** 2, i, j) for i in ids for j in ids if i < j)[:4]
        assert [(lo, hi) for _, lo, hi, _ in sorted(by[g])] == [(i, j) for _, i, j in want]
    cross = [(r[1], r[2]) for r in rows(cross_tag(df, 6))]
    assert cross == [(i, j) for _, i, j in sorted((round(math.dist(pts[i], pts[j]) ** 2), i, j) for i in range(70) for j in range(i + 1, 70) if i % 3 != j % 3)[:6]]
    left, order = set(range(70)), []
    while len(left) > 1:
        _, i, j = min((round(math.dist(pts[i], pts[j]) ** 2), i, j) for i in left for j in left if i < j)
        order.append((i, j))
        left -= {i, j}
    assert {(r.lo, r.hi) for r in greedy_matching(frame(spark, pts)).collect()} == set(order)
    assert rows(closest_pair(frame(spark, pts))) == brute(pts, 1)


def test_single_link(spark):
    pts = [(0,), (3,), (6,), (20,), (22,), (50,)]
    assert dict(rows(single_link(frame(spark, pts), 3.0))) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3, 5: 5}


def test_bookings(spark):
    rows_ = [(1, 10.0, 10.0, 600.0), (2, 11.0, 10.0, 605.0), (3, 60.0, 70.0, 900.0), (4, 30.0, 80.0, 720.0), (5, 30.0, 82.0, 722.0)]
    pts = spark.createDataFrame(rows_, "id long, x0 double, x1 double, x2 double")
    assert sorted((r.lo, r.hi) for r in CpPlan(pts, 2).build().collect()) == [(1, 2), (4, 5)]


def test_approximate_recall(spark):
    pts = grid(400, 2, 4000, 8)
    exact = {(r[1], r[2]) for r in brute(pts, 40)}
    got = {(r.lo, r.hi) for r in B.cp_approx(frame(spark, pts), 40, shifts=3).collect()}
    assert len(exact & got) >= 36


def test_approximate_hot_places(spark, monkeypatch):
    """Where k pairs share a place the cells still tell the points apart."""
    seen = []
    monkeypatch.setattr(B, "cell", lambda x, side: seen.append(side) or cell(x, side))
    pts = [p for p in grid(100, 2, 4000, 5) for _ in range(3)]
    assert rows(B.cp_approx(frame(spark, pts), 40)) == brute(pts, 40)
    assert set(seen) == {1.0}


def test_list_radius_within_a_value(spark):
    """Points that agree on an axis are neighbours on its list by the other axes, not by id."""
    pts = [(37 * i % 101, 10_000 * (i % 4)) for i in range(101)]
    far = {r.id: r.rho for r in B.list_radius(frame(spark, pts), Metric.euclidean()).collect()}
    assert max(far.values()) < 30


@pytest.mark.parametrize("kind", ["euclidean", "manhattan", "chebyshev"])
def test_brute_by_blocks(spark, monkeypatch, kind):
    """Blocks that meet give every pair once, ties and hot places in order; no join of all rows is planned."""
    monkeypatch.setattr(B, "FEW_PAIRS", 0)
    monkeypatch.setattr(B, "BLOCK", 40)
    pts = grid(150, 2, 30, 11) + [(3, 3)] * 30
    for k in (1, 12, 400):
        found = CpPlan(frame(spark, pts), k, Metric(kind), "brute").build()
        assert rows(found) == brute(pts, k, kind)
    plan = found._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    for some in ([], [(1, 1)], [(1, 1), (4, 5)]):
        assert rows(CpPlan(frame(spark, some), 4, method="brute").build()) == brute(some, 4)


def test_closest_of_the_last_minutes():
    """Against all pairs, with places that one user has alone, users that share places, and the hour's first minutes."""
    rng = random.Random(2)
    for width, users in ((6, 4), (40, 3), (40, 40), (3, 1)):
        ev = [(rng.randrange(users), float(rng.randrange(width)), float(rng.randrange(55, 130))) for _ in range(150)]
        ev += [(7_000, 3.0, 60.0)] * 2
        want = {}
        for u, v, t in ev:
            for w, y, s in ev:
                if u != w and t - 5 <= s <= t:
                    want[u] = min(want.get(u, (math.inf, 0)), (abs(v - y), w))
        got = {}
        for hour in (0, 1, 2):
            part = [(u, v, t, hour) for u, v, t in ev if hour in (t // 60, (t + 5) // 60)]
            for r in P.closest_of_last(pd.DataFrame(part, columns=["grp", "x0", "x1", "hour"])).itertuples() if part else ():
                got[r.id] = min(got.get(r.id, (math.inf, 0)), (r.gap, r.other))
        assert got == want


def test_nearest_within_a_radius(spark):
    """Points whose nearest is farther are left out, the others keep their true nearest; enough nearest pairs are found for k."""
    pts = grid(200, 4, 60, 3) + [(5, 5, 5, 5)] * 3
    df = frame(spark, pts)
    whole = {tuple(r) for r in P.all_nearest(df).collect()}
    sized = cut(P.morton_radius(df))
    assert {tuple(r) for r in P.all_nearest(sized, rho="rho", within=9.0).collect()} == {r for r in whole if r[2] <= 81}
    for k in (1, 2, 5, 30, 500):
        near = P.nearest_for(df, k)
        found, pairs = {tuple(r) for r in near.collect()}, P.nearest_pairs(near).count()
        assert found <= whole and (pairs >= k or found == whole)
        assert k > 30 or len(found) < len(whole)


def test_pairs_of_places(spark, monkeypatch):
    """The same pairs as the join of points, with hot places in several chunks and with a condition on tags; only places are joined."""
    monkeypatch.setattr(P, "PLACE_IDS", 4)
    pts = grid(80, 2, 12, 5) + [(3, 3)] * 11
    df = cut(frame(spark, pts).withColumn("tag", F.col("id") % 3))
    for extra, tags in ((None, ()), (F.col("a.tag") != F.col("b.tag"), ("tag",))):
        assert sorted(rows(P.place_pairs(df, 2.0, extra=extra, tags=tags))) == sorted(rows(P.grid_pairs(df, 2.0, extra=extra)))
    sizes = []
    monkeypatch.setattr(P, "grid_join", lambda a, b, *rest: sizes.append(a.count()) or join(a, b, *rest))
    join = B.grid_join
    assert P.place_pairs(df, 2.0).count() == P.grid_pairs(df, 2.0).count() and sizes[0] <= len(set(pts)) + 2


def test_points_met_by_places(spark):
    """The same numbers as from meeting point by point, and no more rows met than pairs of places."""
    from pairloom.plans.stream_queries import points_met

    df = frame(spark, grid(60, 2, 40, 6) * 4)
    probes = P.morton_radius(df)
    single = [r["count"] for r in P.met_in_cells(probes, df).groupBy("id").count().collect()]
    got = points_met(probes, df).collect()
    assert sorted(r.met for r in got for _ in range(r.asked)) == sorted(single) and len(got) <= len(set(grid(60, 2, 40, 6)))


def test_geometry(spark):
    assert side_for(3.0) == 4.0 and side_for(4.0) == 4.0 and side_for(0.3) == 0.5
    assert len(neighbours(["a", "b"])) == 9 and len(neighbours(["a", "b"], half=True)) == 5
    row = spark.createDataFrame([(62, 62, 63, 63), (60, 60, 62, 62), (5, 5, 5, 5)], "a long, b long, c long, d long").select(pair_cube_exp([F.col("a"), F.col("b")], [F.col("c"), F.col("d")]).alias("e")).collect()
    assert [r.e for r in row] == [1, 2, 0]
    dom = Domain.of(frame(spark, [(0, 0), (1000, 3)]), 1.0)
    assert dom.bits == 10 and dom.unit == 1.0


def test_plans_prune_and_join_by_key(spark):
    """Grid joins are equi-joins, top-k stays partial, scans read what is asked."""
    from pairloom.sources.points import PointSpec, in_box, load, to_points

    pts = frame(spark, grid(50, 2, 100, 1))
    text = P.grid_pairs(pts, 5.0)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in text and "Cartesian" not in text
    text = P.cp_radius(pts, 5).orderBy("cmp", "lo", "hi").limit(5)._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in text and "NestedLoop" not in text
    box = in_box(to_points(load(spark, "/root/testdata/sf0.001", "events"), PointSpec("event_id", ("value",))), (10.0,), (20.0,))
    text = box._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(value,10.0)" in text and "props" not in text.split("ReadSchema")[1]


def test_matching_of_even_spacing_is_whole(spark):
    """Ties leave one mutual pair a round."""
    line = frame(spark, [(i,) for i in range(400)])
    assert {(r.lo, r.hi) for r in greedy_matching(line).collect()} == {(i, i + 1) for i in range(0, 400, 2)}
    assert {(r.lo, r.hi) for r in greedy_matching(line.where("id < 9"), rest=5).collect()} == {(0, 1), (2, 3), (4, 5), (6, 7)}
