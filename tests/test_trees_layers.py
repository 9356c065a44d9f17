"""Trees and layers: worked examples, invariants, and updates against brute force."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from pairloom.functions.cubes import Domain
from pairloom.functions.metric import Metric
from pairloom.operators import layers as L
from pairloom.operators import pairs as P
from pairloom.operators import trees as T
from pairloom.plans.scratch import cut

from test_pairs import brute, frame, grid, rows

SIX = [(42, 50), (46, 55), (56.1, 56.1), (60.1, 60.1), (62.1, 62.1), (63.1, 63.1)]
ROOT = Domain((0.0, 0.0), 1.0, 6)


def test_six_points_in_both_trees(spark):
    pts = cut(spark.createDataFrame([(i + 1, float(x), float(y)) for i, (x, y) in enumerate(SIX)], "id long, x0 double, x1 double"))
    tree = {r.path: r for r in T.dense_tree(pts, ROOT).collect()}
    assert tree["0"].exp == 5 and tree["0.d"].exp == 2 and tree["0.d"].n == 3
    leaf = {r.id: r.leaf_exp for r in tree.values() if r.id > 0}
    assert leaf[3] == 2
    stats = T.tree_stats(T.dense_tree(pts, ROOT)).first()
    assert stats.max_depth == 3 and stats.leaves == 6
    depth = {r.id: r.depth for r in T.halving_leaves(pts, ROOT).collect()}
    assert depth[5] == depth[6] == 6
    nearest = {r.id: r.nn_id for r in T.leaf_nearest(T.halving_leaves(pts, ROOT), ROOT).collect()}
    assert nearest[6] == 5


@settings(max_examples=60, deadline=None)
@given(st.sets(st.tuples(st.integers(0, 255), st.integers(0, 255)), min_size=1, max_size=60))
def test_dense_tree_bounds(points):
    """Leaf cubes bound the nearest neighbour; distinct points keep grandchildren at half of a node; dense cubes are small."""
    q = np.array(sorted(points), np.int64)
    nodes = {n[0]: n for n in T.grow(np.arange(len(q)), q, exp=8)}
    leaves = {n[4]: n[5] for n in nodes.values() if n[4] >= 0}
    assert sorted(leaves) == list(range(len(q)))
    for i, e in leaves.items():
        if len(q) > 1:
            d = np.sqrt(((np.delete(q, i, axis=0) - q[i]) ** 2).sum(axis=1).min())
            assert d <= 2 * np.sqrt(2) * 2.0**e
    for path, n in nodes.items():
        up = path.rsplit(".", 2)
        if len(up) == 3:
            assert n[2] <= max(1, nodes[up[0]][2] / 2)
        if n[3] and path.count("."):
            assert n[1] < nodes[path.rsplit(".", 1)[0]][1] - 1 or n[2] == 1


def test_dense_tree_is_lower_under_skew(spark):
    rng = random.Random(5)
    pts = [(rng.randrange(1 << 20), rng.randrange(1 << 20)) for _ in range(20)] + [(500_000 + rng.randrange(1 << e), 500_000 + rng.randrange(1 << e)) for e in range(1, 16) for _ in range(6)]
    df, dom = frame(spark, pts), Domain((0.0, 0.0), 1.0, 20)
    tree = cut(T.dense_tree(df, dom))
    halving = T.halving_leaves(df, dom).agg(F.avg("depth"), F.max("depth")).first()
    stats = T.tree_stats(tree).first()
    assert stats.avg_depth < halving[0] and stats.max_depth < halving[1]
    rounds = cut(T.dense_tree(df, dom, local_cap=30))
    assert T.tree_stats(rounds).first().leaves == stats.leaves and T.uncovered_dense(rounds).count() == 0
    want = [tuple(r) for r in P.all_nearest(df).select("id", "nn_id", "cmp").orderBy("id").collect()]
    for t in (tree, rounds):
        assert [tuple(r) for r in T.leaf_nearest(T.dense_leaves(df, t, dom), dom).select("id", "nn_id", "cmp").orderBy("id").collect()] == want


def test_range_query_and_node_max(spark):
    pts = grid(90, 2, 64, 6)
    df = frame(spark, pts)
    got = {r.id for r in T.range_query(T.halving_leaves(df, ROOT), (30.0, 30.0), 9.0, ROOT).collect()}
    assert got == {i for i, (x, y) in enumerate(pts) if (x - 30) ** 2 + (y - 30) ** 2 <= 81}
    nearest = cut(P.all_nearest(df))
    top = T.node_max(T.dense_tree(df, ROOT), nearest).where("path = '0'").first()
    firsts = {min(i for i, p in enumerate(pts) if p == q) for q in set(pts)}
    assert top.max_cmp == max(r.cmp for r in nearest.collect() if r.id in firsts)


def test_updates_of_nearest_pairs(spark):
    pts = grid(70, 2, 40, 9)
    df = frame(spark, pts)
    some = df.where("id % 4 = 1")
    left, nearest = T.apply_deletes(df, cut(P.all_nearest(df)), some.select("id"))
    ref = lambda d: rows(P.all_nearest(d).select("id", "nn_id", "cmp").orderBy("id"))
    assert rows(nearest.select("id", "nn_id", "cmp").orderBy("id")) == ref(left)
    whole, nearest = T.apply_inserts(left, nearest, some)
    assert rows(nearest.select("id", "nn_id", "cmp").orderBy("id")) == ref(df)
    one = df.where("id = 0")
    _, nearest = T.apply_inserts(one, cut(P.all_nearest(one)), df.where("id = 1"))
    assert sorted((r.id, r.nn_id) for r in nearest.collect()) == [(0, 1), (1, 0)]


def test_heavy_subtrees_are_built_anew(spark):
    pts = frame(spark, [(i, i) for i in range(0, 64, 8)])
    dom = Domain((0.0, 0.0), 1.0, 6)
    tree = cut(T.dense_tree(pts, dom))
    # seven eighths of the root under one grandchild, as after many deletions
    fat = cut(tree.withColumn("n", F.when(F.col("path") == "0", 8).when(F.size(F.split("path", r"\.")) == 3, 7).otherwise(F.col("n")).cast("long")))
    assert T.heavy_grandchildren(fat, 0.75).count() > 0
    again = T.rebuild_heavy(pts, fat, dom)
    assert rows(again.orderBy("path")) == rows(tree.orderBy("path"))
    assert T.rebuild_heavy(pts, tree, dom).count() == tree.count()


def test_tree_follows_updates(spark):
    pts = grid(140, 2, 256, 17)
    df, dom = frame(spark, pts), Domain((0.0, 0.0), 1.0, 8)
    start = cut(df.where("id < 100"))
    tree = cut(T.dense_tree(start, dom))
    for cap in (T.LOCAL_CAP, 12):
        gone, fresh = cut(start.where("id % 5 = 2")), cut(df.where("id >= 100"))
        now = cut(start.join(gone.select("id"), "id", "left_anti").unionByName(fresh))
        new = cut(T.update_tree(now, tree, dom, fresh, gone, cap))
        places = {(int(r.x0), int(r.x1)) for r in now.collect()}
        assert new.where("id >= 0").count() == len(places) and new.where("path = '0'").first().n == len(places)
        want = rows(P.all_nearest(now).select("id", "nn_id", "cmp").orderBy("id"))
        assert rows(T.leaf_nearest(T.dense_leaves(now, new, dom), dom).select("id", "nn_id", "cmp").orderBy("id")) == want
    assert T.update_tree(start, tree, dom).count() == tree.count()


# -- layers -------------------------------------------------------------------------------------------------------


def test_eight_points_by_layers(spark):
    """Floors of the worked example: from leaf sides, then from values."""
    d = 2
    stop = 2 * d**0.5 * 2**-5
    assert L.median_floors({2.0**-5: 2, 2.0**-3: 2, 2.0**-2: 4}, stop) == [2**-2, 2**-3]
    values = {1: 0.04, 2: 0.04, 3: 0.07, 4: 0.09, 5: 0.19, 6: 0.25, 7: 0.25, 8: 0.25}
    objects = spark.createDataFrame([(i, v * v) for i, v in values.items()], "id long, d_cmp double")
    got, floors = L.refine_layers(objects, 0.04**2)
    assert floors == [2**-6, 2**-8, 0.04**2]
    assert {r.id: r.layer for r in got.collect()} == {1: 3, 2: 3, 3: 2, 4: 2, 5: 1, 6: 1, 7: 1, 8: 1}
    scores = spark.createDataFrame([(i, {1: 2, 2: 1, 3: 1, 4: 3, 5: 4}[i], v * v) for i, v in values.items() if i < 6], "id long, nn_id long, cmp double")
    assert [(r.lo, r.hi) for r in L.hot_pairs(scores, 1).collect()] == [(1, 2)] and L.threshold(scores, 1) == 0.04**2
    # without the first point the last layers merge: scores .08, .08, .09 and the pair (2, 3)
    scores = spark.createDataFrame([(2, 3, 0.08**2), (3, 2, 0.08**2), (4, 3, 0.09**2)], "id long, nn_id long, cmp double")
    assert L.threshold(scores, 1) == 0.08**2 and [(r.lo, r.hi) for r in L.hot_pairs(scores, 1).collect()] == [(2, 3)]


def test_median_floors_edges():
    assert L.median_floors({}, 1.0) == [] and L.median_floors({0.0: 5}, 0.0) == [] and L.median_floors({0.0: 9, 8.0: 1}, 0.0) == []
    assert L.tau_of(100, 5) == 2 and L.tau_of(100, 1) == 1 and L.tau_of(3, 100) == 3


def sound(state, pts, want):
    nearest = cut(P.all_nearest(pts))
    assert state.n == pts.count() == state.objects.count()
    assert L.floor_violations(state.objects, state.floors, nearest).count() == 0
    hot = {(r.id, r.cmp) for r in nearest.where(F.col("cmp") <= state.g).collect()}
    assert {(r.id, r.cmp) for r in state.hot.collect()} == hot
    for k, best in want.items():
        assert rows(L.cp_layers(state, k)[0]) == best
    cells = L.layer_cells(state.objects, list(state.floors), state.metric).agg(F.sum("n_own")).first()[0]
    assert cells == state.n


@pytest.mark.parametrize("metric", [Metric.euclidean(), Metric.chebyshev()])
def test_build_and_search(spark, metric):
    kind = metric.kind
    for seed, width in ((1, 1000), (2, 25)):
        pts = grid(150, 2, width, seed)
        state = L.build_layers(frame(spark, pts), 10, metric)
        nearest = cut(P.all_nearest(frame(spark, pts), metric))
        assert L.floor_violations(state.objects, state.floors, nearest).count() == 0
        assert tuple(L.constraints(state.objects, state.floors, state.g, metric).first()) == (True, True, 0, True)
        for k in (3, 60, 400):
            assert rows(L.cp_layers(state, k)[0]) == brute(pts, k, kind)


def test_batches_of_updates(spark):
    rng = random.Random(12)
    pts = grid(160, 2, 400, 21)
    where = frame(spark, pts)
    alive = set(range(0, 160, 2))
    now = lambda: cut(where.where(F.col("id").isin(sorted(alive))))
    state = L.build_layers(now(), 8)
    seen = {}
    for _ in range(4):
        gone = set(rng.sample(sorted(alive), len(alive) // 3))
        fresh = set(rng.sample(sorted(set(range(160)) - alive), 25))
        state = L.apply_batch(state, cut(where.where(F.col("id").isin(sorted(fresh)))), cut(spark.createDataFrame([(i,) for i in gone], "id long")))
        alive = alive - gone | fresh
        kept = sorted(alive)
        want = {k: [(r, kept[a], kept[b], x) for r, a, b, x in brute([pts[i] for i in kept], k)] for k in (4, 40)}
        sound(state, now(), want)
        seen |= state.log
    assert seen


def test_isolated_arrival_and_shrinking_to_nothing(spark):
    pts = [(0, 0), (1, 0), (10, 0), (13, 0), (100, 100), (130, 100), (400, 400), (480, 400)]
    df = frame(spark, pts)
    state = L.build_layers(df, 1)
    far = spark.createDataFrame([(50, 5000.0, 5000.0)], "id long, x0 double, x1 double")
    grown = L.arrive(state, far)
    assert grown.objects.where("id = 50").first().layer == 1
    left = L.apply_batch(grown, None, cut(grown.objects.select("id")))
    assert left.n == 0 and rows(L.cp_layers(left, 3)[0]) == []
    back = L.apply_batch(left, df, None)
    assert rows(L.cp_layers(back, 4)[0]) == brute(pts, 4)


def test_reserve_and_tau(spark):
    state = L.build_layers(frame(spark, grid(100, 2, 300, 3)), 10)
    aux = L.aux_leaves(None, state, state.m, 1)
    assert aux.count() == state.objects.where(F.col("layer") == state.m).count()
    aux = L.aux_leaves(aux, state, 2, 5)
    assert aux.count() == state.objects.where("layer >= 2").count() and {r.turn for r in aux.collect()} == {5}
    low, high = state.floors[-1], 4 * state.floors[-1]
    assert all(low <= r.cmp <= high * (1 + 1e-12) for r in L.reserve_pairs(state).collect())
    assert L.suggest_tau(10, 1.0, 1000.0, 10**6) <= L.suggest_tau(1000, 1000.0, 1.0, 10**6)


def test_inserts_beside_coincident_points(spark):
    """Old points at distance zero from their nearest meet new ones in cells that tell places apart."""
    pts = [(100 + 7 * i, 50 * i) for i in range(12)] * 3
    df = frame(spark, pts)
    old, new = cut(df.where("id >= 12")), cut(df.where("id < 12"))
    _, nearest = T.apply_inserts(old, cut(P.all_nearest(old)), new)
    assert sorted(rows(nearest)) == sorted(rows(P.all_nearest(df)))
    scored = spark.createDataFrame([(0.0,), (1e-30,), (3.0,)], "reach double").select(T.score_level(F.col("reach")).alias("level"))
    assert [r.level for r in scored.collect()] == [0, -60, 3]


def test_expiry_among_hot_ties(spark):
    """Where all points are hot by ties, those that lose their nearest are looked up without a broadcast of a given size."""
    df = frame(spark, grid(30, 2, 500, 8) * 3)
    state = L.build_layers(df, 5)
    assert state.g == 0 and state.hot.count() == 90
    asked = []
    real = F.broadcast
    L.F.broadcast = lambda df: asked.append(df) or real(df)
    try:
        left = L.expire(state, df.where("id < 30").select("id"))
    finally:
        L.F.broadcast = real
    assert not asked and left.hot.count() == 60
    assert rows(L.cp_layers(left, 4)[0]) == [(r, a + 30, b + 30, x) for r, a, b, x in brute((grid(30, 2, 500, 8) * 3)[30:], 4)]


def test_tree_update_joins_no_paths_pair_by_pair(spark):
    """A changed subtree's members come by their ancestors' paths, by no join of all paths with all roots."""
    pts = grid(60, 2, 256, 3)
    df, dom = frame(spark, pts), Domain((0.0, 0.0), 1.0, 8)
    plan = T.update_tree(df, cut(T.dense_tree(df, dom)), dom, df.where("id < 5"), None)
    assert "NestedLoop" not in plan._jdf.queryExecution().executedPlan().toString()
    assert [r["grown"] for r in spark.createDataFrame([("0.d.01",)], "path string").select(T.ancestors("path").alias("grown")).collect()] == [["0", "0.d", "0.d.01"]]
