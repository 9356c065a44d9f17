"""What queries on changing sets hold in the driver and leave on disk."""

from pathlib import Path

import pytest
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairloom.operators import baselines as B
from pairloom.operators import layers as L
from pairloom.operators import pairs as P
from pairloom.operators.pairs import EUCLID
from pairloom.plans import scratch, workloads
from pairloom.plans import stream_queries as S
from pairloom.plans.scratch import BROADCAST_BYTES, cut, small_broadcasts

SF = "/root/testdata/sf0.001"
AUTO = "spark.sql.autoBroadcastJoinThreshold"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_written_tables_are_broadcast_only_while_small(spark):
    a = cut(spark.range(200_000))
    b = cut(spark.range(200_000))
    few = cut(spark.range(50))
    assert "BroadcastHashJoin" in plan(a.join(b, "id"))
    with small_broadcasts(spark):
        assert "SortMergeJoin" in plan(a.join(b, "id"))
        assert "BroadcastHashJoin" in plan(a.join(few, "id"))
    assert "BroadcastHashJoin" in plan(a.join(b, "id"))


@pytest.mark.parametrize("name", ["replay_random_expiry", "replay_count_window", "stream_runner", "nn_accesses"])
def test_queries_bound_what_is_broadcast(spark, monkeypatch, name):
    seen, before = [], spark.conf.get(AUTO)

    def watched(*args):
        df = next(a for a in args if isinstance(a, (DataFrame, SparkSession)))
        session = df if isinstance(df, SparkSession) else df.sparkSession
        seen.append(session._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold())
        return spark.range(1)

    for place in ((S, "replayed"), (S, "accessed"), (S.R.LayerRunner, "batch"), (S.R.LayerRunner, "query")):
        monkeypatch.setattr(*place, watched if place[1] != "query" else lambda run, k: watched(run.spark))
    S.QUERIES[name](spark, SF)
    assert seen and max(seen) <= BROADCAST_BYTES and spark.conf.get(AUTO) == before


def hot_places(spark, copies):
    """Twenty places with so many points, and twenty with one."""
    rows = [(100 * c + i, float(i * i), float(i % 7)) for i in range(20) for c in range(copies)] + [(50 + i, i * i + 0.5, 3.0 + i % 5) for i in range(20)]
    return spark.createDataFrame(rows, "id long, x0 double, x1 double")


def joined_rows(spark, monkeypatch):
    """Counts of the pairs that grid joins of layers come to."""
    seen, grid_join = [], L.grid_join

    def counted(*args, **kw):
        out = cut(grid_join(*args, **kw))
        seen.append(out.count())
        return out

    monkeypatch.setattr(L, "grid_join", counted)
    return seen


def test_hot_places_meet_by_few_of_their_points(spark, monkeypatch):
    pts = cut(hot_places(spark, 30))
    gone, seen = pts.where("id < 20").select("id"), joined_rows(spark, monkeypatch)
    after = L.expire(L.build_layers(pts, 20), gone)
    # 29 points of each of 20 places look for a new nearest
    assert seen[0] <= 20 * 29 * 2
    now = cut(pts.join(gone, "id", "left_anti"))
    true = {r.id: (r.nn_id, r.cmp) for r in P.all_nearest(now).collect()}
    assert {r.id: (r.nn_id, r.cmp) for r in after.hot.collect()} == {i: t for i, t in true.items() if t[1] <= after.g}


def test_layers_value_hot_places_as_single_points(spark):
    pts = cut(hot_places(spark, 3))
    layered = cut(pts.withColumn("layer", (F.col("id") % 3 + 1).cast("int")))
    floors = [6.0, 2.5, 0.5]
    each = layered.alias("a").join(layered.alias("b"), F.col("a.id") != F.col("b.id")).select(F.col("a.id").alias("id"), F.col("a.layer").alias("layer"), F.struct(EUCLID.between("a", "b", ["x0", "x1"]).alias("cmp"), F.col("b.id").alias("nn")).alias("m"))
    want = {r.id: (r.m.cmp, r.m.nn, True) if r.m.cmp <= floors[r.layer - 1] ** 2 else (floors[r.layer - 1] ** 2, None, False) for r in each.groupBy("id", "layer").agg(F.min("m").alias("m")).collect()}
    got = {r.id: (r.d_cmp, r.nn_id, r.exact) for r in L.floor_scores(layered, floors).collect()}
    assert got == want


def test_runs_of_workloads_leave_no_tables(spark, monkeypatch):
    def made(spark, *args):
        assert cut(spark.range(5)).count() == 5
        return [], {}

    tables = lambda: set(Path(scratch.shared_dir(spark).removeprefix("file://")).glob("cut-*"))
    monkeypatch.setattr(workloads, "measured", made)
    before = tables()
    workloads.run(spark, SF, workloads.Setting("default", "event_plane"))
    assert tables() == before
    assert cut(spark.range(3)).count() == 3 and len(tables() - before) == 1


def test_boxes_and_balls_search_hot_places(spark):
    pts = cut(hot_places(spark, 30))
    true = {r.id: (r.nn_id, r.cmp) for r in P.all_nearest(pts).collect()}
    found = lambda df: {r.id: (r.nn_id, r.cmp) for r in df.collect()}
    boxed = cut(B.packed_boxes(pts))
    assert found(B.box_nearest(boxed, EUCLID)) == true
    centre = cut(B.pivots_of(pts))
    home = cut(B.ball_home(pts, centre, EUCLID))
    assert found(B.ball_nearest(home, home, centre, EUCLID)) == true
