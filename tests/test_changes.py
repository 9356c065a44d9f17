"""Changing sets: ties in the buffer, states that run empty, restarts, places with many points, maintained structures."""

import time

import pytest
from pyspark.sql import functions as F

from pairloom.functions.cubes import Domain
from pairloom.operators import baselines as B
from pairloom.operators import layers as L
from pairloom.operators import pairs as P
from pairloom.operators.maintain import STATES
from pairloom.plans import workloads
from pairloom.sources.state import load_state, pointer, save_state
from pairloom.streaming import runner as R


def frame(spark, pts):
    return spark.createDataFrame([(i, *map(float, x)) for i, x in pts], "id long, x0 double, x1 double")


def rows(df):
    return [(r.lo, r.hi, r.dist) for r in df.orderBy("rank").collect()]


def test_buffer_is_whole_under_ties(spark):
    line = [(i, (i, 0)) for i in range(10)]
    buf = B.PairBuffer(frame(spark, line))
    buf.delete(frame(spark, line[:1]).select("id"))
    buf.insert(frame(spark, [(100, (10, 0))]))
    now = frame(spark, [*line[1:], (100, (10, 0))])
    assert rows(buf.query(5)) == rows(B.cp_brute(now, 5))
    with pytest.raises(B.Unsupported):  # (6, 7) was never held, so the sixth is not known
        buf.query(6)
    buf.delete(frame(spark, [(1, (1, 0)), (2, (2, 0)), (3, (3, 0))]).select("id"))
    assert rows(buf.query(2)) == rows(B.cp_brute(now.where("id > 3"), 2))
    buf.delete(buf.pts.select("id"))
    assert rows(buf.query(3)) == []


def test_states_that_ran_empty_go_on(spark, tmp_path):
    folder = f"file://{tmp_path}/state"
    state = L.build_layers(frame(spark, [(i, (i * i, i)) for i in range(12)]), 3)
    save_state(state, folder, 0, 0)
    save_state(L.apply_batch(state, None, state.objects.select("id")), folder, 1, 1)
    got, meta = load_state(spark, folder)
    assert meta["version"] == 1 and got.n == 0 and got.objects.count() == 0
    run = R.LayerRunner(spark, folder, tau=3)
    pts = frame(spark, [(i, (i * 3, i)) for i in range(20, 30)])
    run.batch(pts.select(F.lit("I").alias("op"), "*"), 2)
    assert rows(run.query(4)) == rows(B.cp_brute(pts, 4)) and pointer(spark, folder)["batch_id"] == 2


def test_late_rows_after_a_restart(spark, tmp_path):
    base = f"file://{tmp_path}"
    day = lambda ids, ts: spark.createDataFrame([(i, ts) for i in ids], "id long, ts string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(f"{base}/in")
    for ids, ts in (([1, 2], "2024-01-10 00:00:00"), ([3], "2024-01-01 00:00:00")):
        day(ids, ts)
        kept, late = R.late_rows(R.stream_points(spark, f"{base}/in", "id long, ts timestamp"), 86_400.0, f"{base}/out", f"{base}/log")
    read = lambda p: sorted(r.id for r in spark.read.schema("id long, ts timestamp").parquet(p).collect())
    assert read(kept) == [1, 2] and read(late) == [3]


def test_places_with_many_points(spark):
    hot = spark.range(20_000).select("id", F.lit(5.0).alias("x0"), F.lit(7.0).alias("x1"), F.lit(1).alias("g"))
    rest = spark.range(20_000, 20_050).select("id", F.col("id").cast("double").alias("x0"), F.lit(0.0).alias("x1"), F.lit(2).alias("g"))
    both = hot.unionByName(rest)
    start = time.monotonic()
    want = [(0, i, 0.0) for i in range(1, 6)]
    assert rows(P.ranked(P.cp_radius(both.drop("g"), 5), 5)) == want
    by = P.cp_by(both, "g", 2).collect()
    assert sorted((r.g, r["rank"], r.lo, r.hi) for r in by) == [(1, 1, 0, 1), (1, 2, 0, 2), (2, 1, 20_000, 20_001), (2, 2, 20_001, 20_002)]
    near = {r.id: r.nn_id for r in P.knn(both.drop("g"), both.drop("g"), 1).collect()}
    assert len(near) == 20_050 and near[0] == 1 and near[19_999] == 0 and near[20_000] == 20_001
    assert time.monotonic() - start < 240


@pytest.mark.parametrize("method", ["boxes", "ball"])
def test_maintained_structures(spark, method):
    pts = frame(spark, [(i, (i * 37 % 50, i * 91 % 47)) for i in range(300)])
    state = STATES[method](pts.where("id < 200"), 20, domain=Domain.of(pts))
    state.delete(pts.where("id < 60").select("id"))
    state.insert(pts.where("id >= 200"))
    assert rows(state.query(6)) == rows(B.cp_brute(pts.where("id >= 60"), 6))


def test_boxes_over_many_levels(spark, monkeypatch):
    monkeypatch.setattr(B, "MOST_BOXES", 4)
    monkeypatch.setattr(B, "FANOUT", 4)
    pts = frame(spark, [(i, (i * 37 % 101, i * 91 % 97)) for i in range(250)])
    assert rows(B.cp_boxes(pts, 9)) == rows(B.cp_brute(pts, 9))


def test_grids_are_registered():
    assert {f"workload_{n}" for n in ("tau", "k", "rate", "dims", "n")} <= set(workloads.SQL)
    assert all(f"workload_set_{s}" in workloads.SQL for s in workloads.SETS)
