"""Feeds, state versions, streams and the registry."""

import subprocess
import sys
from pathlib import Path

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from pairloom import registry
from pairloom.operators import layers as L
from pairloom.operators import relational as O
from pairloom.sources import feed
from pairloom.sources.points import PointSpec, fixture, reject_bad, to_points
from pairloom.sources.state import load_state, pointer, save_state
from pairloom.streaming import runner as R

from test_pairs import brute, frame, grid, rows

SF = "/root/testdata/sf0.001"


def test_feeds(spark):
    pts = frame(spark, grid(40, 2, 100, 1))
    changes = feed.count_window(pts, "id", 10, 5)
    for step in (0, 1, 3, 7):
        assert sorted(r.id for r in feed.alive(changes, step).collect()) == list(range(max(0, 5 * step + 5 - 10 - (0 if step < 2 else 0)), 5 * step + 5))[-10:]
    drawn = feed.random_expiry(pts, 6)
    come = {r.id: r.step for r in drawn.where("op = 'I'").collect()}
    go = {r.id: r.step for r in drawn.where("op = 'D'").collect()}
    assert all(go[i] > come[i] for i in come) and set(come) == set(range(40))
    batch = spark.createDataFrame([("I", 1), ("D", 1), ("I", 2), ("D", 3)], "op string, id long")
    assert sorted(map(tuple, feed.net(batch).collect())) == [(2, "I"), (3, "D")]
    k = [r.k for r in feed.query_load(spark, 100).collect()]
    assert len(k) == 100 and 95 <= min(k) and max(k) <= 105


def test_generator_does_not_depend_on_partitions(spark):
    a = feed.point_feed(spark, rows=500, d=2, parts=3).orderBy("id").collect()
    b = feed.point_feed(spark, rows=500, d=2, parts=7).orderBy("id").collect()
    assert a == b and len({r.x0 for r in a}) > 450


def test_generator_over_a_table(spark):
    """The rows of a table get the generator's points, whatever their order; a table without rows gives none."""
    want = {r.id: tuple(r) for r in feed.point_feed(spark, rows=500, d=3, dist="normal", seed=4).collect()}
    ids = spark.createDataFrame([(i,) for i in range(499, 0, -3)] + [(None,)], "id long")
    got = feed.points_of_rows(ids, 3, "normal", 4)
    assert sorted(map(tuple, got.collect())) == [want[i] for i in range(1, 500, 3)]
    assert feed.points_of_rows(ids.where("id < 0"), 3).count() == 0
    assert registry.QUERIES["source_points"](spark, SF).count() == spark.read.parquet(f"{SF}/orders.parquet").count()


@pytest.mark.parametrize("name", ["workload_k_draw", "suggested_tau"])
def test_queries_over_tables(spark, name):
    import duckdb

    for t in ("orders", "events"):
        duckdb.sql(f"create or replace view {t} as select * from '{SF}/{t}.parquet'")
    want = duckdb.sql(registry.SQL[name])
    got = registry.QUERIES[name](spark, SF)
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(want.fetchall())


def test_suggested_tau_of_rows(spark):
    cases = [(float(k), q, u, n) for k in (1, 10, 99, 100, 1000) for q in (1.0, 50.0) for u in (0.5, 1.0, 1000.0) for n in (3, 90, 10**6)]
    df = spark.createDataFrame(cases, "k double, q double, u double, n long")
    got = [r.tau for r in df.select(L.tau_column(F.col("k"), F.col("q"), F.col("u"), F.col("n")).alias("tau")).collect()]
    assert got == [L.suggest_tau(*c) for c in cases]


def test_new_pairs_of_a_cell(monkeypatch):
    """Against all pairs, over several runs of the arrays, with repeats of a place and both sides of a border."""
    import random

    import numpy as np

    monkeypatch.setattr(R, "AT_ONCE", 50)
    rng = random.Random(4)
    pts = np.array([(i, rng.randrange(60), rng.randrange(60), rng.random() < 0.8, rng.randrange(100)) for i in rng.sample(range(300), 120)], R.LIVE)
    for cut_ in (0, 50, 120):
        live, fresh = pts[:cut_], pts[cut_:]
        got = [tuple(r) for part in R.new_pairs(live, fresh, 9.0, 40) for r in part.itertuples(index=False)]
        want = []
        for n, a in enumerate(pts):
            for m, b in enumerate(pts[:n]):
                cmp = (a["x0"] - b["x0"]) ** 2 + (a["x1"] - b["x1"]) ** 2
                if n >= cut_ and cmp <= 81 and abs(a["ms"] - b["ms"]) <= 40 and (a if a["id"] > b["id"] else b)["home"]:
                    want.append((min(a["id"], b["id"]), max(a["id"], b["id"]), cmp))
        assert sorted(got) == sorted(want)


def test_generator_streams(spark, tmp_path):
    spark.dataSource.register(feed.PointFeed)
    s = spark.readStream.format("point_feed").option("rows", "50").option("perBatch", "20").load()
    q = s.writeStream.format("memory").queryName("generated").option("checkpointLocation", str(tmp_path)).start()
    try:
        q.processAllAvailable()
        for _ in range(50):
            if spark.table("generated").count() >= 50:
                break
            q.processAllAvailable()
    finally:
        q.stop()
    assert spark.table("generated").count() == 50


def test_points_from_tables(spark):
    import datetime

    df = spark.createDataFrame([(1, 2.5, datetime.date(1970, 1, 2), "a"), (2, None, None, "b"), (None, 1.0, None, "c"), (3, float("nan"), datetime.date(1970, 1, 1), "d")], "k long, v double, d date, t string")
    pts = to_points(df, PointSpec("k", ("v", "d"), weights=(4.0, 1.0), tag="t"))
    good, rest = reject_bad(pts)
    assert [tuple(r) for r in good.collect()] == [(1, 5.0, 86_400_000_000.0, "a")] and rest.count() == 3


def test_state_versions(spark, tmp_path):
    folder = f"file://{tmp_path}/state"
    assert load_state(spark, folder) is None
    pts = grid(60, 2, 100, 2)
    state = L.build_layers(frame(spark, pts), 5)
    save_state(state, folder, 0, 3)
    save_state(state, folder, 1, 4)
    got, meta = load_state(spark, folder)
    assert meta["version"] == 1 and meta["batch_id"] == 4 and got.floors == state.floors and got.metric == state.metric
    assert rows(L.cp_layers(got, 12)[0]) == brute(pts, 12)


def test_runner_resumes_and_skips_known_batches(spark, tmp_path):
    pts = frame(spark, grid(80, 2, 200, 5))
    run = R.LayerRunner(spark, f"file://{tmp_path}/state", tau=5)
    ins = lambda cond: pts.where(cond).select(F.lit("I").alias("op"), "id", "x0", "x1")
    run.batch(ins("id < 50"), 0)
    run.batch(ins("id >= 50").unionByName(pts.where("id < 10").select(F.lit("D").alias("op"), "id", "x0", "x1")), 1)
    again = R.LayerRunner(spark, f"file://{tmp_path}/state", tau=5)
    again.batch(ins("id < 10"), 1)
    assert pointer(spark, f"file://{tmp_path}/state")["version"] == 1
    from pairloom.operators.baselines import cp_brute

    assert rows(again.query(7)) == rows(cp_brute(pts.where("id >= 10"), 7))


def test_joins_against_plain_versions(spark):
    a = spark.createDataFrame([(i, float(v)) for i, v in enumerate([0, 5, 10, 10, 20])], "id long, v double")
    b = spark.createDataFrame([(i, float(v)) for i, v in enumerate([4, 10, 15])], "id long, v double")
    want = {(i, j) for i, x in enumerate([0, 5, 10, 10, 20]) for j, y in enumerate([4, 10, 15]) if abs(x - y) <= 5}
    assert {tuple(r) for r in O.band_join(a, b, "v", 5.0).collect()} == want
    left = spark.createDataFrame([("u", 5, 1), ("u", 1, 2), ("w", 9, 3)], "by string, t long, val long")
    right = spark.createDataFrame([("u", 2, 10), ("u", 5, 11), ("w", 10, 12)], "by string, t long, val long")
    assert {(r.val, r.right_val) for r in O.asof_join(left, right, "by", "t", "val").collect()} == {(1, 11), (2, None), (3, None)}
    big = spark.createDataFrame([("hot", i) for i in range(50)] + [("cold", 99)], "k string, n long")
    small = spark.createDataFrame([("hot", 1), ("cold", 2)], "k string, m long")
    assert O.salted_join(big, small, "k", 4).count() == 51


def test_entry_and_registry(spark):
    got = __spark_entry__.entry(spark)
    assert got.columns == ["rank", "lo", "hi", "dist"] and got.count() == 10
    queries, sql = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(sql) <= set(queries) and len(queries) > 150


@pytest.mark.parametrize("name", ["cp_layers", "cp_uniform_d3", "hot_pairs", "join_asof", "cp_tumbling", "fn_bits"])
def test_queries_match_their_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in Path(SF).glob("*.parquet"):
        con.execute(f"create view {t.stem} as select * from '{t}'")
    df = __spark_entry__.queries()[name](spark, SF)
    found = con.execute(__spark_entry__.oracle_sql()[name])
    names = [c[0] for c in found.description]
    assert sorted(names) == sorted(df.columns)
    key = lambda r: tuple(float(f"{v:.9g}") if isinstance(v, float) else v for v in r)
    assert sorted(map(repr, map(key, df.select(*names).collect()))) == sorted(map(repr, map(key, found.fetchall())))


def test_fixtures_are_sound(spark):
    for name, d in (("customers", 2), ("uniform_d8", 8), ("normal_d4", 4), ("mixture_d4", 4), ("bookings", 3)):
        df = fixture(spark, SF, name)
        assert {f"x{j}" for j in range(d)} <= set(df.columns) and df.select("id").distinct().count() == df.count()


def test_engine_stands_without_the_corpus_operators(tmp_path):
    """The entry imports where neither the subpackage nor the pipeline is there."""
    root = Path(__spark_entry__.__file__).parent
    code = (
        "import sys, importlib.abc\n"
        "class Gone(importlib.abc.MetaPathFinder):\n"
        "    def find_spec(self, name, path, target=None):\n"
        "        if name.startswith('pairloom.llm') or name == 'corpus_pipeline':\n"
        "            raise ModuleNotFoundError(name)\n"
        "sys.meta_path.insert(0, Gone())\n"
        "import __spark_entry__ as e\n"
        "assert e.corpus is None and e.corpus_pipeline is None and len(e.queries()) > 140\n"
    )
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True)
