"""Nearest neighbours in four and more dimensions, against brute force."""

import random

import numpy as np
import pytest

from pairloom.functions.metric import Metric
from pairloom.operators import baselines as B
from pairloom.operators import maintain, near
from pairloom.operators import pairs as P
from pairloom.plans.scratch import cut


def made(n, d, wide, seed=1):
    rng = random.Random(seed)
    return [(i, *[float(rng.randrange(wide)) for _ in range(d)]) for i in rng.sample(range(2 * n), n)]


def frame(spark, rows):
    return spark.createDataFrame(rows, "id long, " + ", ".join(f"x{j} double" for j in range(len(rows[0]) - 1)))


def brute(rows):
    ids, x = np.array([r[0] for r in rows]), np.array([r[1:] for r in rows])
    cmp = ((x[:, None] - x[None]) ** 2).sum(axis=2)
    np.fill_diagonal(cmp, np.inf)
    return {(int(i), int(ids[c == c.min()].min()), float(c.min())) for i, c in zip(ids, cmp, strict=True)}, cmp


def top(rows, k):
    _, cmp = brute(rows)
    return [t[1:] for t in sorted((cmp[i, j], *sorted((rows[i][0], rows[j][0]))) for i in range(len(rows)) for j in range(i))[:k]]


def test_nearest_of_ties_and_places():
    for d, n, wide in ((4, 300, 3), (4, 2_000, 10**6), (8, 700, 2**24)):
        rows = made(n, d, wide)
        ids, x = np.array([r[0] for r in rows]), np.array([r[1:] for r in rows])
        cmp, nn = near.nearest_of(x, ids, np.full(n, np.inf), x, ids)
        assert set(zip(ids.tolist(), nn.tolist(), cmp.tolist(), strict=True)) == brute(rows)[0]
    assert near.nearest_of(x[:1], ids[:1], np.array([np.inf]), x[:1], ids[:1])[1].tolist() == [-1]


@pytest.mark.parametrize("sample", [64, 10_000])
def test_nearest_within_every_way(spark, monkeypatch, sample):
    """Few points, few probes, and both dealt by space."""
    monkeypatch.setattr(near, "SAMPLE", sample)
    monkeypatch.setattr(near, "PART", 50)
    rows = made(400, 4, 12)
    df = cut(frame(spark, rows))
    want = brute(rows)[0]
    ask = df.selectExpr("*", "double('infinity') as rho")
    got = lambda out: {tuple(r) for r in out.select("id", "nn_id", "cmp").collect()}
    assert got(near.nearest_within(ask, df, Metric.euclidean())) == want
    assert got(near.nearest_within(ask.where("id < 60"), df, Metric.euclidean())) == {t for t in want if t[0] < 60}
    assert got(near.nearest_within(df.selectExpr("*", "2.0 as rho"), df, Metric.euclidean(), all_ask=True)) == {t for t in want if t[2] <= 4}


@pytest.mark.parametrize("method", ["layers", "dense_tree", "rtree", "ball", "lists"])
def test_four_axes_meet_no_rows_in_cells(spark, monkeypatch, method):
    """Points of four dimensions are not met row by row in cells of three axes, boxes or shells; the answers are those of all pairs."""

    def refuse(*_, **__):
        raise AssertionError("rows met in cells")

    monkeypatch.setattr(P, "met_in_cells", refuse)
    monkeypatch.setattr(maintain, "met_in_cells", refuse)
    monkeypatch.setattr(B, "box_radius", refuse)
    monkeypatch.setattr(near, "SAMPLE", 64)
    monkeypatch.setattr(near, "PART", 50)
    rows = made(330, 4, 40, 7)
    state = maintain.STATES[method](frame(spark, rows[:300]), 20)
    if method != "layers":
        assert {tuple(r) for r in state.nearest.select("id", "nn_id", "cmp").collect()} == brute(rows[:300])[0]
    state.delete(frame(spark, rows[:30]).select("id"))
    state.insert(frame(spark, rows[300:]))
    assert [(r.lo, r.hi) for r in state.query(25).orderBy("rank").collect()] == top(rows[30:], 25)
