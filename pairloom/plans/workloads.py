"""Experiment workloads: parameter sweeps over the fixtures and all methods.

A run builds a method's structure over a window, moves the window (a share of the set leaves, as many arrive), and answers
100 queries a step with k about a mean. Sweeps give what was answered, which SQL can tell as well; timed() gives the times.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.cubes import Domain
from ..operators import pairs as P
from ..operators.maintain import STATES
from ..sources.feed import query_load, query_load_sql
from ..sources.points import fixture, fixture_duck
from .pair_queries import bare, cmp_sql
from .scratch import cut, dropped_tables

# The published parameter grid.
GRID_N = (100_000, 200_000, 500_000, 1_000_000, 2_000_000, 5_000_000, 10_000_000)
GRID_K = (10, 20, 50, 100, 200, 500, 1000)
GRID_S = (0.0001, 0.0005, 0.001, 0.005, 0.01, 0.05, 0.1)
GRID_TAU = (10, 50, 100, 200, 500, 1000)
GRID_D = (2, 3, 4, 5, 6, 7, 8)
DEFAULT_K, DEFAULT_S, DEFAULT_TAU, DEFAULT_D = 100, 0.01, 100, 4
SETS = ("event_plane", "trips", "mixture_d4", "normal_d4", "uniform_d4")

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def window(pts: DataFrame, share: float, steps: int) -> tuple[DataFrame, list[tuple[DataFrame, DataFrame]]]:
    """(first set, [(arrivals, departures) of each step]) of a count window over the order of ids: the set keeps its size."""
    n = pts.count()
    batch = max(1, round(n * share))
    size = max(2, n - batch * steps)
    place = cut(P.ranked_globally(pts, ["id"], "seq"))
    slot = lambda a, b: place.where(F.col("seq").between(a, b - 1)).drop("seq")
    moves = [(slot(size + s * batch, size + (s + 1) * batch), slot(s * batch, (s + 1) * batch).select("id")) for s in range(steps)]
    return slot(0, size), moves


@dataclass(frozen=True)
class Setting:
    """One run: a set of points (or the first share of it, for sizes), a method and its parameters."""

    label: str
    points: str
    method: str = "layers"
    k: int = DEFAULT_K
    share: float = DEFAULT_S
    tau: int = DEFAULT_TAU
    part: float = 1.0
    steps: int = 1


def run(spark: SparkSession, sf_dir: str, setting: Setting, means: list[tuple[str, int]] | None = None) -> tuple[list[tuple], dict[str, float]]:
    """(answers of each step, times): the structure over the first window, then in each step departures, arrivals and 100 queries.

    The queries of a step differ in k alone, so the longest answer holds the others; ``means`` gives (label, mean of k) of several sets of queries.
    """
    with dropped_tables(spark):
        return measured(spark, sf_dir, setting, means)


def measured(spark: SparkSession, sf_dir: str, setting: Setting, means: list[tuple[str, int]] | None) -> tuple[list[tuple], dict[str, float]]:
    """run, with its tables left where they are."""
    means = means or [(setting.label, setting.k)]
    pts = cut(bare(fixture(spark, sf_dir, setting.points)))
    if setting.part < 1:
        pts = cut(P.ranked_globally(pts, ["id"], "seq").where(F.col("seq") < max(10, round(pts.count() * setting.part))).drop("seq"))
    domain = Domain.of(pts)
    first, moves = window(pts, setting.share, setting.steps)
    loads = [(label, [r.k for r in query_load(spark, k).collect()]) for label, k in means]
    clock = time.monotonic
    t = clock()
    state = STATES[setting.method](first, setting.tau, domain=domain)
    build, update, query, moved, rows = clock() - t, 0.0, 0.0, 0, []
    for step, (come, go) in enumerate(moves):
        t = clock()
        state.delete(go)
        state.insert(come)
        update += clock() - t
        moved += come.count() + go.count()
        t = clock()
        answer = sorted((r["rank"], r.lo, r.hi) for r in state.query(max(k for _, asked in loads for k in asked)).collect())
        query += clock() - t
        for label, asked in loads:
            pairs = sum(lo * 31 + hi for k in asked for _, lo, hi in answer[:k])
            rows.append((label, setting.points, setting.method, step, len(asked), sum(asked), len(answer[: max(asked)]), pairs))
    times = {"build_s": build, "updates_a_s": moved / max(update, 1e-9), "queries_a_s": len(moves) * sum(len(asked) for _, asked in loads) / max(query, 1e-9), "overall_s": build + update + query}
    return rows, times


SCHEMA = "setting string, points string, method string, step int, queries int, asked long, answer long, pairs long"


def sweep(spark: SparkSession, sf_dir: str, settings: list[Setting]) -> DataFrame:
    """(setting, points, method, step, queries, asked, answer, pairs): what the queries of each run gave, as a sum over all their pairs."""
    means: dict[Setting, list[tuple[str, int]]] = {}
    for s in settings:  # runs that differ in k alone are one
        means.setdefault(replace(s, label="", k=0), []).append((s.label, s.k))
    return spark.createDataFrame([row for s, ks in means.items() for row in run(spark, sf_dir, s, ks)[0]], SCHEMA)


def timed(spark: SparkSession, sf_dir: str, settings: list[Setting]) -> DataFrame:
    """(setting, points, method, build_s, updates_a_s, queries_a_s, overall_s) of each run."""
    rows = [(s.label, s.points, s.method, *run(spark, sf_dir, s)[1].values()) for s in settings]
    return spark.createDataFrame(rows, "setting string, points string, method string, build_s double, updates_a_s double, queries_a_s double, overall_s double")


DIMS = {"event_plane": (2, 0), "trips": (5, 3), "customers": (2, 0)}


def run_sql(s: Setting) -> str:
    """One run in SQL: the window's points after each step, their closest pairs by a bound along one axis, and the sums."""
    d, axis = DIMS.get(s.points) or (int(s.points[-1]), 0)
    blocks = []
    for step in range(s.steps):
        size = f"greatest(2, n - b * {s.steps})"
        alive = f"select * from w where seq >= b * {step + 1} and seq < {size} + b * {step + 1}"
        base = f"(select *, greatest(1, cast(round_even(n * {s.share}, 0) as bigint)) as b from (select *, row_number() over (order by id) - 1 as seq, count(*) over () as n from ({first_sql(s)})))"
        top = banded_top(alive, d, axis, "(select max(k) from q)", s.k + 100)
        blocks.append(
            f"select * from (with w as {base}, q as ({query_load_sql(s.k)}), {top} select '{s.label}' as setting, '{s.points}' as points, '{s.method}' as method, cast({step} as integer) as step, "
            "(select cast(count(*) as integer) from q) as queries, (select cast(sum(k) as bigint) from q) as asked, (select count(*) from t) as answer, "
            "(select cast(sum(lo * 31 + hi) as bigint) from q join t on t.rank <= q.k) as pairs)"
        )
    return " union all ".join(blocks)


def first_sql(s: Setting) -> str:
    fix = fixture_duck(s.points)
    if s.part == 1:
        return fix
    return f"select * exclude (place, total) from (select *, row_number() over (order by id) - 1 as place, count(*) over () as total from ({fix})) where place < greatest(10, round_even(total * {s.part}, 0))"


def banded_top(alive: str, d: int, axis: int, k: str, limit: int) -> str:
    """CTEs that end with t (rank, lo, hi): the k closest pairs, compared only within the k-th distance of neighbours along an axis."""
    order = ", ".join([f"x{axis}", *[f"x{j}" for j in range(d) if j != axis], "id"])
    lags = ", ".join(f"lag(x{j}) over (order by {order}) as y{j}" for j in range(d))
    near = " + ".join(f"(x{j} - y{j}) * (x{j} - y{j})" for j in range(d))
    return (
        f"p as ({alive}), l as (select *, {lags} from p), c as (select {near} as c, row_number() over (order by {near}) as i from l where y0 is not null), "
        f"r as (select case when count(*) < {k} then 1e300 else sqrt(max(c)) * 1.000000001 end as r from c where i <= {k}), e as (select p.*, x{axis} - r as low, x{axis} + r as high from p, r), "
        f"m as (select a.id as lo, b.id as hi, {cmp_sql(d)} as cmp from e a join p b on b.x{axis} between a.low and a.high and a.id < b.id order by cmp, lo, hi limit {limit}), "
        f"t as (select * from (select lo, hi, row_number() over (order by cmp, lo, hi) as rank from m) where rank <= {k})"
    )


def add(name: str, settings: list[Setting]) -> None:
    QUERIES[name] = lambda s, d: sweep(s, d, settings)
    SQL[name] = " union all ".join(run_sql(s) for s in settings)


COMPARED = tuple(m for m in STATES if m != "buffer")  # the buffer holds fewer pairs than the queries ask for
#: On the other sets these four are registered; sweep() takes any.
LEADING = ("layers", "dense_tree", "rtree", "ball")
add("workload_tau", [Setting(f"tau={t}", "customers", tau=t) for t in GRID_TAU])
add("workload_k", [Setting(f"k={k}", "customers", k=k) for k in GRID_K])
add("workload_rate", [Setting(f"s={r}", "customers", share=r) for r in GRID_S])
add("workload_dims", [Setting(f"d={n}", f"uniform_d{n}") for n in GRID_D])
add("workload_n", [Setting(f"n={n}", "mixture_d4", part=n / GRID_N[-1]) for n in GRID_N])
for _set in SETS:
    add(f"workload_set_{_set}", [Setting("default", _set, m) for m in (COMPARED if _set == "mixture_d4" else LEADING)])
add("workload_buffer", [Setting("k=20", _set, "buffer", k=20) for _set in ("mixture_d4", "normal_d4", "uniform_d4")])
QUERIES["workload_times"] = lambda s, d: timed(s, d, [Setting("default", "mixture_d4", m) for m in LEADING])
