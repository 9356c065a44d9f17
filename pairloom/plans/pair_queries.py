"""Registered queries of the closest-pairs methods, with brute-force SQL twins over the same whole tables."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.cubes import Domain
from ..functions.metric import Metric, coords
from ..operators import baselines as B
from ..operators import layers as L
from ..operators import pairs as P
from ..operators import trees as T
from ..sources.points import fixture, fixture_duck
from . import methods as M
from .scratch import cut

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
K = 10
#: The root cube of customers: cents from -1000.00 on, nations by 10000.
CUSTOMER_ROOT = Domain((-131072.0, 0.0), 1.0, 21)


def cmp_sql(d: int, a: str = "a", b: str = "b", kind: str = "euclidean", weights: tuple[float, ...] = ()) -> str:
    diff = [f"({a}.x{j} - {b}.x{j})" for j in range(d)]
    if kind == "manhattan":
        return " + ".join(f"abs{x}" for x in diff)
    if kind == "chebyshev":
        return f"greatest({', '.join(f'abs{x}' for x in diff)})"
    if kind == "minkowski3":
        return " + ".join(f"pow(abs{x}, 3)" for x in diff)
    return " + ".join(f"{x} * {x}" + (f" * {weights[j]}" if weights else "") for j, x in enumerate(diff))


def dist_sql(kind: str = "euclidean") -> str:
    return {"euclidean": "round(sqrt(cmp), 6)", "minkowski3": "round(pow(cmp, 1.0 / 3), 6)"}.get(kind, "round(cmp, 6)")


def top_sql(pairs: str, k: int, kind: str = "euclidean") -> str:
    return f"select cast(row_number() over (order by cmp, lo, hi) as integer) as rank, lo, hi, {dist_sql(kind)} as dist from (select lo, hi, cmp from ({pairs}) order by cmp, lo, hi limit {k})"


def brute_sql(fix: str, d: int, k: int = K, kind: str = "euclidean", extra: str = "") -> str:
    return f"with p as ({fixture_duck(fix)}) {top_sql(f'select a.id as lo, b.id as hi, {cmp_sql(d, kind=kind)} as cmp from p a join p b on a.id < b.id{extra}', k, kind)}"


def banded_sql(fix: str, d: int, k: int, axis: int = 0, weights: tuple[float, ...] = ()) -> str:
    """For larger tables: the k-th distance of neighbours along an axis bounds the answer, and only pairs within it on that axis are compared."""
    order = ", ".join([f"x{axis}", *[f"x{j}" for j in range(d) if j != axis], "id"])
    lags = ", ".join(f"lag(x{j}) over (order by {order}) as y{j}" for j in range(d))
    near = " + ".join(f"(x{j} - y{j}) * (x{j} - y{j})" + (f" * {weights[j]}" if weights else "") for j in range(d))
    root = math.sqrt(weights[axis]) if weights else 1.0
    pairs = f"select a.id as lo, b.id as hi, {cmp_sql(d, weights=weights)} as cmp from q a join p b on b.x{axis} between a.least_ and a.most_ and a.id < b.id"
    return (
        f"with p as ({fixture_duck(fix)}), s as (select *, {lags} from p), c as (select {near} as c from s where y0 is not null order by c limit {k}), "
        f"r as (select sqrt(max(c)) / {root} * 1.000000001 as r from c), q as (select p.*, x{axis} - r as least_, x{axis} + r as most_ from p, r) {top_sql(pairs, k)}"
    )


def nearest_sql(fix: str, d: int) -> str:
    return f"with p as ({fixture_duck(fix)}), n as (select a.id as id, b.id as nn_id, {cmp_sql(d)} as cmp, row_number() over (partition by a.id order by {cmp_sql(d)}, b.id) as r from p a join p b on a.id <> b.id)"


def points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return fixture(spark, sf_dir, name)


def bare(df: DataFrame) -> DataFrame:
    return df.select("id", *coords(df))


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


# -- by method ----------------------------------------------------------------------------------------------------

for _m in M.METHODS:
    add(f"cp_{_m}", lambda s, d, m=_m: M.CpPlan(points(s, d, "customers"), K, method=m).build(), brute_sql("customers", 2))

# -- by parameter -------------------------------------------------------------------------------------------------

add("cp_k1", lambda s, d: M.closest_pair(bare(points(s, d, "customers"))), brute_sql("customers", 2, 1))
add("cp_k_gt_tau", lambda s, d: M.CpPlan(points(s, d, "customers"), 100, method="layers", tau=10).build(), brute_sql("customers", 2, 100))
add("cp_k_gt_np", lambda s, d: M.CpPlan(points(s, d, "customers"), 1_400, method="closure").build(), brute_sql("customers", 2, 1_400))
add("cp_duplicates", lambda s, d: M.CpPlan(points(s, d, "parts"), 50, method="closure").build(), brute_sql("parts", 2, 50))
add("cp_manhattan", lambda s, d: M.CpPlan(points(s, d, "customers"), K, Metric.manhattan()).build(), brute_sql("customers", 2, K, "manhattan"))
add("cp_chebyshev", lambda s, d: M.CpPlan(points(s, d, "customers"), K, Metric.chebyshev(), "closure").build(), brute_sql("customers", 2, K, "chebyshev"))
add("cp_minkowski3", lambda s, d: M.CpPlan(points(s, d, "customers"), K, Metric.minkowski(3)).build(), brute_sql("customers", 2, K, "minkowski3"))
TRIP_WEIGHTS = (1.0, 1.0, 1.0, 1.0, 40.0)
add("cp_weighted_trip", lambda s, d: M.CpPlan(cut(bare(points(s, d, "trips"))), K, Metric.weighted(list(TRIP_WEIGHTS))).build(), banded_sql("trips", 5, K, 3, TRIP_WEIGHTS))
for _d in range(2, 9):
    add(f"cp_uniform_d{_d}", lambda s, d, n=_d: M.CpPlan(points(s, d, f"uniform_d{n}"), K, method="closure" if n < 5 else "radius").build(), brute_sql(f"uniform_d{_d}", _d))
add("cp_normal_d4", lambda s, d: M.CpPlan(points(s, d, "normal_d4"), K, method="layers").build(), brute_sql("normal_d4", 4))
add("cp_mixture_d4", lambda s, d: M.CpPlan(points(s, d, "mixture_d4"), K, method="dense_tree").build(), brute_sql("mixture_d4", 4))
add("cp_embed_d4", lambda s, d: M.CpPlan(points(s, d, "embed_d4"), K, method="closure").build(), brute_sql("embed_d4", 4))
add("cp_docs", lambda s, d: M.CpPlan(points(s, d, "docs"), K).build(), banded_sql("docs", 3, K))
add("cp_events", lambda s, d: M.CpPlan(points(s, d, "event_plane"), 100).build(), banded_sql("event_plane", 2, 100))
add("cp_approx", lambda s, d: B.cp_approx(bare(points(s, d, "event_plane")), 100))

# -- nearest ------------------------------------------------------------------------------------------------------

add("all_nearest", lambda s, d: P.all_nearest(bare(points(s, d, "customers"))), nearest_sql("customers", 2) + " select id, nn_id, cmp from n where r = 1")
add("all_nearest_ties", lambda s, d: P.all_nearest(bare(points(s, d, "parts"))), nearest_sql("parts", 2) + " select id, nn_id, cmp from n where r = 1")
add("nearest_pairs", lambda s, d: P.nearest_pairs(P.all_nearest(bare(points(s, d, "customers")))), nearest_sql("customers", 2) + " select distinct least(id, nn_id) as lo, greatest(id, nn_id) as hi, cmp from n where r = 1")
add(
    "mutual_pairs",
    lambda s, d: P.mutual_pairs(cut(P.all_nearest(bare(points(s, d, "customers"))))),
    nearest_sql("customers", 2) + ", f as (select id, nn_id, cmp from n where r = 1) select a.id as lo, b.id as hi, a.cmp as cmp from f a join f b on a.nn_id = b.id and b.nn_id = a.id where a.id < b.id",
)
add(
    "reverse_nearest",
    lambda s, d: P.all_nearest(bare(points(s, d, "customers"))).groupBy(F.col("nn_id").alias("id")).agg(F.count("*").alias("n"), F.max("cmp").alias("far")),
    nearest_sql("customers", 2) + " select nn_id as id, count(*) as n, max(cmp) as far from n where r = 1 group by nn_id",
)
add("scores", lambda s, d: P.all_nearest(bare(points(s, d, "suppliers"))).select("id", F.round(F.sqrt("cmp"), 6).alias("score")), nearest_sql("suppliers", 2) + " select id, round(sqrt(cmp), 6) as score from n where r = 1")
add("knn_3", lambda s, d: P.knn(bare(points(s, d, "customers")), bare(points(s, d, "customers")), 3), nearest_sql("customers", 2) + " select id, cast(r as integer) as rank, nn_id, cmp from n where r <= 3")
add(
    "range_pairs",
    lambda s, d: B.range_pairs(bare(points(s, d, "customers")), 5_000.0),
    f"with p as ({fixture_duck('customers')}) select a.id as lo, b.id as hi, round(sqrt({cmp_sql(2)}), 6) as dist from p a join p b on a.id < b.id and {cmp_sql(2)} <= 25000000",
)
add(
    "range_query",
    lambda s, d: T.range_query(T.halving_leaves(bare(points(s, d, "customers")), CUSTOMER_ROOT), (500_000.0, 100_000.0), 90_000.0, CUSTOMER_ROOT),
    f"with p as ({fixture_duck('customers')}) select id, (x0 - 500000) * (x0 - 500000) + (x1 - 100000) * (x1 - 100000) as cmp from p where (x0 - 500000) * (x0 - 500000) + (x1 - 100000) * (x1 - 100000) <= 8100000000",
)

# -- trees --------------------------------------------------------------------------------------------------------

_BITS = "case when x = 0 then 0 else length(ltrim(bin(x), '0')) end"
add(
    "halving_leaf_depth",
    lambda s, d: T.halving_leaves(bare(points(s, d, "customers")), CUSTOMER_ROOT).select("id", "exp", "depth"),
    f"with p as (select id, cast(x0 + 131072 as bigint) as q0, cast(x1 as bigint) as q1 from ({fixture_duck('customers')})), "
    "g as (select a.id, min(greatest(xor(a.q0, b.q0), xor(a.q1, b.q1))) as x from p a join p b on a.id <> b.id group by a.id), "
    f"e as (select id, cast(greatest({_BITS} - 1, 0) as integer) as exp from g) select id, exp, cast(21 - exp as integer) as depth from e",
)


def _dense(spark: SparkSession, sf_dir: str, name: str, domain: Domain | None = None, local_cap: int = T.LOCAL_CAP) -> tuple[DataFrame, DataFrame, Domain]:
    pts = cut(bare(points(spark, sf_dir, name)))
    dom = domain or Domain.of(pts)
    return pts, cut(T.dense_tree(pts, dom, local_cap)), dom


def leaf_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points whose nearest neighbour is beyond their leaf's bound, in both trees, out of how many."""
    pts, tree, dom = _dense(spark, sf_dir, "customers", CUSTOMER_ROOT)
    nearest = cut(P.all_nearest(pts))
    out = None
    for kind, leaves in (("dense", T.dense_leaves(pts, tree, dom)), ("halving", T.halving_leaves(pts, dom))):
        bound = F.lit(2 * math.sqrt(2)) * F.pow(F.lit(2.0), F.col("exp"))
        row = leaves.join(nearest, "id").agg(F.lit(kind).alias("tree"), F.count("*").alias("n"), F.count_if(F.sqrt("cmp") > bound * (1 + 1e-12)).alias("violations"))
        out = row if out is None else out.unionByName(row)
    return out


add("leaf_bound_violations", leaf_bounds, "select t as tree, (select count(*) from customer) as n, cast(0 as bigint) as violations from (values ('dense'), ('halving')) as v(t)")


def dense_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Leaves, dense cubes that are too large, cubes outside their parent's, and grandchildren above half of a node (where centres are exact)."""
    pts, tree, dom = _dense(spark, sf_dir, "event_plane", local_cap=2_000)
    exact = cut(T.dense_tree(pts, dom))
    counts = [(T.uncovered_dense(tree).count(), T.unnested(tree, dom.quantised(pts), ["q0", "q1"]).count(), T.heavy_grandchildren(exact).count())]
    found = spark.createDataFrame(counts, "large_dense long, unnested long, heavy long")
    return tree.where("id >= 0").agg(F.count("*").alias("leaves"), F.sum("id").alias("ids")).crossJoin(F.broadcast(found))  # a row each


_PLACES = f"select min(id) as id from ({fixture_duck('event_plane')}) group by x0, x1"
add("dense_tree_checks", dense_checks, f"select count(*) as leaves, cast(sum(id) as bigint) as ids, cast(0 as bigint) as large_dense, cast(0 as bigint) as unnested, cast(0 as bigint) as heavy from ({_PLACES})")


def heights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Average and greatest leaf depth of both trees on skewed points."""
    pts, tree, dom = _dense(spark, sf_dir, "event_plane")
    dense = T.tree_stats(tree).select(F.lit("dense_cube").alias("tree"), "leaves", "avg_depth", "max_depth")
    names = ["q0", "q1"]
    first = dom.quantised(pts).groupBy(*names).agg(F.min("id").alias("id")).select("id")
    halving = T.halving_leaves(pts.join(first, "id"), dom).agg(F.lit("halving").alias("tree"), F.count("*").alias("leaves"), F.avg("depth").alias("avg_depth"), F.max("depth").alias("max_depth"))
    return dense.unionByName(halving)


add("tree_height_stats", heights)


def node_maxima(spark: SparkSession, sf_dir: str) -> DataFrame:
    pts, tree, _ = _dense(spark, sf_dir, "customers", CUSTOMER_ROOT)
    return T.node_max(tree, P.all_nearest(pts)).where("path = '0'")


add("node_max", node_maxima, nearest_sql("customers", 2) + " select '0' as path, max(cmp) as max_cmp from n where r = 1")

# -- layers -------------------------------------------------------------------------------------------------------

_HOT = nearest_sql("customers", 2) + ", f as (select id, nn_id, cmp from n where r = 1), g as (select max(cmp) as g from (select cmp, row_number() over (order by cmp) as i, count(*) over () as n from f) where i <= greatest(1, least(100, n // 2)))"
add("hot_threshold", lambda s, d: s.createDataFrame([(L.build_layers(bare(points(s, d, "customers")), 100).g,)], "g double"), _HOT + " select g from g")
add(
    "hot_pairs",
    lambda s, d: L.hot_pair_table(L.build_layers(bare(points(s, d, "customers")), 100)),
    _HOT + " select distinct least(id, nn_id) as lo, greatest(id, nn_id) as hi, cmp from f, g where cmp <= g",
)


def layer_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = L.build_layers(bare(points(spark, sf_dir, "customers")), 50)
    return L.constraints(state.objects, state.floors, state.g, state.metric)


add("layer_constraints", layer_checks, "select true as floors_halve, true as tails_halve, cast(0 as bigint) as below_floor, true as last_is_g")


def layer_floors(spark: SparkSession, sf_dir: str) -> DataFrame:
    pts = cut(bare(points(spark, sf_dir, "event_plane")))
    state = L.build_layers(pts, 100)
    return L.floor_violations(state.objects, state.floors, P.all_nearest(pts)).agg(F.count("*").alias("violations"), F.lit(state.n).cast("long").alias("n"))


add("layer_floor_violations", layer_floors, "select cast(0 as bigint) as violations, count(*) as n from events")


def layer_cell_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recount of the layer grids: own members over all layers, and later members in the first grid plus its own."""
    state = L.build_layers(bare(points(spark, sf_dir, "customers")), 100)
    cells = cut(L.layer_cells(state.objects, list(state.floors), state.metric))
    return cells.agg(F.sum("n_own").alias("own"), F.sum(F.when(F.col("layer") == 1, F.col("n_own") + F.col("n_later"))).alias("first"))


add("layer_cells_counts", layer_cell_counts, "select count(*) as own, count(*) as first from customer")

# -- scenarios ----------------------------------------------------------------------------------------------------

add("bookings_k2", lambda s, d: M.CpPlan(cut(bare(points(s, d, "bookings"))), 2).build(), banded_sql("bookings", 3, 2, 1))
add("assembly_matching", lambda s, d: M.greedy_matching(points(s, d, "parts")))
_USERS_SPARK = "select user_id as id, cast(sum(cast(round(value * 100) as bigint)) as double) as x0, cast(count(*) * 1000 as double) as x1 from {events} group by user_id"
_USERS = _USERS_SPARK.replace("{events}", "events")


def event_partners(spark: SparkSession, sf_dir: str) -> DataFrame:
    users = spark.sql(_USERS_SPARK, events=spark.read.parquet(f"{sf_dir}/events.parquet"))
    return M.CpPlan(cut(users), K).build()


add("event_partners", event_partners, f"with p as ({_USERS}) {top_sql(f'select a.id as lo, b.id as hi, {cmp_sql(2)} as cmp from p a join p b on a.id < b.id', K)}")


def by_sql(fix: str, d: int, k: int, group: str) -> str:
    return (
        f"with p as ({fixture_duck(fix)}), n as (select a.{group} as g, a.id as lo, b.id as hi, {cmp_sql(d)} as cmp, row_number() over (partition by a.{group} order by {cmp_sql(d)}, a.id, b.id) as r "
        f"from p a join p b on a.{group} = b.{group} and a.id < b.id) select g as {group}, cast(r as integer) as rank, lo, hi, round(sqrt(cmp), 6) as dist from n where r <= {k}"
    )


add("ticks_similar", lambda s, d: P.cp_by(cut(points(s, d, "ticks")), "grp", 3), by_sql("ticks", 2, 3, "grp"))


def five_minutes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, other, gap): to each user the other whose events came closest in value within the last five minutes of one of the user's events.

    A task holds an hour and the five minutes before it; an event is there once, or twice where it is near the end of an hour.
    """
    ev = points(spark, sf_dir, "event_plane").where("grp is not null and x0 is not null and x1 is not null").select("grp", "x0", "x1")
    hours = F.sequence(F.floor(F.col("x1") / P.HOUR), F.floor((F.col("x1") + P.LAST) / P.HOUR))
    met = ev.withColumn("hour", F.explode(hours)).groupBy("hour").applyInPandas(P.closest_of_last, "id long, gap double, other long")
    return met.groupBy("id").agg(F.min(F.struct("gap", "other")).alias("m")).select("id", "m.other", "m.gap")


add(
    "user_five_minutes",
    five_minutes,
    f"with p as ({fixture_duck('event_plane')}), m as (select a.grp as id, b.grp as other, abs(a.x0 - b.x0) as gap, row_number() over (partition by a.grp order by abs(a.x0 - b.x0), b.grp) as r "
    "from p a join p b on b.x1 between a.x1 - 5 and a.x1 and a.grp <> b.grp) select id, other, gap from m where r = 1",
)
add(
    "outlier_scores",
    lambda s, d: P.all_nearest(bare(points(s, d, "customers"))).orderBy(F.desc("cmp"), "id").limit(10).select("id", F.round(F.sqrt("cmp"), 6).alias("score")),
    nearest_sql("customers", 2) + " select id, round(sqrt(cmp), 6) as score from n where r = 1 order by cmp desc, id limit 10",
)
add(
    "single_link",
    lambda s, d: M.single_link(bare(points(s, d, "suppliers")), 40_000.0),
    f"with recursive p as ({fixture_duck('suppliers')}), e as (select a.id as a, b.id as b from p a join p b on {cmp_sql(2)} <= 1600000000), "
    "r as (select a, b from e union select r.a, e.b from r join e on r.b = e.a) select a as id, min(b) as cluster from r group by a",
)
add("cp_by_nation", lambda s, d: P.cp_by(points(s, d, "customers"), "grp", 3), by_sql("customers", 2, 3, "grp"))
add("cp_by_segment", lambda s, d: P.cp_by(points(s, d, "customers"), "tag", 3), by_sql("customers", 2, 3, "tag"))
add("cp_cross_label", lambda s, d: M.cross_tag(points(s, d, "embed_d4"), K), brute_sql("embed_d4", 4, K, extra=" and a.tag <> b.tag"))
add("cp_same_label", lambda s, d: M.cross_tag(points(s, d, "embed_d4"), K, same=True), brute_sql("embed_d4", 4, K, extra=" and a.tag = b.tag"))
add(
    "cp_two_sets",
    lambda s, d: P.bichromatic(bare(points(s, d, "customers")), bare(points(s, d, "suppliers")), K).orderBy("cmp", "a_id", "b_id").limit(K),
    f"select a.id as a_id, b.id as b_id, {cmp_sql(2)} as cmp from ({fixture_duck('customers')}) a, ({fixture_duck('suppliers')}) b order by cmp, a_id, b_id limit {K}",
)
