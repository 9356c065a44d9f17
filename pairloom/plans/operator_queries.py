"""Registered queries of the operators around the methods: sources, filters, joins, aggregates, windows, sets, functions, user functions."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cubes import Domain, bit_length, morton
from ..functions.udf import closest_dist, closest_table, morton_code, register_sql, register_udtf
from ..operators import pairs as P
from ..operators import relational as O
from ..sources.points import PointSpec, array_points, fixture_duck, in_box, load, load_text, reject_bad, tagged, to_points, uniform
from .methods import cross_tag
from .pair_queries import bare, cmp_sql, points
from .scratch import cut, shared_dir

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
col = F.col


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def t(name: str, *cols: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: load(s, d, name, list(cols) or None)


def on(name: str, f: Callable[[DataFrame], DataFrame], *cols: str) -> Query:
    """A query over one table."""
    return lambda s, d: f(load(s, d, name, list(cols) or None))


def on2(a: str, b: str, f: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
    return lambda s, d: f(load(s, d, a), load(s, d, b))


def cents(c: str, engine: str = "spark") -> Any:
    return F.round(col(c) * 100).cast("long")


_CENTS = "cast(round({0} * 100) as bigint)".format

# -- sources, projection, filters ---------------------------------------------------------------------------------

add("scan_parquet", t("supplier", "s_suppkey", "s_nationkey", "s_acctbal"), "select s_suppkey, s_nationkey, s_acctbal from supplier")


def via_text(fmt: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = f"{shared_dir(spark).rstrip('/')}/text-{uuid.uuid4().hex}"
        ev = load(spark, sf_dir, "events", ["event_id", "user_id", "event_type", "value"])
        w = ev.write.option("header", True) if fmt == "csv" else ev.write
        w.format(fmt).save(path)
        return load_text(spark, path, "event_id long, user_id long, event_type string, value double", fmt)

    return run


for _f in ("csv", "json", "orc"):
    add(f"scan_{_f}", via_text(_f), "select event_id, user_id, event_type, value from events")


def bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bucketed table joined to another on the bucket key."""
    name = f"points_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark).rstrip('/')}/{name}"
    load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).write.bucketBy(4, "c_custkey").option("path", path).saveAsTable(name)
    return spark.table(name).join(load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), col("c_custkey") == col("o_custkey")).groupBy("c_nationkey").agg(F.count("*").alias("n"))


add("sink_bucketed", bucketed, "select c_nationkey, count(*) as n from customer join orders on c_custkey = o_custkey group by c_nationkey")
add("points_project", on("customer", lambda c: to_points(c, PointSpec("c_custkey", ("c_acctbal", "c_nationkey"), tag="c_mktsegment"))), "select c_custkey as id, c_acctbal as x0, cast(c_nationkey as double) as x1, c_mktsegment as tag from customer")
add(
    "points_valid",
    lambda s, d: reject_bad(load(s, d, "events").select(col("event_id").alias("id"), F.when(col("event_id") % 10 != 0, col("value")).alias("x0"), F.log(col("value") - 1).alias("x1")))[0].select("id"),
    "select event_id as id from events where event_id % 10 <> 0 and value > 1",
)
add(
    "points_rejected",
    lambda s, d: reject_bad(load(s, d, "events").select(col("event_id").alias("id"), F.when(col("event_id") % 10 != 0, col("value")).alias("x0")))[1].select("id"),
    "select event_id as id from events where event_id % 10 = 0",
)
add("points_array", on("embeddings", lambda e: array_points(e, "vec_id", "embedding", 2)), "select vec_id as id, cast(embedding[1] as double) as x0, cast(embedding[2] as double) as x1 from embeddings")
add("filter_box", lambda s, d: in_box(to_points(load(s, d, "events"), PointSpec("event_id", ("value", "user_id"))), (10.0, 5.0), (20.0, 60.0)), "select event_id as id, value as x0, cast(user_id as double) as x1 from events where value between 10 and 20 and user_id between 5 and 60")
add("filter_tag", lambda s, d: tagged(to_points(load(s, d, "events"), PointSpec("event_id", ("value",), tag="event_type")), ["click", "view"]), "select event_id as id, value as x0, event_type as tag from events where event_type in ('click', 'view')")
add("filter_like", on("part", lambda p: p.where(col("p_type").like("%E%") & col("p_name").rlike("[0-3]$")).select("p_partkey")), "select p_partkey from part where p_type like '%E%' and regexp_matches(p_name, '[0-3]$')")
add(
    "pairs_cross_tag",
    lambda s, d: cross_tag(points(s, d, "customers"), 10),
    f"with p as ({fixture_duck('customers')}) select cast(row_number() over (order by cmp, lo, hi) as integer) as rank, lo, hi, round(sqrt(cmp), 6) as dist from (select a.id as lo, b.id as hi, {cmp_sql(2)} as cmp from p a join p b on a.id < b.id and a.tag <> b.tag order by 3, 1, 2 limit 10)",
)
add(
    "pairs_max_dist",
    lambda s, d: P.place_pairs(points(s, d, "customers"), 12_000.0, extra=col("a.grp") != col("b.grp"), tags=("grp",)),
    f"with p as ({fixture_duck('customers')}) select a.id as lo, b.id as hi, {cmp_sql(2)} as cmp from p a join p b on a.id < b.id and a.grp <> b.grp and {cmp_sql(2)} <= 144000000",
)

# -- joins --------------------------------------------------------------------------------------------------------

_P = f"p as ({fixture_duck('customers')})"
add("join_grid", lambda s, d: P.grid_join(bare(points(s, d, "customers")), bare(points(s, d, "suppliers")), 30_000.0), f"with {_P}, q as ({fixture_duck('suppliers')}) select a.id as a_id, b.id as b_id, {cmp_sql(2)} as cmp from p a join q b on {cmp_sql(2)} <= 900000000")
add("join_broadcast", on2("lineitem", "nation", lambda l, n: O.small_join(l.select("l_orderkey", (col("l_suppkey") % 25).alias("n_nationkey")), n, "n_nationkey").groupBy("n_name").agg(F.count("*").alias("n"))), "select n_name, count(*) as n from lineitem join nation on l_suppkey % 25 = n_nationkey group by n_name")
add("join_shuffle_hash", on2("orders", "customer", lambda o, c: o.join(c.hint("shuffle_hash"), col("o_custkey") == col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))), "select c_mktsegment, count(*) as n from orders join customer on o_custkey = c_custkey group by 1")
add("join_sort_merge", on2("lineitem", "orders", lambda l, o: l.hint("merge").join(o, col("l_orderkey") == col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))), "select o_orderstatus, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1")
add("join_salted", on2("events", "events", lambda a, b: O.salted_join(a.select("event_type", "event_id"), b.groupBy("event_type").agg(F.max("event_id").alias("last")), "event_type", 8).groupBy("event_type", "last").agg(F.count("*").alias("n"))), "select event_type, max(event_id) as last, count(*) as n from events group by 1")
add("join_theta", on("supplier", lambda s: s.alias("a").join(s.alias("b"), (col("a.s_suppkey") < col("b.s_suppkey")) & (col("a.s_nationkey") > col("b.s_nationkey"))).groupBy(col("a.s_suppkey").alias("s_suppkey")).agg(F.count("*").alias("n"))), "select a.s_suppkey, count(*) as n from supplier a join supplier b on a.s_suppkey < b.s_suppkey and a.s_nationkey > b.s_nationkey group by 1")
add(
    "join_range",
    lambda s, d: O.band_join(load(s, d, "orders").select(col("o_orderkey").alias("id"), cents("o_totalprice").cast("double").alias("v")), load(s, d, "customer").select(col("c_custkey").alias("id"), cents("c_acctbal").cast("double").alias("v")), "v", 500.0).groupBy("a_id").agg(F.count("*").alias("n")),
    f"select o_orderkey as a_id, count(*) as n from orders join customer on abs({_CENTS('o_totalprice')} - {_CENTS('c_acctbal')}) <= 500 group by 1",
)
add(
    "join_interval",
    lambda s, d: O.interval_join(O.kind(load(s, d, "events"), "click"), O.kind(load(s, d, "events"), "purchase"), 60, 600).select("a_id", "b_id"),
    "select a.event_id as a_id, b.event_id as b_id from events a join events b on a.event_type = 'click' and b.event_type = 'purchase' and epoch_us(b.ts) between epoch_us(a.ts) - 60000000 and epoch_us(a.ts) + 600000000",
)
add(
    "join_asof",
    lambda s, d: O.asof_join(load(s, d, "events").where("event_type = 'error'"), load(s, d, "events").where("event_type = 'view'"), "user_id", "ts", "event_id").select("event_id", col("right_event_id").alias("view_id")),
    "select a.event_id, (select max(b.event_id) from events b where b.user_id = a.user_id and b.event_type = 'view' and b.ts <= a.ts) as view_id from events a where a.event_type = 'error'",
)
add("join_semi", on2("customer", "orders", lambda c, o: c.join(o, col("c_custkey") == col("o_custkey"), "left_semi").select("c_custkey")), "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey)")
add("join_anti", on2("customer", "orders", lambda c, o: c.join(o, col("c_custkey") == col("o_custkey"), "left_anti").select("c_custkey")), "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
add("join_left", on2("customer", "orders", lambda c, o: c.join(o, col("c_custkey") == col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))), "select c_custkey, count(o_orderkey) as n from customer left join orders on o_custkey = c_custkey group by 1")
add("join_right", on2("supplier", "nation", lambda s, n: s.join(n, col("s_nationkey") == col("n_nationkey"), "right").groupBy("n_name").agg(F.count("s_suppkey").alias("n"))), "select n_name, count(s_suppkey) as n from supplier right join nation on s_nationkey = n_nationkey group by 1")
add("join_full", on2("customer", "supplier", lambda c, s: c.select("c_custkey").join(s.select((col("s_suppkey") * 7).alias("k")), col("c_custkey") == col("k"), "full").agg(F.count("*").alias("n"), F.count("k").alias("k"), F.count("c_custkey").alias("c"))), "select count(*) as n, count(k) as k, count(c_custkey) as c from customer full join (select s_suppkey * 7 as k from supplier) on c_custkey = k")
add("join_cross", on2("region", "nation", lambda r, n: r.crossJoin(n).select("r_name", "n_name")), "select r_name, n_name from region cross join nation")
add("join_star", lambda s, d: points(s, d, "trips").agg(F.count("*").alias("n"), F.sum(col("x0") + col("x2")).alias("sum_nations")), f"select count(*) as n, sum(x0 + x2) as sum_nations from ({fixture_duck('trips')})")
add("join_lateral", lambda s, d: O.lateral_top(s, load(s, d, "nation"), load(s, d, "customer")), "select n_name, c_custkey, cents from (select n_name, c_custkey, cast(round(c_acctbal * 100) as bigint) as cents, row_number() over (partition by n_nationkey order by c_acctbal desc, c_custkey) as r from nation join customer on n_nationkey = c_nationkey) where r <= 2")

# -- aggregates ---------------------------------------------------------------------------------------------------

add("agg_hash", on("lineitem", lambda l: l.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(cents("l_extendedprice")).alias("cents"), F.max("l_quantity").alias("most")), "l_returnflag", "l_linestatus", "l_extendedprice", "l_quantity"), f"select l_returnflag, l_linestatus, count(*) as n, cast(sum({_CENTS('l_extendedprice')}) as bigint) as cents, max(l_quantity) as most from lineitem group by 1, 2")
add("agg_sort", on("orders", lambda o: o.groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_set("o_orderstatus")), ",").alias("kinds"))), "select o_custkey, array_to_string(list_sort(list(distinct o_orderstatus)), ',') as kinds from orders group by 1")
add("agg_distinct", on("events", lambda e: e.groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.countDistinct("user_id", "event_id").alias("pairs"))), "select event_type, count(distinct user_id) as users, count(distinct (user_id, event_id)) as pairs from events group by 1")
add("agg_approx_distinct", on("events", lambda e: e.groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))))
_FLAGS = "count(*) as n from lineitem group by"
add("agg_rollup", on("lineitem", lambda l: l.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))), f"select l_returnflag, l_linestatus, {_FLAGS} rollup (l_returnflag, l_linestatus)")
add("agg_cube", on("lineitem", lambda l: l.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))), f"select l_returnflag, l_linestatus, {_FLAGS} cube (l_returnflag, l_linestatus)")
add("agg_grouping_sets", lambda s, d: s.sql("select l_returnflag, l_linestatus, count(*) as n from {l} group by grouping sets ((l_returnflag), (l_linestatus), ())", l=load(s, d, "lineitem")), f"select l_returnflag, l_linestatus, {_FLAGS} grouping sets ((l_returnflag), (l_linestatus), ())")
for _n, _r in (("upper", "floor(count(*) over (partition by c_nationkey) / 2.0)"), ("lower", "ceil(count(*) over (partition by c_nationkey) / 2.0) - 1")):
    add(f"agg_{_n}_median", lambda s, d, up=_n == "upper": O.exact_median(load(s, d, "customer"), "c_nationkey", cents("c_acctbal"), up), f"select c_nationkey, c as median from (select c_nationkey, {_CENTS('c_acctbal')} as c, row_number() over (partition by c_nationkey order by {_CENTS('c_acctbal')}) - 1 as i, {_r} as m from customer) where i = m")
add("agg_percentile", on("orders", lambda o: o.groupBy("o_orderstatus").agg(F.percentile(cents("o_totalprice"), 0.25).alias("q1"), F.median(cents("o_totalprice")).alias("q2"))), f"select o_orderstatus, quantile_cont({_CENTS('o_totalprice')}, 0.25) as q1, median({_CENTS('o_totalprice')}) as q2 from orders group by 1")
add("agg_percentile_approx", on("orders", lambda o: o.groupBy("o_orderstatus").agg(F.percentile_approx("o_totalprice", 0.5, 10_000).alias("q2"))))
add("agg_kll", on("orders", lambda o: o.groupBy("o_orderstatus").agg(F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(o_totalprice), 0.5)").alias("q2"))))
add("agg_argmin", on("orders", lambda o: o.groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"))), "select o_custkey, o_orderkey as cheapest from (select *, row_number() over (partition by o_custkey order by o_totalprice, o_orderkey) as r from orders) where r = 1")
add("agg_log2_histogram", on("events", lambda e: O.dyadic_histogram(e, cents("value"))), "select cast(length(ltrim(bin(c), '0')) - 1 as integer) as u, count(*) as n from (select cast(round(value * 100) as bigint) as c from events) where c > 0 group by 1")
add("agg_filter", on("events", lambda e: e.groupBy("user_id").agg(F.count_if(col("event_type") == "click").alias("clicks"), F.sum(F.when(col("event_type") == "purchase", cents("value")).otherwise(0)).alias("spent")).where("clicks > 3")), f"select user_id, count(*) filter (where event_type = 'click') as clicks, cast(sum(case when event_type = 'purchase' then {_CENTS('value')} else 0 end) as bigint) as spent from events group by 1 having clicks > 3")
add("agg_pivot", on("events", lambda e: e.groupBy(F.to_date("ts").cast("string").alias("day")).pivot("event_type", ["click", "view", "purchase"]).agg(F.count(F.lit(1))).na.fill(0)), "select cast(cast(ts as date) as varchar) as day, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as \"view\", count(*) filter (where event_type = 'purchase') as purchase from events group by 1")
add("heavy_cells", lambda s, d: O.heavy_cells(bare(points(s, d, "event_plane")), 1024.0, 20), f"select cast(floor(x0 / 1024) as bigint) as c0, cast(floor(x1 / 1024) as bigint) as c1, count(*) as n from ({fixture_duck('event_plane')}) group by 1, 2 having count(*) > 20")
add("agg_min_sketch", on("events", lambda e: e.agg(F.length(F.count_min_sketch("user_id", F.lit(0.01), F.lit(0.95), F.lit(1))).alias("bytes"))))

# -- windows, order, sets -----------------------------------------------------------------------------------------

# windows are functions: they need a session, which imports do not have
_W = lambda: W.partitionBy("o_orderstatus").orderBy("o_custkey")
_U = lambda: W.partitionBy("o_orderstatus").orderBy("o_custkey", "o_orderkey")
_OW, _OU = "partition by o_orderstatus order by o_custkey", "partition by o_orderstatus order by o_custkey, o_orderkey"
add(
    "win_rank",
    on("orders", lambda o: o.select("o_orderkey", F.rank().over(_W()).alias("r"), F.dense_rank().over(_W()).alias("dr"), F.row_number().over(_U()).alias("rn"), F.ntile(4).over(_U()).alias("q"), F.round(F.percent_rank().over(_W()), 9).alias("pr"), F.round(F.cume_dist().over(_W()), 9).alias("cd"))),
    f"select o_orderkey, cast(rank() over ({_OW}) as integer) as r, cast(dense_rank() over ({_OW}) as integer) as dr, cast(row_number() over ({_OU}) as integer) as rn, cast(ntile(4) over ({_OU}) as integer) as q, round(percent_rank() over ({_OW}), 9) as pr, round(cume_dist() over ({_OW}), 9) as cd from orders",
)
_E = lambda: W.partitionBy("user_id").orderBy("event_id")
_EW = "partition by user_id order by event_id"
_ALL = lambda: _E().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
add(
    "win_lag_lead",
    on("events", lambda e: e.select("event_id", F.lag("value").over(_E()).alias("before"), F.lead("value", 2).over(_E()).alias("after"), F.first("event_id").over(_ALL()).alias("f"), F.last("event_id").over(_ALL()).alias("l"), F.nth_value("event_id", 2).over(_ALL()).alias("second"))),
    f"select event_id, lag(value) over ({_EW}) as before, lead(value, 2) over ({_EW}) as after, first_value(event_id) over w as f, last_value(event_id) over w as l, nth_value(event_id, 2) over w as second from events window w as ({_EW} rows between unbounded preceding and unbounded following)",
)
add("win_rows", on("events", lambda e: e.select("event_id", F.sum(cents("value")).over(_E().rowsBetween(-9, 0)).alias("last_ten"))), f"select event_id, cast(sum({_CENTS('value')}) over ({_EW} rows between 9 preceding and current row) as bigint) as last_ten from events")
add(
    "win_range",
    on("events", lambda e: e.withColumn("us", F.unix_micros(col("ts").cast("timestamp"))).select("event_id", F.sum(cents("value")).over(W.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)).alias("day_sum"))),
    f"select event_id, cast(sum({_CENTS('value')}) over (partition by user_id order by epoch_us(ts) range between 86400000000 preceding and current row) as bigint) as day_sum from events",
)
add("sort_limit", on("orders", lambda o: o.orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20).select("o_orderkey")), "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 20 offset 10")
add("topk", on("orders", lambda o: o.orderBy("o_totalprice", "o_orderkey").limit(15).select("o_orderkey", "o_totalprice")), "select o_orderkey, o_totalprice from orders order by o_totalprice, o_orderkey limit 15")
add("topk_ties", on("part", lambda p: O.top_with_ties(p.select("p_partkey", "p_size"), "p_size", 10)), "select p_partkey, p_size from (select p_partkey, p_size, rank() over (order by p_size) as r from part) where r <= 10")
add("topk_by", on("customer", lambda c: O.top_by(c, "c_nationkey", [F.desc("c_acctbal"), col("c_custkey")], 3).select("c_nationkey", "c_custkey")), "select c_nationkey, c_custkey from (select *, row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey) as r from customer) where r <= 3")
add("set_union", on2("customer", "supplier", lambda c, s: c.select(col("c_nationkey").alias("k"), col("c_mktsegment").alias("tag")).unionByName(s.select(col("s_nationkey").alias("k")), allowMissingColumns=True).distinct()), "select c_nationkey as k, c_mktsegment as tag from customer union select s_nationkey, null from supplier")
add("set_intersect", on2("customer", "supplier", lambda c, s: c.select(col("c_nationkey").alias("k")).intersectAll(s.select(col("s_nationkey").alias("k")))), "select c_nationkey as k from customer intersect all select s_nationkey from supplier")
add("set_except", on2("customer", "supplier", lambda c, s: c.select(col("c_nationkey").alias("k")).exceptAll(s.select(col("s_nationkey").alias("k")))), "select c_nationkey as k from customer except all select s_nationkey from supplier")

# -- functions ----------------------------------------------------------------------------------------------------

add(
    "fn_math",
    on("part", lambda p: p.select("p_partkey", F.floor(F.log2(col("p_size"))).alias("u"), F.ceil(col("p_retailprice")).alias("c"), F.round(F.sqrt(col("p_retailprice")), 6).alias("r"), F.pow(col("p_size"), 2).alias("sq"), F.greatest(col("p_size"), F.lit(20)).alias("g"), F.least(col("p_size"), F.lit(20)).alias("l"), F.round(F.hypot(col("p_size"), F.lit(3)), 6).alias("h"))),
    "select p_partkey, cast(floor(log2(p_size)) as bigint) as u, cast(ceil(p_retailprice) as bigint) as c, round(sqrt(p_retailprice), 6) as r, pow(p_size, 2) as sq, greatest(p_size, 20) as g, least(p_size, 20) as l, round(sqrt(p_size * p_size + 9), 6) as h from part",
)
add(
    "fn_bits",
    on("orders", lambda o: o.select("o_orderkey", F.shiftright("o_orderkey", 3).alias("a"), F.shiftleft("o_orderkey", 2).alias("b"), col("o_orderkey").bitwiseXOR(col("o_custkey")).alias("x"), F.bit_count(col("o_orderkey")).alias("n"), bit_length(col("o_orderkey")).alias("len"), F.bin("o_custkey").alias("bin"))),
    "select o_orderkey, o_orderkey >> 3 as a, o_orderkey << 2 as b, xor(o_orderkey, o_custkey) as x, cast(bit_count(o_orderkey) as integer) as n, cast(case when o_orderkey = 0 then 0 else length(ltrim(bin(o_orderkey), '0')) end as integer) as len, case when o_custkey = 0 then '0' else ltrim(bin(o_custkey), '0') end as bin from orders",
)
add("fn_string", on("customer", lambda c: c.select("c_custkey", F.concat_ws("-", "c_mktsegment", F.substring("c_name", 1, 4)).alias("s"), F.length("c_name").alias("n"), F.regexp_extract("c_name", r"(\d+)", 1).alias("digits"), F.upper("c_name").alias("u"))), r"select c_custkey, concat_ws('-', c_mktsegment, substr(c_name, 1, 4)) as s, cast(length(c_name) as integer) as n, regexp_extract(c_name, '(\d+)', 1) as digits, upper(c_name) as u from customer")
add("fn_md5_uniform", lambda s, d: s.sql(f"select c_custkey as id, {uniform('c_custkey', 0, 'spark')} as u from {{c}}", c=load(s, d, "customer")), f"select c_custkey as id, {uniform('c_custkey', 0, 'duckdb')} as u from customer")
add(
    "fn_date",
    on("orders", lambda o: o.select("o_orderkey", F.unix_micros(col("o_orderdate").cast("timestamp")).alias("us"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.datediff(col("o_orderdate"), F.to_date(F.lit("1992-01-01"))).alias("days"), F.date_format(col("o_orderdate") + F.expr("interval 36 hours"), "yyyy-MM-dd HH").alias("later"))),
    "select o_orderkey, epoch_us(o_orderdate) as us, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as m, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as integer) as days, strftime(o_orderdate + interval 36 hours, '%Y-%m-%d %H') as later from orders",
)
add("fn_array_distance", on("embeddings", lambda e: e.select("vec_id", F.round(F.aggregate(F.zip_with("embedding", F.reverse("embedding"), lambda x, y: (x.cast("double") - y.cast("double")) ** 2), F.lit(0.0), lambda a, x: a + x), 6).alias("q"))), "select vec_id, round(list_sum(list_transform(range(1, 65), lambda i: pow(cast(embedding[i] as double) - cast(embedding[65 - i] as double), 2))), 6) as q from embeddings")
add("fn_array_slice", on("embeddings", lambda e: e.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.round(F.element_at(F.sort_array("embedding"), 1).cast("double"), 6).alias("low"), F.size(F.slice("embedding", 1, 8)).alias("n"))), "select vec_id, cast(len(list_filter(embedding, lambda x: x > 0)) as integer) as pos, round(cast(list_sort(embedding)[1] as double), 6) as low, cast(len(embedding[1:8]) as integer) as n from embeddings")
add("fn_array_explode", on("embeddings", lambda e: e.select("vec_id", F.posexplode(F.slice("embedding", 1, 3)).alias("i", "v")).groupBy("i").agg(F.count("*").alias("n"))), "select cast(i as integer) as i, count(*) as n from embeddings, (select unnest([0, 1, 2]) as i) group by 1")
add("fn_map_distance", on("part", lambda p: O.map_distance(p)), "select p_partkey, cast(abs(p_size - 10) + abs(cast(floor(p_retailprice) as bigint) - 1000) + 1 as bigint) as dist from part")
add("fn_json", on("events", lambda e: e.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long").getField("k").alias("k2"), F.to_json(F.struct("user_id")).alias("j"))), "select event_id, cast(props->>'$.k' as bigint) as k, cast(props->>'$.k' as bigint) as k2, '{\"user_id\":' || user_id || '}' as j from events")
add("fn_cond", on("events", lambda e: e.select("event_id", F.coalesce(F.nullif(col("event_type"), F.lit("view")), F.lit("none")).alias("kind"), F.when(col("value") > 50, "high").otherwise("low").alias("level"), F.expr("try_cast(event_type as int)").alias("bad"), col("value").cast("decimal(12,2)").cast("double").alias("dec"))), "select event_id, coalesce(nullif(event_type, 'view'), 'none') as kind, case when value > 50 then 'high' else 'low' end as level, try_cast(event_type as integer) as bad, cast(cast(value as decimal(12,2)) as double) as dec from events")

# -- text-derived points ------------------------------------------------------------------------------------------

add("text_points_conversations", on("conversations", lambda c: c.groupBy(col("conv_id").alias("id")).agg(F.count("*").cast("double").alias("x0"), F.sum(F.length("text")).cast("double").alias("x1"))), "select conv_id as id, cast(count(*) as double) as x0, cast(sum(length(text)) as double) as x1 from conversations group by 1")
add("text_points_pages", on("pages", lambda p: p.select(col("page_id").alias("id"), F.length("html").cast("double").alias("x0"), (F.length("html") - F.length(F.replace("html", F.lit("<"), F.lit("")))).cast("double").alias("x1"))), "select page_id as id, cast(length(html) as double) as x0, cast(length(html) - length(replace(html, '<', '')) as double) as x1 from pages")
add("text_points_labels", on2("documents", "labels", lambda d, l: d.join(l, "doc_id").groupBy("quality").agg(F.count("*").alias("n"))), "select quality, count(*) as n from documents join labels using (doc_id) group by 1")
add(
    "text_points_probe",
    lambda s, d: P.bichromatic(cut(load(s, d, "documents").select(col("doc_id").alias("id"), F.length("text").cast("double").alias("x0"))), cut(load(s, d, "benchmark").select(col("item_id").alias("id"), F.length("text").cast("double").alias("x0"))), 10).orderBy("cmp", "a_id", "b_id").limit(10),
    "select d.doc_id as a_id, b.item_id as b_id, pow(cast(length(d.text) as double) - length(b.text), 2) as cmp from documents d, benchmark b order by 3, 1, 2 limit 10",
)

# -- user functions -----------------------------------------------------------------------------------------------


def with_udf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Morton codes by a vectorised user function, held against the column expression."""
    pts = points(spark, sf_dir, "customers")
    dom = Domain((-131072.0, 0.0), 1.0, 21)
    q = dom.quantised(pts)
    return q.select("id", morton_code("q0", "q1").alias("code"), F.shiftright(morton(["q0", "q1"], 21)[0], 62 - 42).alias("expr")).select("id", "code", (col("code") == col("expr")).alias("same"))


_SPREAD = lambda q: " | ".join(f"((({q} >> {b}) & 1) << {2 * b})" for b in range(21))
add("udf_morton", with_udf, f"with p as (select id, cast(x0 + 131072 as bigint) as q0, cast(x1 as bigint) as q1 from ({fixture_duck('customers')})) select id, (({_SPREAD('q0')}) << 1) | ({_SPREAD('q1')}) as code, true as same from p")
_GROUP = f"with p as ({fixture_duck('customers')}), n as (select a.grp as grp, min({cmp_sql(2)}) as cmp from p a join p b on a.grp = b.grp and a.id < b.id group by 1)"
add("udaf_closest", lambda s, d: points(s, d, "customers").groupBy("grp").agg(closest_dist("x0", "x1").alias("dist")), _GROUP + " select grp, sqrt(cmp) as dist from n")
add("grouped_map_cp", lambda s, d: points(s, d, "customers").groupBy("grp").applyInPandas(closest_table, "grp int, lo long, hi long, cmp double"), f"with p as ({fixture_duck('customers')}) select grp, lo, hi, cmp from (select a.grp as grp, a.id as lo, b.id as hi, {cmp_sql(2)} as cmp, row_number() over (partition by a.grp order by {cmp_sql(2)}, a.id, b.id) as r from p a join p b on a.grp = b.grp and a.id < b.id) where r = 1")


def with_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_udtf(spark)
    name = f"points_{uuid.uuid4().hex}"
    points(spark, sf_dir, "customers").select("grp", "id", "x0", "x1").createOrReplaceTempView(name)
    return spark.sql(f"select * from closest_pairs(table({name}) partition by (grp), 2)")


add("udtf_cp", with_udtf, f"with p as ({fixture_duck('customers')}) select cast(r as integer) as rank, lo, hi, cmp, grp from (select a.grp as grp, a.id as lo, b.id as hi, {cmp_sql(2)} as cmp, row_number() over (partition by a.grp order by {cmp_sql(2)}, a.id, b.id) as r from p a join p b on a.grp = b.grp and a.id < b.id) where r <= 2")


def with_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The SQL surface: a temporary function and a parameter."""
    register_sql(spark)
    a, b = points(spark, sf_dir, "customers"), points(spark, sf_dir, "suppliers")
    return spark.sql("select a.id as a_id, b.id as b_id, squared_distance(a.x0, a.x1, b.x0, b.x1) as cmp from {a} a join {b} b on a.grp = b.grp where squared_distance(a.x0, a.x1, b.x0, b.x1) <= :most", args={"most": 1.0e9}, a=a, b=b)


add("sql_cp", with_sql, f"with p as ({fixture_duck('customers')}), q as ({fixture_duck('suppliers')}) select a.id as a_id, b.id as b_id, {cmp_sql(2)} as cmp from p a join q b on a.grp = b.grp where {cmp_sql(2)} <= 1e9")
