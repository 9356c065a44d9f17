"""Registered queries over changing sets: replays of change feeds, streams drained into batches, measures of runs."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines as B
from ..operators import layers as L
from ..operators import pairs as P
from ..operators import trees as T
from ..operators.maintain import STATES
from ..sources import feed
from ..sources.points import fixture_duck, hex_int, load
from ..sources.state import load_state, save_state, table_bytes
from ..streaming import runner as R
from .pair_queries import bare, cmp_sql, points, top_sql
from .scratch import cut, shared_dir, small_broadcasts

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
STEPS = 3
K = 5


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def replay(pts: DataFrame, changes: DataFrame, k: int, tau: int = 20, method: str = "layers") -> DataFrame:
    """(step, rank, lo, hi, dist): the k closest pairs after every step of a feed, from its first arrival to its last departure.

    The state of the method is built over the first step and then follows the changes.
    """
    with small_broadcasts(pts.sparkSession):
        return replayed(pts, changes, k, tau, method)


def replayed(pts: DataFrame, changes: DataFrame, k: int, tau: int, method: str) -> DataFrame:
    """replay, as the session is set."""
    pts, changes = cut(pts), cut(changes)
    domain = T.Domain.of(pts)
    state, out = None, None
    for step in range((changes.agg(F.max("step")).first()[0] or 0) + 1):
        now = feed.net(changes.where(F.col("step") == step))
        fresh = cut(pts.join(now.where("op = 'I'").select("id"), "id", "left_semi"))
        gone = cut(now.where("op = 'D'").select("id"))
        if state is None:
            state = STATES[method](fresh, tau, domain=domain)
        else:
            state.delete(gone)
            state.insert(fresh)
        part = cut(state.query(k).select(F.lit(step).alias("step"), "rank", "lo", "hi", "dist"))
        out = part if out is None else out.unionByName(part)
    return out


def replay_sql(fix: str, come: str, leave: str, k: int = K, d: int = 2, every: str = "*") -> str:
    """``come`` and ``leave`` are a point's steps, over the fixture with seq, its place by id, and n, the number of points."""
    return (
        f"with o as (select *, row_number() over (order by id) - 1 as seq, count(*) over () as n from ({fix})), p as (select {every}, cast({come} as bigint) as come, cast({leave} as bigint) as leave from o), "
        "s as (select cast(unnest(range((select max(leave) from p) + 1)) as integer) as step), a as (select s.step, p.* from p, s where p.come <= s.step and s.step < p.leave), "
        f"n as (select a.step, a.id as lo, b.id as hi, {cmp_sql(d)} as cmp from a join a b on a.step = b.step and a.id < b.id), "
        "r as (select *, row_number() over (partition by step order by cmp, lo, hi) as r from n) "
        f"select step, cast(r as integer) as rank, lo, hi, round(sqrt(cmp), 6) as dist from r where r <= {k}"
    )


def replay_count(spark: SparkSession, sf_dir: str, fix: str, parts: int, share: tuple[int, int], method: str = "layers", tau: int = 20) -> DataFrame:
    """A count window of a share of the points, which arrive in so many parts."""
    pts = cut(points(spark, sf_dir, fix))
    n = pts.count()
    return replay(bare(pts), feed.count_window(pts, "id", n * share[0] // share[1], -(-n // parts)), K, tau, method)


def count_sql(fix: str, parts: int, share: tuple[int, int], d: int = 2) -> str:
    per, width = f"((n + {parts - 1}) // {parts})", f"((n * {share[0]}) // {share[1]})"
    return replay_sql(fixture_duck(fix), f"seq // {per}", f"(seq + {width}) // {per}", d=d)


_C = fixture_duck("customers")
_DRAW = lambda tag: f"{hex_int(f"cast(id as varchar) || '-{tag}1'", 1, 8, 'duckdb')} % {STEPS}"
add(
    "replay_random_expiry",
    lambda s, d: replay(bare(points(s, d, "customers")), feed.random_expiry(points(s, d, "customers"), STEPS), K),
    replay_sql(_C, _DRAW("come"), f"{_DRAW('come')} + {_DRAW('stay')} + 1"),
)
add("replay_count_window", lambda s, d: replay_count(s, d, "customers", 3, (2, 5)), count_sql("customers", 3, (2, 5)))
add("replay_trips", lambda s, d: replay_count(s, d, "trips", 4, (1, 30)), count_sql("trips", 4, (1, 30), 5))
for _m in STATES:
    if _m != "layers":
        add(f"replay_{_m}", lambda s, d, m=_m: replay_count(s, d, "customers", 2, (1, 3), m), count_sql("customers", 2, (1, 3)))


def time_replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of eight days, all of them, in steps of six days."""
    ev = cut(points(spark, sf_dir, "event_plane"))
    return replay(bare(ev), feed.time_window(ev, 8 * 86_400.0, 6 * 86_400.0), K, 50)


_SINCE = "(epoch_us(ts) - (select min(epoch_us(ts)) from events)) / 1000000.0"
add("replay_time_window", time_replay, replay_sql(fixture_duck("event_plane"), f"floor({_SINCE} / 518400)", f"ceil(({_SINCE} + 691200) / 518400)", every="id, x0, x1"))


def ticks_replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Monthly ticks, each of which expires after three months; a step is a year."""
    ticks = cut(points(spark, sf_dir, "ticks"))
    come, leave = F.floor(F.col("grp") / 12), F.floor((F.col("grp") + 3) / 12)
    row = lambda step, op: ticks.select(step.cast("int").alias("step"), F.lit(op).alias("op"), "id", F.col("grp").alias("seq"))
    return replay(bare(ticks), row(come, "I").unionByName(row(leave, "D")), K, 20)


add("replay_ticks", ticks_replay, replay_sql(fixture_duck("ticks"), "floor(grp / 12.0)", "floor((grp + 3) / 12.0)"))


def updates(spark: SparkSession, sf_dir: str, what: str) -> DataFrame:
    """All nearest pairs maintained under one batch, then the closest pairs."""
    pts = cut(bare(points(spark, sf_dir, "customers")))
    some = cut(pts.where(F.col("id") % 4 == 1))
    if what == "insert":
        base = cut(pts.join(some, "id", "left_anti"))
        now, nearest = T.apply_inserts(base, cut(P.all_nearest(base)), some)
    else:
        gone = some if what == "delete" else P.ranked(P.cp_radius(pts, 5), 5).select(F.explode(F.array("lo", "hi")).alias("id")).distinct()
        now, nearest = T.apply_deletes(pts, cut(P.all_nearest(pts)), cut(gone.select("id")))
    return P.ranked(P.closure_search(P.nearest_pairs(nearest), now, 10), 10)


_P = f"p as ({_C})"
_TOP = top_sql(f"select a.id as lo, b.id as hi, {cmp_sql(2)} as cmp from p a join p b on a.id < b.id", 10)
add("insert_then_cp", lambda s, d: updates(s, d, "insert"), f"with {_P} {_TOP}")
add("delete_then_cp", lambda s, d: updates(s, d, "delete"), f"with p as (select * from ({_C}) where id % 4 <> 1) {_TOP}")
add(
    "both_ends_expire",
    lambda s, d: updates(s, d, "ends"),
    f"with o as ({_C}), t as (select a.id as lo, b.id as hi from o a join o b on a.id < b.id order by {cmp_sql(2)}, a.id, b.id limit 5), "
    f"p as (select * from o where id not in (select lo from t union select hi from t)) {_TOP}",
)


def state_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Layers written as a version, read again and asked."""
    folder = f"{shared_dir(spark).rstrip('/')}/state-{uuid.uuid4().hex}"
    save_state(L.build_layers(bare(points(spark, sf_dir, "customers")), 50), folder, 0)
    state, _ = load_state(spark, folder)
    return L.cp_layers(state, 10)[0]


add("state_roundtrip", state_roundtrip, f"with {_P} {_TOP}")

# -- streams ------------------------------------------------------------------------------------------------------


def event_files(spark: SparkSession, sf_dir: str, files: int = 3, shift: bool = False) -> tuple[str, object]:
    """The events as a folder of a few files in time order, for a stream to read."""
    folder = f"{shared_dir(spark).rstrip('/')}/events-{uuid.uuid4().hex}"
    ev = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    if shift:  # one row in a hundred is two days late
        ev = ev.withColumn("ts", F.when(F.col("event_id") % 100 == 7, F.col("ts") - F.expr("interval 2 days")).otherwise(F.col("ts")))
    # one file after the other, so that the stream meets them in this order
    # their sizes may differ a little; exact quantiles would take all ids to the driver
    edge = [float("-inf"), *ev.approxQuantile("event_id", [i / files for i in range(1, files)], 0.001), float("inf")]
    for low, high in zip(edge, edge[1:], strict=False):
        ev.where((F.col("event_id") > low) & (F.col("event_id") <= high)).coalesce(1).write.mode("append").parquet(folder)
    return folder, ev.schema


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder, schema = event_files(spark, sf_dir)
    return R.stream_points(spark, folder, schema)


def plane(df: DataFrame) -> DataFrame:
    return df.select(F.col("event_id").alias("id"), F.round(F.col("value") * 100).alias("x0"), F.floor((F.unix_micros("ts") - 1704067200000000) / 60000000).cast("double").alias("x1"), "ts")


_E = fixture_duck("event_plane")
add("stream_scan", lambda s, d: R.drained(stream(s, d).select("event_id", "user_id", "event_type"), "scan"), "select event_id, user_id, event_type from events")
add(
    "stream_agg",
    lambda s, d: R.drained(R.windowed_counts(stream(s, d), "1 day"), "agg", "complete"),
    "select date_trunc('day', ts) as start, event_type, count(*) as n, cast(sum(cast(round(value * 100) as bigint)) as bigint) as cents from events group by 1, 2",
)
add(
    "stream_sliding_counts",
    lambda s, d: R.drained(R.windowed_counts(stream(s, d), "2 days", "1 day"), "slide", "complete"),
    "select start, event_type, count(*) as n, cast(sum(c) as bigint) as cents from (select date_trunc('day', ts) - to_days(k) as start, event_type, cast(round(value * 100) as bigint) as c from events, (select unnest([0, 1]) as k)) group by 1, 2",
)
add("stream_dedupe", lambda s, d: R.drained(R.deduped(stream(s, d).unionByName(stream(s, d)), ["event_id"], "40 days").select("event_id"), "dedupe"), "select event_id from events")


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    fixed = plane(load(spark, sf_dir, "events").where("event_type = 'error'").withColumn("ts", F.col("ts").cast("timestamp")))
    return R.drained(R.stream_static(plane(stream(spark, sf_dir)), fixed, 20.0), "static")


add("stream_static", static_join, f"with p as ({_E}) select a.id as id, b.id as other, {cmp_sql(2)} as cmp from p a join p b on b.tag = 'error' and {cmp_sql(2)} <= 400")
_NEAR = f"with p as ({_E}) select a.id as lo, b.id as hi, {cmp_sql(2)} as cmp from p a join p b on a.id < b.id and abs(a.x1 - b.x1) <= 30 and abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 1800000000 and {cmp_sql(2)} <= 900"
add("stream_stream", lambda s, d: R.drained(R.stream_stream(plane(stream(s, d)), plane(stream(s, d)), 30.0, 1_800), "both"), _NEAR)
add("stream_cell_state", lambda s, d: R.drained_cell_pairs(plane(stream(s, d)), 30.0, 1_800_000, "cell"), _NEAR)


def late_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows in time and late rows of a feed in which one row in a hundred is two days late, by the extreme of earlier batches."""
    folder, schema = event_files(spark, sf_dir, 5, shift=True)
    base = f"{shared_dir(spark).rstrip('/')}/late-{uuid.uuid4().hex}"
    kept, late = R.late_rows(R.stream_points(spark, folder, schema), 86_400.0, base, f"{base}/log")
    count = lambda p, kind: spark.read.schema(schema).parquet(p).agg(F.lit(kind).alias("kind"), F.count("*").alias("n"))
    return count(kept, "kept").unionByName(count(late, "late"))


add("stream_late", late_split)


def run_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A change feed as files, applied batch by batch by the runner; the pairs after the last batch."""
    pts = cut(bare(points(spark, sf_dir, "customers")))
    base = f"{shared_dir(spark).rstrip('/')}/runner-{uuid.uuid4().hex}"
    schema = "op string, id long, x0 double, x1 double"
    # the stream's own session takes the setting over when it starts
    with small_broadcasts(spark):
        for step, (fresh, gone) in enumerate((("id % 2 = 0", None), ("id % 2 = 1", "id % 4 = 0"))):
            rows = pts.where(fresh).select(F.lit("I").alias("op"), "id", "x0", "x1")
            if gone:
                rows = rows.unionByName(pts.where(gone).select(F.lit("D").alias("op"), "id", "x0", "x1"))
            rows.coalesce(1).write.mode("append").parquet(f"{base}/in")
            run = R.LayerRunner(spark, f"{base}/state", tau=20)
            run.start(R.stream_points(spark, f"{base}/in", spark.createDataFrame([], schema).schema), f"{base}/log").awaitTermination()
        return cut(run.query(10))


add("stream_runner", run_feed, f"with p as (select * from ({_C}) where id % 4 <> 0) {_TOP}")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The closest pair of each day."""
    ev = points(spark, sf_dir, "event_plane").select("id", "x0", "x1", F.floor(F.col("x1") / 1440).alias("day"))
    return P.cp_by(cut(ev), "day", 1)


def window_sql(key: str, name: str) -> str:
    return (
        f"with p as (select *, {key} as {name} from ({_E})), n as (select a.{name}, a.id as lo, b.id as hi, {cmp_sql(2)} as cmp, row_number() over (partition by a.{name} order by {cmp_sql(2)}, a.id, b.id) as r "
        f"from p a join p b on a.{name} = b.{name} and a.id < b.id) select {name}, cast(r as integer) as rank, lo, hi, round(sqrt(cmp), 6) as dist from n where r <= 1"
    )


add("cp_tumbling", tumbling, window_sql("cast(floor(x1 / 1440) as bigint)", "day"))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The closest pair of every window of two days that begins with a day; a window slides by a day."""
    day = F.floor(F.col("x1") / 1440)
    ev = points(spark, sf_dir, "event_plane").select("id", "x0", "x1", F.explode(F.array(day - 1, day)).alias("day"))
    return P.cp_by(cut(ev), "day", 1)


_SLIDES = f"select * from (select *, cast(floor(x1 / 1440) as bigint) - k as day from ({_E}), (select unnest([0, 1]) as k))"
add(
    "cp_sliding",
    sliding,
    f"with p as ({_SLIDES}), n as (select a.day, a.id as lo, b.id as hi, {cmp_sql(2)} as cmp, row_number() over (partition by a.day order by {cmp_sql(2)}, a.id, b.id) as r "
    "from p a join p b on a.day = b.day and a.id < b.id) select day, cast(r as integer) as rank, lo, hi, round(sqrt(cmp), 6) as dist from n where r <= 1",
)


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The closest pair of each user's session; a session ends after two hours of rest."""
    from pyspark.sql import Window as W

    ev = points(spark, sf_dir, "event_plane")
    w = W.partitionBy("grp").orderBy("x1", "id")
    start = F.when(F.col("x1") - F.lag("x1").over(w) <= 120, 0).otherwise(1)
    numbered = ev.withColumn("s", F.sum(start).over(W.partitionBy("grp").orderBy("x1", "id")))
    return P.cp_by(cut(numbered.select("id", "x0", "x1", (F.col("grp") * 100000 + F.col("s")).cast("long").alias("session"))), "session", 1)


add(
    "cp_session",
    sessions,
    f"with e as (select *, case when x1 - lag(x1) over (partition by grp order by x1, id) <= 120 then 0 else 1 end as st from ({_E})), "
    "p as (select *, cast(grp * 100000 + sum(st) over (partition by grp order by x1, id) as bigint) as session from e), "
    f"n as (select a.session, a.id as lo, b.id as hi, {cmp_sql(2)} as cmp, row_number() over (partition by a.session order by {cmp_sql(2)}, a.id, b.id) as r from p a join p b on a.session = b.session and a.id < b.id) "
    "select session, cast(r as integer) as rank, lo, hi, round(sqrt(cmp), 6) as dist from n where r <= 1",
)

# -- measures -----------------------------------------------------------------------------------------------------

# a query for every order
add("workload_k_draw", lambda s, d: feed.query_draws(load(s, d, "orders").select(F.col("o_orderkey").alias("qid")), 100), feed.query_draws_sql("select o_orderkey as qid from orders", 100))


def evaluated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs that the growing closure evaluates, beside the k(2k - 1) of the whole closure."""
    pts = cut(bare(points(spark, sf_dir, "customers")))
    np = P.nearest_pairs(cut(P.all_nearest(pts)))
    out = None
    for k in (10, 50, 100):
        row = P.closure_loop(np, pts, k).agg(F.lit(k).alias("k"), F.max("pairs_evaluated").alias("loop"), F.lit(k * (2 * k - 1)).cast("long").alias("closure_at_most"))
        out = row if out is None else out.unionByName(row)
    return out


add("pairs_evaluated", evaluated)


def range_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of layer times size over the seed layers: the range queries of a build."""
    pts = bare(points(spark, sf_dir, "event_plane"))
    dom = T.Domain.of(pts)
    seeded, floors = L.seed_layers(cut(T.halving_leaves(pts, dom)), 100, P.EUCLID, dom)
    return seeded.agg(F.lit(len(floors)).alias("layers"), F.sum("layer").alias("range_queries"), F.count("*").alias("n"))


add("range_query_count", range_queries)


def layer_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Layers, sizes and hot pairs of a build."""
    state = L.build_layers(bare(points(spark, sf_dir, "event_plane")), 100)
    size = state.objects.groupBy("layer").agg(F.count("*").alias("n"))
    return size.withColumn("floor", F.element_at(F.array(*[F.lit(state.metric.from_cmp(f)) for f in state.floors]), F.col("layer")))


add("layer_profile", layer_profile)


def sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """MB of the tables behind each structure, written as Parquet."""
    base = f"{shared_dir(spark).rstrip('/')}/size-{uuid.uuid4().hex}"
    pts = cut(bare(points(spark, sf_dir, "event_plane")))
    dom = T.Domain.of(pts)
    nearest = cut(P.all_nearest(pts))
    state = L.build_layers(pts, 100)
    tree = cut(T.dense_tree(pts, dom))
    sieve = B.sieve(pts)
    rows = [
        ("layers", table_bytes(state.objects, f"{base}/a") + table_bytes(L.layer_cells(state.objects, list(state.floors)), f"{base}/b") + table_bytes(state.hot, f"{base}/c")),
        ("dense_tree", table_bytes(tree, f"{base}/d") + table_bytes(nearest, f"{base}/e")),
        ("halving_tree", table_bytes(T.halving_leaves(pts, dom), f"{base}/f") + table_bytes(nearest, f"{base}/g")),
        ("sieve", table_bytes(sieve.objects, f"{base}/h") + table_bytes(sieve.hot, f"{base}/i")),
        ("boxes", table_bytes(B.halved_boxes(pts), f"{base}/j") + table_bytes(nearest, f"{base}/k")),
        ("rtree", table_bytes(B.packed_boxes(pts), f"{base}/l") + table_bytes(nearest, f"{base}/m")),
    ]
    return spark.createDataFrame([(n, b / 1e6) for n, b in rows], "structure string, mb double")


add("index_size", sizes)


def throughput(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds to build, updates a second and queries a second, of layers and of all nearest pairs, on one batch of a tenth of the points."""
    pts = cut(bare(points(spark, sf_dir, "customers")))
    gone, base = cut(pts.where("id % 10 = 3").select("id")), cut(pts.where("id % 10 <> 7"))
    fresh = cut(pts.where("id % 10 = 7"))
    n = gone.count() + fresh.count()
    clock = time.monotonic
    rows = []
    t = clock()
    state = L.build_layers(base, 50)
    built = clock() - t
    t = clock()
    state = L.apply_batch(state, fresh, gone)
    moved = clock() - t
    t = clock()
    L.cp_layers(state, 10)[0].collect()
    rows.append(("layers", built, n / moved, 1 / (clock() - t)))
    t = clock()
    nearest = cut(P.all_nearest(base))
    built = clock() - t
    t = clock()
    left, nearest = T.apply_deletes(base, nearest, gone)
    left, nearest = T.apply_inserts(left, nearest, fresh)
    moved = clock() - t
    t = clock()
    P.ranked(P.closure_search(P.nearest_pairs(nearest), left, 10), 10).collect()
    rows.append(("all_nearest", built, n / moved, 1 / (clock() - t)))
    return spark.createDataFrame(rows, "method string, build_s double, updates_a_s double, queries_a_s double")


add("throughput", throughput)
def suggested(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_type, n, a_day, k, tau): the tau suggested for the points of each type of event, by their number and the arrivals of a mean day beside one query."""
    ev = points(spark, sf_dir, "event_plane").groupBy("tag").agg(F.count("*").alias("n"), F.countDistinct(F.floor(F.col("x1") / 1440)).alias("days"))
    asked = ev.select(F.col("tag").alias("event_type"), "n", (F.col("n") / F.col("days")).alias("a_day"), F.explode(F.array(*[F.lit(k) for k in (10, 100, 1000)])).alias("k"))
    return asked.withColumn("tau", L.tau_column(F.col("k").cast("double"), F.lit(1.0), F.col("a_day"), F.col("n")).cast("long"))


add(
    "suggested_tau",
    suggested,
    f"with e as (select tag as event_type, count(*) as n, count(*) / count(distinct floor(x1 / 1440)) as a_day from ({fixture_duck('event_plane')}) group by tag), "
    f"c as (select *, a_day * ({L.COST[0]} + {L.COST[1]} * tau) + ((pow(2.0, greatest(0, ceil(log2(greatest(1.0, k / tau)))) + 1) - 1) * tau + k * k) * 0.01 as cost "
    f"from e, (select unnest([10, 100, 1000]) as k), (select cast(unnest({list(L.TAUS)}) as bigint) as tau) where tau <= greatest(10, n // 2)) "
    "select event_type, n, a_day, k, tau from (select *, row_number() over (partition by event_type, k order by cost, tau) as r from c) where r = 1",
)


def accesses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points that one nearest-neighbour search meets in its cells on average, by leaf bounds of either tree and by the Morton radius."""
    with small_broadcasts(spark):
        return cut(accessed(spark, sf_dir))


def accessed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """accesses, as the session is set."""
    pts = cut(bare(points(spark, sf_dir, "customers")))
    dom = T.Domain.of(pts)
    tree = cut(T.dense_tree(pts, dom))
    side = lambda df: df.select("id", "x0", "x1", (F.lit(2 * 2**0.5 * dom.unit) * F.pow(F.lit(2.0), F.col("exp"))).alias("rho"))
    radii = (("halving", side(T.halving_leaves(pts, dom))), ("dense_cube", side(T.dense_leaves(pts, tree, dom))), ("morton", P.morton_radius(pts, domain=dom).select("id", "x0", "x1", "rho")))
    out = None
    for kind, df in radii:
        met = points_met(df, pts).agg(F.lit(kind).alias("radius_from"), (F.sum(F.col("asked") * F.col("met")) / F.sum("asked")).alias("points_met"))
        out = met if out is None else out.unionByName(met)
    return out


def points_met(probes: DataFrame, pts: DataFrame) -> DataFrame:
    """(asked, met): how many probes (id, x.., rho) meet how many other points in their cells, if any; places meet, with their numbers of points."""
    xs = [c for c in probes.columns if c[0] == "x"]
    places = cut(pts.groupBy(*xs).agg(F.min("id").alias("id"), F.count("*").alias("n")))
    # numbered below zero, so that a probe meets its own place as well
    asks = cut(probes.where("rho is not null").groupBy(*xs, "rho").agg((-1 - F.min("id")).alias("id"), F.count("*").alias("asked")))
    met = P.met_in_cells(asks, places)
    if met is None:
        return asks.select("asked", F.lit(0).alias("met")).limit(0)
    sums = met.select("id", F.col("other").alias("place")).join(places.select(F.col("id").alias("place"), "n"), "place").groupBy("id").agg((F.sum("n") - 1).alias("met"))
    return asks.join(sums, "id").where("met > 0").select("asked", "met")


add("nn_accesses", accesses)
# the generator's points, one for every order
add("source_points", lambda s, d: feed.points_of_rows(load(s, d, "orders").select(F.col("o_orderkey").alias("id")), 3, "normal", 4))
