"""Grid joins, all nearest neighbours, nearest pairs, and the searches that need no index."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cubes import AXES, Domain, ball_cells, cell, morton, side_for
from ..functions.metric import Metric, coords
from ..plans.scratch import cut
from .near import many_axes, nearest_within

EUCLID = Metric.euclidean()
#: Pairs of points that are compared without a search for a radius.
FEW_PAIRS = 1 << 20
#: Nearest pairs beyond which the closure is joined by grid instead of pair by pair.
CLOSURE_ALL_PAIRS = 1_000
#: Ids of a place that are held in one row.
PLACE_IDS = 256
#: Minutes that a task of closest_of_last holds, and those that an event looks back.
HOUR = 60
LAST = 5


def ranked(pairs: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    """(rank, lo, hi, dist): the k first of (lo, hi, cmp) by cmp, lo, hi."""
    top = pairs.orderBy("cmp", "lo", "hi").limit(k)
    return top.select(
        F.row_number().over(W.orderBy("cmp", "lo", "hi")).cast("int").alias("rank"),
        "lo",
        "hi",
        F.round(metric.dist(F.col("cmp")), 6).alias("dist"),
    )


def all_pairs(pts: DataFrame, metric: Metric = EUCLID) -> DataFrame:
    """Every pair: the oracle, and the answer for inputs of a checked small size."""
    xs = coords(pts)
    return pts.alias("a").join(pts.alias("b"), F.col("a.id") < F.col("b.id")).select(F.col("a.id").alias("lo"), F.col("b.id").alias("hi"), metric.between("a", "b", xs).alias("cmp"))


def _probe(a: DataFrame, xs: list[str], r: Column, side: Column) -> DataFrame:
    out = a
    for j, x in enumerate(xs[:AXES]):
        out = out.withColumn(f"_c{j}", F.explode(ball_cells(F.col(x), r, side)))
    return out


def grid_join(a: DataFrame, b: DataFrame, r: float, metric: Metric = EUCLID, extra: Column | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """(a_id, b_id, cmp) of points within r: an equi-join on cells of side at least 2r, one cell for each b and at most two an axis for each a.

    ``keys`` are columns of both sides that must be equal; ``extra`` is a residual over aliases a and b.
    """
    xs = coords(a)
    reach = metric.reach(r)
    side = side_for(2 * reach) if reach > 0 else 1.0
    probe = _probe(a, xs, F.lit(float(reach)), F.lit(side))
    build = b.withColumns({f"_c{j}": cell(F.col(x), side) for j, x in enumerate(xs[:AXES])})
    on = [F.col(f"a._c{j}") == F.col(f"b._c{j}") for j in range(min(AXES, len(xs)))] + [F.col(f"a.{k}") == F.col(f"b.{k}") for k in keys]
    cmp = metric.between("a", "b", xs)
    ok = cmp <= F.lit(metric.to_cmp(r) * (1 + 1e-15))
    cond = ok if extra is None else ok & extra
    for o in on:
        cond = cond & o
    return probe.alias("a").join(build.alias("b"), cond).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"), *[F.col(f"a.{k}").alias(k) for k in keys], cmp.alias("cmp"))


def grid_pairs(pts: DataFrame, r: float, metric: Metric = EUCLID, extra: Column | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """(lo, hi, cmp) of all pairs within r, each once."""
    once = F.col("a.id") < F.col("b.id")
    return grid_join(pts, pts, r, metric, once if extra is None else once & extra, keys).withColumnsRenamed({"a_id": "lo", "b_id": "hi"})


def place_pairs(pts: DataFrame, r: float, metric: Metric = EUCLID, extra: Column | None = None, tags: tuple[str, ...] = ()) -> DataFrame:
    """grid_pairs where places hold many points: only places are joined, in chunks of their ids, and pairs of places are spread out to those of their points.

    ``extra`` may use the columns of ``tags``, which belong to the place.
    """
    xs = coords(pts)
    turn = F.row_number().over(W.partitionBy(*xs, *tags).orderBy("id")) - 1
    chunks = cut(pts.withColumn("_chunk", F.floor(turn / PLACE_IDS)).groupBy(*xs, *tags, "_chunk").agg(F.min("id").alias("id"), F.collect_list("id").alias("ids")))
    once = F.col("a.id") <= F.col("b.id")
    met = grid_join(chunks, chunks, r, metric, once if extra is None else once & extra)
    side = lambda end: chunks.select(F.col("id").alias(f"{end}_id"), F.col("ids").alias(end))
    both = met.join(side("a"), "a_id").join(side("b"), "b_id").withColumn("p", F.explode("a")).withColumn("q", F.explode("b"))
    return both.where("a_id <> b_id or p < q").select(F.least("p", "q").alias("lo"), F.greatest("p", "q").alias("hi"), "cmp")


def by_range(df: DataFrame, order: list[str]) -> DataFrame:
    """df with _part, the number of its range partition. It is written once: range bounds are sampled, and a second run could draw others."""
    parts = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return cut(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()))


def ranked_globally(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """df with the place of each row, from 0, in a global order: counts of range partitions shift the places inside them."""
    dealt = by_range(df, order)
    # one row a partition
    shift = dealt.groupBy("_part").agg(F.count("*").alias("_n")).select("_part", (F.sum("_n").over(W.orderBy("_part")) - F.col("_n")).alias("_shift"))
    inside = F.row_number().over(W.partitionBy("_part").orderBy(*order)) - 1
    return dealt.withColumn("_i", inside).join(F.broadcast(shift), "_part").withColumn(name, (F.col("_i") + F.col("_shift")).cast("long")).drop("_part", "_i", "_shift")


def in_order(df: DataFrame, order: list[str], carry: list[str]) -> DataFrame:
    """df with prev_* and next_* of ``carry`` in a global order, by range partitions; only the first and last rows of partitions cross over."""
    dealt = by_range(df, order)
    inside = W.partitionBy("_part").orderBy(*order)
    row = F.struct(*carry)
    near = dealt.withColumn("_prev", F.lag(row).over(inside)).withColumn("_next", F.lead(row).over(inside))
    # one row a partition
    ends = near.groupBy("_part").agg(F.min(F.struct(*order, row.alias("r"))).alias("f"), F.max(F.struct(*order, row.alias("r"))).alias("l"))
    across = W.orderBy("_part")
    edge = ends.select("_part", F.lag("l.r").over(across).alias("_before"), F.lead("f.r").over(across).alias("_after"))
    joined = near.join(F.broadcast(edge), "_part")
    both = joined.withColumn("_prev", F.coalesce("_prev", "_before")).withColumn("_next", F.coalesce("_next", "_after"))
    return both.select(*df.columns, *[F.col(f"_prev.{c}").alias(f"prev_{c}") for c in carry], *[F.col(f"_next.{c}").alias(f"next_{c}") for c in carry])


def in_morton_order(pts: DataFrame, domain: Domain, carry: list[str]) -> DataFrame:
    q = domain.quantised(pts)
    names = [f"q{j}" for j in range(domain.d)]
    words = morton(names, domain.bits)
    keyed = q.withColumns({f"m{i}": w for i, w in enumerate(words)})
    order = [f"m{i}" for i in range(len(words))] + ["id"]
    carry = list(dict.fromkeys([*carry, *order[:-1]]))
    # quantised axes that nobody asks for are not written
    return in_order(keyed.select(*dict.fromkeys([*pts.columns, *carry])), order, carry)


def distance_bound(pts: DataFrame, k: int, metric: Metric = EUCLID, domain: Domain | None = None) -> float | None:
    """A radius within which there are at least k pairs: the k-th smallest distance of neighbours in Morton order. None: too few neighbours."""
    xs = coords(pts)
    near = in_morton_order(pts, domain or Domain.of(pts), ["id", *xs]).where("next_id is not null")
    row = near.select(metric.cmp([F.col(x) for x in xs], [F.col(f"next_{x}") for x in xs]).alias("cmp")).orderBy("cmp").limit(k).agg(F.count("*"), F.max("cmp")).first()
    return metric.from_cmp(row[1]) if row[0] >= k else None


def few_a_place(pts: DataFrame, k: int, *keys: str) -> DataFrame:
    """pts with the k + 1 smallest ids of each place (and key): the k first pairs need no others, and a place that has more holds k pairs at distance zero."""
    place = F.row_number().over(W.partitionBy(*keys, *coords(pts)).orderBy("id"))
    return pts.withColumn("_place", place).where(F.col("_place") <= k + 1).drop("_place")


def cp_radius(pts: DataFrame, k: int, metric: Metric = EUCLID, domain: Domain | None = None) -> DataFrame:
    """(lo, hi, cmp) with at least the k closest pairs: a proven radius, then one grid join. Inputs with n - 1 < k are joined pair by pair."""
    r = distance_bound(pts, k, metric, domain)
    if r is None:
        return all_pairs(pts, metric)
    # at a radius of zero every pair found is of one place
    return grid_pairs(few_a_place(pts, k) if r == 0 else pts, r * (1 + 1e-12), metric)


def nearest_for(pts: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    """all_nearest of the points whose nearest lies within a radius that gives k nearest pairs or more; of all points where there are fewer.

    Of neighbours in Morton order, 2k points have one within the first radius, so k pairs lie there; where these have fewer
    nearest pairs among them, the radius doubles.
    """
    sized = cut(morton_radius(pts, metric))
    row = sized.orderBy(F.col("rho").asc_nulls_last()).limit(2 * k).agg(F.count("rho"), F.max("rho")).first()
    r, top = row[1], sized.agg(F.max("rho")).first()[0]
    if row[0] < 2 * k:
        return cut(all_nearest(sized, metric, "rho"))
    while True:
        near = cut(all_nearest(sized, metric, "rho", within=None if r >= top else r))
        if r >= top or nearest_pairs(near).limit(k).count() >= k:
            return near
        r = 2 * r if r > 0 else sized.agg(F.min(F.when(F.col("rho") > 0, F.col("rho")))).first()[0]


def all_nearest(pts: DataFrame, metric: Metric = EUCLID, rho: str | None = None, domain: Domain | None = None, step: int = 2, axes: int = AXES, within: float | None = None) -> DataFrame:
    """(id, nn_id, cmp): each point's nearest other, ties to the smaller id.

    ``rho`` names a column with a distance in which each point surely has another; without it the nearer neighbour in
    Morton order gives it. Points meet in cells whose level follows from rho, so the join is an equi-join on (level, cell).
    Coincident points are settled by grouping. ``within`` leaves out the points whose nearest is farther. In more axes than
    cells are cut along, tasks search within rho in arrays.
    """
    xs = coords(pts)
    if rho is None:
        pts = morton_radius(pts, metric, domain)
        rho = "rho"
    groups = pts.groupBy(*xs).agg(F.min("id").alias("id"), F.count("*").alias("n"), F.min(rho).alias("rho"))
    same = pts.select("id", *xs).alias("p").join(groups.where("n > 1").withColumnRenamed("id", "rep").alias("g"), [F.col(f"p.{x}") == F.col(f"g.{x}") for x in xs]).select(F.col("p.id").alias("id"), "rep")
    others = same.where("id <> rep").select("id", F.col("rep").alias("nn_id"), F.lit(0.0).alias("cmp"))
    reps = same.where("id <> rep").groupBy("rep").agg(F.min("id").alias("nn_id")).select(F.col("rep").alias("id"), "nn_id", F.lit(0.0).alias("cmp"))
    asked = groups.where("n = 1 and rho is not null")
    if within is not None:
        asked = asked.withColumn("rho", F.least("rho", F.lit(within * (1 + 1e-12))))
    if many_axes(xs, metric):
        groups = cut(groups)
        found = nearest_within(groups.where("n = 1 and rho is not null") if within is None else asked, groups, metric, all_ask=True)
        found = found if within is None else found.where(F.col("cmp") <= metric.to_cmp(within) * (1 + 1e-12))
        return found.unionByName(others).unionByName(reps)
    met = met_in_cells(asked, groups, metric, step, axes)
    if met is None:
        return others.unionByName(reps)
    if within is not None:
        met = met.where(F.col("cmp") <= metric.to_cmp(within) * (1 + 1e-12))
    met = met.select("id", F.struct("cmp", F.col("other").alias("nn_id")).alias("best"))
    found = met.groupBy("id").agg(F.min("best").alias("best")).select("id", "best.nn_id", "best.cmp")
    return found.unionByName(others).unionByName(reps)


def met_in_cells(probes: DataFrame, pts: DataFrame, metric: Metric = EUCLID, step: int = 2, axes: int = AXES) -> DataFrame | None:
    """(id, other, cmp) of each probe (id, x.., rho) and the points in the cells that its radius meets; None without probes.

    The side of a probe's cells is the power of 2^step that holds its diameter; points take part at every side in use.
    """
    xs = coords(pts)
    sized = probes.select("id", *xs, metric.reach(F.col("rho")).alias("reach"))
    level = F.when(F.col("reach") > 0, (F.ceil(F.log2(2 * F.col("reach")) / step) * step).cast("int")).otherwise(F.lit(0))
    probe = sized.withColumn("level", level)
    levels = sorted(r[0] for r in probe.select("level").distinct().collect())  # at most one a power of two
    if not levels:
        return None
    build = pts.select("id", *xs).withColumn("level", F.explode(F.array(*[F.lit(v) for v in levels])))
    side = F.pow(F.lit(2.0), F.col("level"))
    build = build.withColumns({f"_c{j}": cell(F.col(x), side) for j, x in enumerate(xs[:axes])})
    probe = _probe(probe, xs[:axes], F.col("reach"), side)
    on = (F.col("a.level") == F.col("b.level")) & (F.col("a.id") != F.col("b.id"))
    for j in range(min(axes, len(xs))):
        on = on & (F.col(f"a._c{j}") == F.col(f"b._c{j}"))
    return probe.alias("a").join(build.alias("b"), on).select(F.col("a.id").alias("id"), F.col("b.id").alias("other"), metric.between("a", "b", xs).alias("cmp"))


def morton_radius(pts: DataFrame, metric: Metric = EUCLID, domain: Domain | None = None) -> DataFrame:
    """pts with rho, the distance to the nearer neighbour in Morton order (null for a lone point)."""
    xs = coords(pts)
    near = in_morton_order(pts, domain or Domain.of(pts), ["id", *xs])
    here = [F.col(x) for x in xs]
    cmp = F.least(metric.cmp(here, [F.col(f"prev_{x}") for x in xs]), metric.cmp(here, [F.col(f"next_{x}") for x in xs]))
    return near.select(*pts.columns, (metric.dist(cmp) * (1 + 1e-12)).alias("rho"))


def nearest_pairs(nearest: DataFrame) -> DataFrame:
    """(lo, hi, cmp): one pair a point, mutual pairs once."""
    return nearest.select(F.least("id", "nn_id").alias("lo"), F.greatest("id", "nn_id").alias("hi"), "cmp").dropDuplicates(["lo", "hi"])


def mutual_pairs(nearest: DataFrame) -> DataFrame:
    """(lo, hi, cmp) of points that are each other's nearest."""
    a, b = nearest.alias("a"), nearest.alias("b")
    return a.join(b, (F.col("a.nn_id") == F.col("b.id")) & (F.col("b.nn_id") == F.col("a.id"))).where("a.id < b.id").select(F.col("a.id").alias("lo"), F.col("b.id").alias("hi"), F.col("a.cmp").alias("cmp"))


def closure_search(np: DataFrame, pts: DataFrame, k: int, metric: Metric = EUCLID, domain: Domain | None = None) -> DataFrame:
    """(lo, hi, cmp) with the k closest pairs: pairs among the points of the k best nearest pairs.

    Where there are fewer than k nearest pairs the closure does not bound the answer, and the radius join takes over.
    """
    best = np.orderBy("cmp", "lo", "hi").limit(k)
    have, worst = best.agg(F.count("*"), F.max("cmp")).first()
    if have < k:
        return cp_radius(pts, k, metric, domain)
    ids = best.select(F.explode(F.array("lo", "hi")).alias("id")).distinct()
    few = pts.join(F.broadcast(ids), "id", "left_semi") if k <= CLOSURE_ALL_PAIRS else pts.join(ids, "id", "left_semi")
    return all_pairs(few, metric) if k <= CLOSURE_ALL_PAIRS else grid_pairs(few, metric.from_cmp(worst) * (1 + 1e-12), metric)


def closure_loop(np: DataFrame, pts: DataFrame, k: int, metric: Metric = EUCLID, domain: Domain | None = None) -> DataFrame:
    """(lo, hi, cmp, pairs_evaluated): the same answer by growing it pair by pair from a shrinking set of candidates.

    One task holds the 2k points. The smallest candidate joins the answer; its ends meet the points of the candidates left,
    and a new pair that beats the worst candidate takes its place.
    """
    best = np.orderBy("cmp", "lo", "hi").limit(k)
    if best.count() < k:
        return cp_radius(pts, k, metric, domain).withColumn("pairs_evaluated", F.lit(0).cast("long"))
    xs = coords(pts)
    ends = best.join(pts.select(F.col("id").alias("lo"), F.array(*xs).alias("a")), "lo").join(pts.select(F.col("id").alias("hi"), F.array(*xs).alias("b")), "hi")

    def measure(a: list[float], b: list[float]) -> float:
        gaps = [abs(x - y) for x, y in zip(a, b, strict=True)]
        if metric.kind == "chebyshev":
            return max(gaps)
        if metric.kind == "weighted":
            return sum(w * g * g for w, g in zip(metric.weights, gaps, strict=True))
        return sum(g * g if metric.kind == "euclidean" else g**metric.p for g in gaps)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        where: dict[int, list[float]] = {}
        for r in part.itertuples():
            where[r.lo], where[r.hi] = list(r.a), list(r.b)
        small = sorted((float(r.cmp), int(r.lo), int(r.hi)) for r in part.itertuples())
        alive = set(small)
        large = [(-c, -a, -b) for c, a, b in small]
        heapq.heapify(large)
        uses: dict[int, int] = {}
        for _, a, b in small:
            uses[a] = uses.get(a, 0) + 1
            uses[b] = uses.get(b, 0) + 1
        seen = {(a, b) for _, a, b in small}
        answer, tried, heap = [], 0, list(small)
        heapq.heapify(heap)
        met: set[int] = set()
        while len(answer) < k and alive:
            top = heapq.heappop(heap)
            if top not in alive:
                continue
            alive.discard(top)
            answer.append(top)
            for end in top[1:]:
                uses[end] -= 1
            for end in top[1:]:
                if end in met:
                    continue
                met.add(end)
                # partners: points still among candidates, and those of the answer
                for other in sorted({p for p, n in uses.items() if n > 0} | {p for _, a, b in answer for p in (a, b)}):
                    pair = (min(end, other), max(end, other))
                    if end == other or pair in seen:
                        continue
                    seen.add(pair)
                    tried += 1
                    fresh = (measure(where[pair[0]], where[pair[1]]), *pair)
                    while large and (-large[0][0], -large[0][1], -large[0][2]) not in alive:
                        heapq.heappop(large)
                    if large and fresh < (-large[0][0], -large[0][1], -large[0][2]):
                        c, a, b = heapq.heappop(large)
                        gone = (-c, -a, -b)
                        alive.discard(gone)
                        uses[gone[1]] -= 1
                        uses[gone[2]] -= 1
                        alive.add(fresh)
                        heapq.heappush(heap, fresh)
                        heapq.heappush(large, (-fresh[0], -fresh[1], -fresh[2]))
                        for p in pair:
                            uses[p] = uses.get(p, 0) + 1
        rows = [(a, b, c, tried) for c, a, b in answer]
        return pd.DataFrame(rows, columns=["lo", "hi", "cmp", "pairs_evaluated"])

    return ends.groupBy(F.lit(1).alias("one")).applyInPandas(run, "lo long, hi long, cmp double, pairs_evaluated long")


def cp_by(pts: DataFrame, group: str, k: int, metric: Metric = EUCLID) -> DataFrame:
    """(group, rank, lo, hi, dist): the k closest pairs inside each group.

    Each group's radius comes from its neighbours in Morton order; groups with fewer neighbours than k are joined pair by pair on the group key.
    """
    pts = cut(few_a_place(pts, k, group))
    xs = coords(pts)
    domain = Domain.of(pts)
    words = morton([f"q{j}" for j in range(domain.d)], domain.bits)
    keyed = domain.quantised(pts).withColumns({f"m{i}": w for i, w in enumerate(words)}).select("id", group, *xs, *[f"m{i}" for i in range(len(words))])
    near = in_order(keyed.where(F.col(group).isNotNull()), [group, *[f"m{i}" for i in range(len(words))], "id"], [group, *xs]).where(F.col(f"next_{group}") == F.col(group))
    gaps = near.select(group, metric.cmp([F.col(x) for x in xs], [F.col(f"next_{x}") for x in xs]).alias("cmp"))
    order = gaps.withColumn("i", F.row_number().over(W.partitionBy(group).orderBy("cmp"))).where(F.col("i") <= k)
    bound = order.groupBy(group).agg(F.max("cmp").alias("worst"), F.count("*").alias("_n")).where(F.col("_n") == k).drop("_n")
    sized = pts.join(bound, group, "left")
    reach = metric.reach(metric.dist(F.col("worst"))) * (1 + 1e-12)
    side = F.when(F.col("worst") > 0, F.pow(F.lit(2.0), F.ceil(F.log2(2 * reach)))).otherwise(F.lit(1.0))
    sized = sized.withColumn("_reach", F.coalesce(reach, F.lit(0.0))).withColumn("_side", side)
    known = sized.where("worst is not null")
    probe = _probe(known, xs, F.col("_reach"), F.col("_side"))
    build = known.withColumns({f"_c{j}": cell(F.col(x), F.col("_side")) for j, x in enumerate(xs[:AXES])})
    on = (F.col(f"a.{group}") == F.col(f"b.{group}")) & (F.col("a.id") < F.col("b.id"))
    joined = on
    for j in range(min(AXES, len(xs))):
        joined = joined & (F.col(f"a._c{j}") == F.col(f"b._c{j}"))
    cols = [F.col(f"a.{group}").alias(group), F.col("a.id").alias("lo"), F.col("b.id").alias("hi"), metric.between("a", "b", xs).alias("cmp")]
    close = probe.alias("a").join(build.alias("b"), joined).select(*cols)
    small = sized.where("worst is null")
    rest = small.alias("a").join(small.alias("b"), on).select(*cols)
    place = F.row_number().over(W.partitionBy(group).orderBy("cmp", "lo", "hi"))
    return close.unionByName(rest).withColumn("rank", place.cast("int")).where(F.col("rank") <= k).select(group, "rank", "lo", "hi", F.round(metric.dist(F.col("cmp")), 6).alias("dist"))


def bichromatic(a: DataFrame, b: DataFrame, k: int, metric: Metric = EUCLID, extra: Column | None = None) -> DataFrame:
    """(a_id, b_id, cmp) with the k closest pairs of one point of a and one of b: the radius doubles until k are found."""
    xs = coords(a)
    n = a.count() * b.count()
    if n == 0:
        return grid_join(a, b, 1.0, metric, extra)
    domain = Domain.of(a.select(*xs).union(b.select(*xs)))
    r = max(domain.unit, 1e-9)
    top = domain.unit * 2.0 ** (domain.bits + 1) * metric.diam(domain.d)
    while r < top:
        found = grid_join(a, b, r, metric, extra)
        if found.limit(k).count() >= k:
            return found
        r *= 4
    return grid_join(a, b, top, metric, extra)


def start_radius(pts: DataFrame, metric: Metric, sample: int = 1_000) -> float:
    """A small distance between neighbours, estimated from a bounded sample; it bears on cost only."""
    xs = coords(pts)
    x = np.array([list(r) for r in pts.orderBy(F.xxhash64("id"), "id").limit(sample).select(*xs).collect()], float).reshape(-1, len(xs))
    n = pts.count() if len(x) == sample else len(x)
    if len(x) < 2:
        return 1.0
    gap = np.abs(x[:, None] - x[None]).max(axis=2)
    np.fill_diagonal(gap, np.inf)
    near = gap.min(axis=1)
    near = near[near > 0]
    return float(np.quantile(near, 0.1)) * (len(x) / n) ** (1 / len(xs)) if len(near) else 1.0


def knn(a: DataFrame, b: DataFrame, j: int, metric: Metric = EUCLID) -> DataFrame:
    """(id, rank, nn_id, cmp): the j nearest of b for each point of a, the point itself left out; the radius grows for points not yet served.

    Of each place of b only the j + 1 smallest ids are asked, so a hot place costs no join.
    """
    xs = coords(a)
    b = cut(few_a_place(b.select("id", *xs), j))
    domain = Domain.of(a.select(*xs).union(b.select(*xs)))
    top = domain.unit * 2.0 ** (domain.bits + 1) * metric.diam(domain.d)
    open_, out, step = cut(a.select("id", *xs)), None, 4.0
    r = top if open_.count() * b.count() <= FEW_PAIRS else min(start_radius(b, metric), top)
    while True:
        met = grid_join(open_, b, r, metric, F.col("a.id") != F.col("b.id"))
        place = F.row_number().over(W.partitionBy("a_id").orderBy("cmp", "b_id"))
        best = cut(met.withColumn("rank", place.cast("int")).where(F.col("rank") <= j))
        served = best.groupBy(F.col("a_id").alias("id")).count().where(F.col("count") == j).select("id")
        found = best if r >= top else best.join(served.withColumnRenamed("id", "a_id"), "a_id", "left_semi")
        out = found if out is None else out.unionByName(found)
        if r >= top:
            break
        open_ = cut(open_.join(served, "id", "left_anti"))
        if not open_.take(1):
            break
        r, step = min(r * step, top), step * 4  # ever fewer points are open
    return out.select(F.col("a_id").alias("id"), "rank", F.col("b_id").alias("nn_id"), "cmp")


def closest_of_last(part: pd.DataFrame) -> pd.DataFrame:
    """(id, gap, other) of the asking rows of one hour (grp, x0, x1, hour): the nearest value of another grp in the LAST minutes up to each, the best of each grp.

    The rows before the hour are asked only. A window is reduced to its places, each with its two smallest grps: of two
    one is another than who asks, so a search goes on only over places that the asking grp has alone.
    """
    start = float(part["hour"].iloc[0]) * HOUR
    part = part.sort_values("x1")
    grp, x0, x1 = part["grp"].to_numpy(np.int64), part["x0"].to_numpy(np.float64), part["x1"].to_numpy(np.float64)
    ids, gaps, others = [], [], []
    for t in np.unique(x1[x1 >= start]):
        low, at, high = np.searchsorted(x1, [t - LAST, t]).tolist() + [int(np.searchsorted(x1, t, "right"))]
        g, x = grp[low:high], x0[low:high]
        order = np.lexsort((g, x))
        g, x = g[order], x[order]
        new = np.r_[True, (x[1:] != x[:-1]) | (g[1:] != g[:-1])]
        g, x = g[new], x[new]
        first = np.flatnonzero(np.r_[True, x[1:] != x[:-1]])
        size = np.diff(np.r_[first, len(x)])
        place, one = x[first], g[first]
        two = g[np.minimum(first + 1, len(g) - 1)]
        asks = np.unique(np.rec.fromarrays([x0[at:high], grp[at:high]], names="x,g"))
        home = np.searchsorted(place, asks.x)
        best, who = np.full(len(asks), np.inf), np.zeros(len(asks), np.int64)
        for step in (-1, 1):
            to, open_ = home.copy(), np.arange(len(asks))
            while len(open_):
                open_ = open_[(to[open_] >= 0) & (to[open_] < len(place))]
                here = to[open_]
                found = (one[here] != asks.g[open_]) | (size[here] > 1)
                hit, here = open_[found], here[found]
                other = np.where(one[here] != asks.g[hit], one[here], two[here])
                gap = np.abs(asks.x[hit] - place[here])
                better = (gap < best[hit]) | ((gap == best[hit]) & (other < who[hit]))
                best[hit[better]], who[hit[better]] = gap[better], other[better]
                open_ = open_[~found]
                to[open_] += step
        some = best < np.inf
        ids.append(asks.g[some])
        gaps.append(best[some])
        others.append(who[some])
    out = pd.DataFrame({"id": np.concatenate(ids or [grp[:0]]), "gap": np.concatenate(gaps or [x0[:0]]), "other": np.concatenate(others or [grp[:0]])})
    return out.sort_values(["id", "gap", "other"]).drop_duplicates("id")
