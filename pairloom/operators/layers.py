"""Score-floor layers: points partitioned by a lower bound on the distance to their nearest neighbour.

Layer i holds points whose score is at least its floor; floors fall by half or more, and the last layer's floor is the
hot threshold g, the tau-th smallest score. Histograms of powers of two replace every median. After updates only the
floors are trusted. Floors are kept as comparison values (squared for the Euclidean metric), which are exact.

State: objects (id, x.., layer, d_cmp, nn_id, exact), the floors and g on the driver, hot pairs and layer cells as tables.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.cubes import AXES, Domain, ball_cells, cell, side_for
from ..functions.metric import Metric, coords
from ..plans.scratch import cut
from .near import many_axes, nearest_within
from .pairs import EUCLID, closure_search, cp_radius, few_a_place, grid_join, grid_pairs, ranked
from .trees import halving_leaves


@dataclass(frozen=True)
class Layers:
    objects: DataFrame
    floors: tuple[float, ...]  # cmp values, falling; the last is g
    g: float
    tau: int
    metric: Metric
    domain: Domain
    n: int
    hot: DataFrame  # (id, nn_id, cmp): hot points with their nearest
    log: dict[str, int] = field(default_factory=dict)

    @property
    def m(self) -> int:
        return len(self.floors)


def tau_of(tau: int, n: int) -> int:
    return max(1, min(tau, n // 2))


# -- thresholds ---------------------------------------------------------------------------------------------------


def threshold(scores: DataFrame, tau: int) -> float | None:
    """g as a comparison value: the tau-th smallest score (the largest there is, with fewer)."""
    return scores.orderBy("cmp").limit(tau).agg(F.max("cmp")).first()[0]


def hot_points(scores: DataFrame, tau: int) -> tuple[DataFrame, float | None]:
    """Points with a score up to g, ties at g included; (id, nn_id, cmp), g."""
    g = threshold(scores, tau)
    return scores.where(F.col("cmp") <= (g if g is not None else -1.0)), g


def hot_pairs(scores: DataFrame, tau: int) -> DataFrame:
    """(lo, hi, cmp): the nearest pairs of hot points, mutual pairs once."""
    hot, _ = hot_points(scores, tau)
    return hot.select(F.least("id", "nn_id").alias("lo"), F.greatest("id", "nn_id").alias("hi"), "cmp").dropDuplicates(["lo", "hi"])


# -- the four building steps --------------------------------------------------------------------------------------


def median_floors(histogram: dict[float, int], stop: float) -> list[float]:
    """Floors by repeated upper medians over {power of two: points}, until the median of what is left is at most ``stop``.

    Points at or above a floor leave with it.
    """
    left = dict(histogram)
    floors: list[float] = []
    while left:
        total = sum(left.values())
        rank, seen, median = total // 2, 0, 0.0
        for value in sorted(left):
            seen += left[value]
            if seen > rank:
                median = value
                break
        if median <= stop or median == 0:
            break
        floors.append(median)
        left = {v: c for v, c in left.items() if v < median}
    return floors


def layer_column(value: Column, floors: list[float]) -> Column:
    """The first layer whose floor the value reaches, else the last; the last floor is not asked for."""
    out = F.lit(len(floors))
    for i in range(len(floors) - 2, -1, -1):
        out = F.when(value >= floors[i], F.lit(i + 1)).otherwise(out)
    return out.cast("int")


def seed_layers(leaves: DataFrame, tau: int, metric: Metric, domain: Domain) -> tuple[DataFrame, list[float]]:
    """(objects with layer, floors as distances): layers by the sides of leaf cubes; one histogram of at most 64 rows decides all floors."""
    rows = {r[0]: r[1] for r in leaves.groupBy("exp").count().collect()}
    n = sum(rows.values())
    tau = tau_of(tau, n)
    seen, small = 0, 0
    for e in sorted(rows):
        seen += rows[e]
        small = e
        if seen >= 2 * tau:
            break
    d = len(coords(leaves))
    stop = 2 * metric.diam(d) * domain.unit * 2.0**small
    floors = [*median_floors({domain.unit * 2.0**e: c for e, c in rows.items()}, stop), stop]
    side = F.lit(domain.unit) * F.pow(F.lit(2.0), F.col("exp"))
    return leaves.withColumn("layer", layer_column(side, floors)), floors


def at_layer(values: list[float]) -> Column:
    """The value of a row's layer."""
    return F.element_at(F.array(*[F.lit(float(v)) for v in values]), F.col("layer"))


def _level(r: float) -> int:
    return math.ceil(math.log2(r)) if r > 0 else -1000


def floor_scores(objects: DataFrame, floors: list[float], metric: Metric = EUCLID) -> DataFrame:
    """objects with (d_cmp, nn_id, exact): the nearest other within the layer's floor, else the floor as a lower bound.

    A point of layer i asks layers 1 to i, each within that layer's floor, and both ends learn of each other. Places ask
    and answer, by their smallest id; the points of a place with several have each other.
    """
    xs = coords(objects)
    if many_axes(xs, metric):
        # what all these asks give together is the nearest within a point's own floor
        limit = at_layer([metric.to_cmp(f) for f in floors])
        best = nearest_within(objects.withColumn("rho", at_layer(floors)), objects, metric, all_ask=True).select("id", "nn_id", "cmp")
        known = F.col("cmp").isNotNull() & (F.col("cmp") <= limit)
        return objects.join(best, "id", "left").select(*objects.columns, F.when(known, F.col("cmp")).otherwise(limit).alias("d_cmp"), F.when(known, F.col("nn_id")).alias("nn_id"), known.alias("exact"))
    sides = [side_for(2 * metric.reach(f)) if f > 0 else 1.0 for f in floors]
    pick = lambda values: F.element_at(F.array(*[F.lit(float(v)) for v in values]), F.col("j"))
    # the points of a place may lie in several layers; any pair of places is met within the floors of both whichever stands for them
    places = cut(objects.groupBy(*xs).agg(F.min("id").alias("id"), F.min("layer").alias("layer"), F.count("*").alias("n")))
    build = places.select("id", "layer", *xs).withColumn("j", F.col("layer")).withColumn("side", pick(sides))
    build = build.withColumns({f"_c{a}": cell(F.col(x), F.col("side")) for a, x in enumerate(xs[:AXES])})
    probe = places.select("id", "layer", *xs).withColumn("j", F.explode(F.sequence(F.lit(1), F.col("layer")))).withColumn("r", pick([metric.reach(f) for f in floors])).withColumn("side", pick(sides))
    for a, x in enumerate(xs[:AXES]):
        probe = probe.withColumn(f"_c{a}", F.explode(ball_cells(F.col(x), F.col("r"), F.col("side"))))
    on = (F.col("a.j") == F.col("b.j")) & (F.col("a.id") != F.col("b.id"))
    for a in range(min(AXES, len(xs))):
        on = on & (F.col(f"a._c{a}") == F.col(f"b._c{a}"))
    limit = lambda side: F.element_at(F.array(*[F.lit(metric.to_cmp(f)) for f in floors]), F.col(f"{side}.layer"))
    cmp = metric.between("a", "b", xs)
    met = probe.alias("a").join(build.alias("b"), on).select(F.col("a.id").alias("p"), F.col("b.id").alias("o"), cmp.alias("cmp"), limit("a").alias("pl"), limit("b").alias("ol")).where(F.col("cmp") <= F.greatest("pl", "ol"))
    both = met.where("cmp <= pl").select(F.col("p").alias("id"), F.struct("cmp", F.col("o").alias("nn_id")).alias("best")).unionByName(met.where("cmp <= ol").select(F.col("o").alias("id"), F.struct("cmp", F.col("p").alias("nn_id")).alias("best")))
    # of places with several points nobody asks farther
    lone = both.join(places.where("n = 1").select("id"), "id", "left_semi").groupBy("id").agg(F.min("best").alias("best"))
    full = places.where("n > 1").select(*xs, F.col("id").alias("rep"))
    same = objects.select("id", *xs).join(full, xs).select("id", "rep")
    second = same.where("id <> rep").groupBy("rep").agg(F.min("id").alias("nn_id"))
    zero = lambda nn: F.struct(F.lit(0.0).alias("cmp"), F.col(nn).alias("nn_id")).alias("best")
    best = lone.unionByName(same.where("id <> rep").select("id", zero("rep"))).unionByName(second.select(F.col("rep").alias("id"), zero("nn_id")))
    own = F.element_at(F.array(*[F.lit(metric.to_cmp(f)) for f in floors]), F.col("layer"))
    return objects.join(best, "id", "left").select(
        *objects.columns, F.coalesce("best.cmp", own).alias("d_cmp"), F.col("best.nn_id").alias("nn_id"), F.col("best").isNotNull().alias("exact")
    )


def power_floor(cmp: Column, metric: Metric) -> Column:
    """The largest power of two (as an exponent) that is at most the distance; exact for squared values by way of the comparison value."""
    guess = F.floor(F.log2(metric.dist(cmp)))
    low = F.pow(F.lit(2.0), guess)
    as_cmp = lambda d: d * d if metric.kind in ("euclidean", "weighted") else (F.pow(d, F.lit(metric.p)) if metric.kind == "minkowski" else d)
    return F.when(as_cmp(low) > cmp, guess - 1).when(as_cmp(low * 2) <= cmp, guess + 1).otherwise(guess).cast("int")


def refine_layers(objects: DataFrame, g: float, metric: Metric = EUCLID) -> tuple[DataFrame, list[float]]:
    """(objects with new layers, floors as cmp): medians of the values rounded down to powers of two, the last floor g."""
    keyed = objects.withColumn("u", F.when(F.col("d_cmp") > 0, power_floor(F.col("d_cmp"), metric)))
    rows = {r[0]: r[1] for r in keyed.groupBy("u").count().collect()}
    hist = {(2.0**u if u is not None else 0.0): c for u, c in rows.items()}
    floors = [metric.to_cmp(f) for f in median_floors(hist, metric.from_cmp(g))]
    floors = [f for f in floors if f > g] + [g]
    return objects.withColumn("layer", layer_column(F.col("d_cmp"), floors)), floors


def layer_cells(objects: DataFrame, floors: list[float], metric: Metric = EUCLID) -> DataFrame:
    """(layer, c0.., n_later, n_own): cubes with the layer's floor as side, over the points of that layer and later ones."""
    xs = coords(objects)
    sides = [side_for(metric.from_cmp(f)) if f > 0 else 1.0 for f in floors]
    own = objects.withColumn("own", F.col("layer")).withColumn("layer", F.explode(F.sequence(F.lit(1), F.col("own"))))
    side = F.element_at(F.array(*[F.lit(s) for s in sides]), F.col("layer"))
    placed = own.withColumns({f"c{a}": cell(F.col(x), side) for a, x in enumerate(xs)})
    return placed.groupBy("layer", *[f"c{a}" for a in range(len(xs))]).agg(F.count_if(F.col("own") > F.col("layer")).alias("n_later"), F.count_if(F.col("own") == F.col("layer")).alias("n_own"))


def build_layers(pts: DataFrame, tau: int = 100, metric: Metric = EUCLID, domain: Domain | None = None, leaves: DataFrame | None = None) -> Layers:
    xs = coords(pts)
    dom = domain or Domain.of(pts)
    leaves = leaves if leaves is not None else halving_leaves(pts.select("id", *xs), dom)
    seeded, seeds = seed_layers(cut(leaves), tau, metric, dom)
    valued = cut(floor_scores(seeded.select("id", *xs, "layer"), seeds, metric))
    n = valued.count()
    t = tau_of(tau, n)
    scores = valued.where("exact").select("id", "nn_id", F.col("d_cmp").alias("cmp"))
    hot, g = hot_points(scores, t)
    g = g if g is not None else 0.0
    objects, floors = refine_layers(valued, g, metric)
    return Layers(cut(objects), tuple(floors), g, tau, metric, dom, n, cut(hot))


# -- checks -------------------------------------------------------------------------------------------------------


def constraints(objects: DataFrame, floors: tuple[float, ...], g: float, metric: Metric = EUCLID) -> DataFrame:
    """One row: whether floors halve down to g, sizes halve towards the tail, and values reach their floors."""
    rows = {r[0]: r[1] for r in objects.groupBy("layer").count().collect()}
    sizes = [rows.get(i + 1, 0) for i in range(len(floors))]
    dist = [metric.from_cmp(f) for f in floors]
    falls = all(a >= 2 * b * (1 - 1e-12) for a, b in zip(dist[:-2], dist[1:-1], strict=True)) and all(f > floors[-1] for f in floors[:-1])
    tails = all(s >= sum(sizes[i + 1 :]) for i, s in enumerate(sizes[:-1]))
    own = F.element_at(F.array(*[F.lit(f) for f in floors]), F.col("layer"))
    low = objects.where((F.col("layer") < len(floors)) & (F.col("d_cmp") < own)).count()
    return objects.sparkSession.createDataFrame([(falls, tails, low, floors[-1] >= g)], "floors_halve boolean, tails_halve boolean, below_floor long, last_is_g boolean")


def floor_violations(objects: DataFrame, floors: tuple[float, ...], scores: DataFrame) -> DataFrame:
    """Points of any but the last layer whose true score is below their layer's floor: none in a sound state."""
    own = F.element_at(F.array(*[F.lit(f) for f in floors]), F.col("layer"))
    return objects.where(F.col("layer") < len(floors)).join(scores.select("id", "cmp"), "id").where(F.col("cmp") < own).select("id", "layer", "cmp")


# -- search -------------------------------------------------------------------------------------------------------


def hot_pair_table(state: Layers) -> DataFrame:
    return state.hot.select(F.least("id", "nn_id").alias("lo"), F.greatest("id", "nn_id").alias("hi"), "cmp").dropDuplicates(["lo", "hi"])


def cp_layers(state: Layers, k: int) -> tuple[DataFrame, dict[str, int]]:
    """((rank, lo, hi, dist), counters): closure over the hot pairs where they suffice, else tails of layers, each within the floor of the layer before."""
    xs = coords(state.objects)
    pts = state.objects.select("id", "layer", *xs)
    hp = hot_pair_table(state)
    if hp.limit(k).count() >= k:
        return ranked(closure_search(hp, pts.select("id", *xs), k, state.metric, state.domain), k, state.metric), {"layers": 0, "points": 0}
    for lo in range(state.m, 1, -1):
        tail = pts.where(F.col("layer") >= lo)
        cap = state.floors[lo - 2]
        # pairs that touch an earlier layer are at least cap long
        met = grid_pairs(few_a_place(tail.select("id", *xs), k), state.metric.from_cmp(cap), state.metric).where(F.col("cmp") < cap)
        top = cut(met.orderBy("cmp", "lo", "hi").limit(k))
        if top.count() >= k:
            return ranked(top, k, state.metric), {"layers": state.m - lo + 1, "points": tail.count()}
    return ranked(cp_radius(pts.select("id", *xs), k, state.metric, state.domain), k, state.metric), {"layers": state.m, "points": state.n}


# -- dynamics -----------------------------------------------------------------------------------------------------


def _count(state: Layers, what: str) -> dict[str, int]:
    return {**state.log, what: state.log.get(what, 0) + 1}


def expire(state: Layers, ids: DataFrame) -> Layers:
    """Without the points of ``ids``: floors stay valid, so only hot points whose nearest left are repaired, within g and the last layer."""
    xs = coords(state.objects)
    objects = cut(state.objects.join(ids.select("id"), "id", "left_anti"))
    gone = ids.select(F.col("id").alias("nn_id"))
    alive = state.hot.join(ids.select("id"), "id", "left_anti")
    stay = alive.join(gone, "nn_id", "left_anti").select("id", "nn_id", "cmp")
    lost = alive.join(gone, "nn_id", "left_semi").select("id")
    last = objects.where(F.col("layer") == state.m).select("id", *xs)
    # ties at g can make nearly all points hot, so this is no broadcast
    look = last.join(cut(lost), "id", "left_semi")
    # of a place only the two smallest ids can be anybody's nearest
    met = grid_join(look, few_a_place(last, 1), state.metric.from_cmp(state.g), state.metric, F.col("a.id") != F.col("b.id")).where(F.col("cmp") <= state.g)
    again = met.groupBy("a_id").agg(F.min(F.struct("cmp", "b_id")).alias("b")).select(F.col("a_id").alias("id"), F.col("b.b_id").alias("nn_id"), F.col("b.cmp").alias("cmp"))
    return replace(state, objects=objects, hot=cut(stay.unionByName(again)), n=objects.count())


def scanned(state: Layers, probes: DataFrame, objects: DataFrame) -> DataFrame:
    """(id, layer, d_cmp, nn_id, exact) for probes (id, x..): layers are asked in turn, each within its floor.

    The scan of a probe stops at the first layer in whose grid no later point lies near; that comes from counts alone. In
    many axes cells of three stop no scan, and all layers are asked at once within the first floor.
    """
    xs = coords(probes)
    if many_axes(xs, state.metric):
        top = state.floors[0]
        near = nearest_within(probes.select("id", *xs, F.lit(state.metric.from_cmp(top)).alias("rho")), objects, state.metric, state.n).where(F.col("cmp") <= top)
        both = probes.select("id", *xs).join(near, "id", "left").select("id", *xs, F.coalesce("cmp", F.lit(top)).alias("d_cmp"), "nn_id", F.col("cmp").isNotNull().alias("exact"))
        return both.withColumn("layer", layer_column(F.col("d_cmp"), list(state.floors)))
    dist = [state.metric.from_cmp(f) for f in state.floors]
    reach = [state.metric.reach(f) for f in dist]
    m = state.m
    pick = lambda values, key: F.element_at(F.array(*[F.lit(float(v)) for v in values]), F.col(key))
    sides = [side_for(2 * r) if r > 0 else 1.0 for r in reach]

    def dealt(df: DataFrame, key: str) -> DataFrame:
        s = df.withColumn("side", pick(sides, key)).withColumn("r", pick(reach, key))
        for a, x in enumerate(xs[:AXES]):
            s = s.withColumn(f"_c{a}", F.explode(ball_cells(F.col(x), F.col("r"), F.col("side"))))
        return s

    cs = [f"_c{a}" for a in range(min(AXES, len(xs)))]
    asked = dealt(probes.select("id", *xs).withColumn("j", F.explode(F.sequence(F.lit(1), F.lit(m)))), "j")
    # counts of later points by cell; a probe's own row, where it is an object, is taken off
    later = objects.select("id", *xs, "layer").withColumn("j", F.explode(F.when(F.col("layer") > 1, F.sequence(F.lit(1), F.col("layer") - 1)).otherwise(F.array().cast("array<int>"))))
    later = later.withColumn("side", pick(sides, "j")).withColumns({c: cell(F.col(x), F.col("side")) for c, x in zip(cs, xs, strict=False)})
    cells = later.groupBy("j", *cs).agg(F.count("*").alias("n_later"))
    selves = later.join(probes.select("id"), "id", "left_semi").groupBy("id", "j").agg(F.lit(1).alias("self"))
    seen = asked.join(cells, ["j", *cs], "left").groupBy("id", "j").agg(F.sum(F.coalesce("n_later", F.lit(0))).alias("n"))
    seen = seen.join(selves, ["id", "j"], "left").withColumn("n", F.col("n") - F.coalesce("self", F.lit(0)))
    stop = seen.groupBy("id").agg(F.coalesce(F.min(F.when(F.col("n") == 0, F.col("j"))), F.lit(m)).alias("stop"))
    build = few_a_place(objects.select("id", *xs, F.col("layer").alias("j")), 1, "j").withColumn("side", pick(sides, "j")).withColumns({c: cell(F.col(x), F.col("side")) for c, x in zip(cs, xs, strict=False)})
    on = (F.col("a.j") == F.col("b.j")) & (F.col("a.id") != F.col("b.id"))
    for c in cs:
        on = on & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    near = asked.join(stop, "id").where("j <= stop")
    cap = F.element_at(F.array(*[F.lit(f) for f in state.floors]), F.col("j"))
    met = near.alias("a").join(build.alias("b"), on).select(F.col("a.id").alias("id"), F.col("a.j").alias("j"), F.struct(state.metric.between("a", "b", xs).alias("cmp"), F.col("b.id").alias("nn_id")).alias("best")).where(F.col("best.cmp") <= cap)
    best = met.groupBy("id").agg(F.min("best").alias("best"))
    last = F.element_at(F.array(*[F.lit(f) for f in state.floors]), F.col("stop"))
    sure = F.col("best").isNotNull() & (F.col("best.cmp") <= last)
    value = F.when(sure, F.col("best.cmp")).otherwise(last)
    return probes.select("id", *xs).join(stop, "id").join(best, "id", "left").select("id", *xs, value.alias("d_cmp"), F.when(sure, F.col("best.nn_id")).alias("nn_id"), sure.alias("exact")).withColumn("layer", layer_column(F.col("d_cmp"), list(state.floors)))


def arrive(state: Layers, fresh: DataFrame) -> Layers:
    """With new points (id, x..): each is placed by its value against the set and its fellows, and points that it comes within the floor of are placed anew."""
    xs = coords(state.objects)
    fresh = cut(fresh.select("id", *xs))
    if not fresh.take(1):
        return state
    if state.n == 0 or state.m == 0:
        return replace(build_layers(fresh, state.tau, state.metric, state.domain), log=state.log)
    top = state.floors[0]
    alone = scanned(state, fresh, state.objects)
    # the new points among each other, within the first floor
    if many_axes(xs, state.metric):
        peers = nearest_within(fresh.withColumn("rho", F.lit(state.metric.from_cmp(top))), fresh, state.metric).select(F.col("id").alias("a_id"), F.col("nn_id").alias("b_id"), "cmp").where(F.col("cmp") <= top)
    else:
        peers = grid_join(fresh, few_a_place(fresh, 1), state.metric.from_cmp(top), state.metric, F.col("a.id") != F.col("b.id")).where(F.col("cmp") <= top)
    peer = peers.groupBy("a_id").agg(F.min(F.struct("cmp", "b_id")).alias("p"))
    both = alone.join(peer, alone.id == peer.a_id, "left")
    other = F.coalesce("p.cmp", F.lit(top))
    value = F.least("d_cmp", other)
    exact = F.when(F.col("p").isNotNull() & (F.col("p.cmp") <= F.col("d_cmp")), F.lit(True)).otherwise(F.col("exact") & (F.col("d_cmp") <= other))
    nn = F.when(F.col("p").isNotNull() & (F.struct("p.cmp", "p.b_id") < F.struct(F.col("d_cmp").alias("cmp"), F.coalesce("nn_id", F.lit(2**62)).alias("b_id"))), F.col("p.b_id")).otherwise(F.col("nn_id"))
    placed = both.select("id", *xs, value.alias("d_cmp"), F.when(exact, nn).alias("nn_id"), exact.alias("exact")).withColumn("layer", layer_column(F.col("d_cmp"), list(state.floors)))
    cols = ["id", *xs, "layer", "d_cmp", "nn_id", "exact"]
    placed = cut(placed.select(*cols))
    # existing points within their own layer's floor of a new one
    touched = None
    if many_axes(xs, state.metric):
        own = state.objects.select("id", *xs, at_layer([state.metric.from_cmp(f) for f in state.floors]).alias("rho"), at_layer(list(state.floors)).alias("floor"))
        touched = nearest_within(own, fresh, state.metric).join(own.select("id", "floor"), "id").where(F.col("cmp") <= F.col("floor")).select("id")
    for i, f in enumerate(state.floors if touched is None else ()):
        own = state.objects.where(F.col("layer") == i + 1).select("id", *xs)
        hit = grid_join(own, few_a_place(fresh, 0), state.metric.from_cmp(f), state.metric).where(F.col("cmp") <= f).select(F.col("a_id").alias("id"))
        touched = hit if touched is None else touched.unionByName(hit)
    touched = cut(touched.distinct())
    whole = cut(state.objects.select(*cols).unionByName(placed))
    again = cut(scanned(state, whole.join(touched, "id", "left_semi").select("id", *xs), whole).select(*cols))
    objects = cut(whole.join(touched, "id", "left_anti").select(*cols).unionByName(again))
    news = placed.unionByName(again).where("exact").select("id", "nn_id", F.col("d_cmp").alias("cmp")).where(F.col("cmp") <= max(state.g, 0.0))
    known = state.hot.join(touched, "id", "left_anti").select("id", "nn_id", "cmp")
    return update_hot(replace(state, objects=objects, n=objects.count()), known.unionByName(news))


def update_hot(state: Layers, hot: DataFrame) -> Layers:
    """The hot set from candidates that include all points with a score up to g; g shrinks only while more than tau pairs are hot."""
    hot = cut(hot)
    g, floors = state.g, state.floors
    if hot.count() > tau_of(state.tau, state.n):
        new = threshold(hot, tau_of(state.tau, state.n))
        if new is not None and new < g:
            g = new
            hot = cut(hot.where(F.col("cmp") <= g))
    last = floors[-1]
    if state.metric.from_cmp(g) <= state.metric.from_cmp(last) / 2 and g > 0:
        floors = (*floors[:-1], g)
    return replace(state, hot=hot, g=g, floors=floors)


def capped(state: Layers, lo: int) -> DataFrame:
    """objects of layers lo and later, valued anew: the nearest inside the tail, or the floor of the layer before as a cap."""
    xs = coords(state.objects)
    tail = state.objects.where(F.col("layer") >= lo).select("id", *xs)
    cap = state.floors[lo - 2]
    if many_axes(xs, state.metric):
        met = nearest_within(tail.withColumn("rho", F.lit(state.metric.from_cmp(cap))), tail, state.metric, all_ask=True).select(F.col("id").alias("a_id"), F.col("nn_id").alias("b_id"), "cmp").where(F.col("cmp") < cap)
    else:
        met = grid_join(tail, few_a_place(tail, 1), state.metric.from_cmp(cap), state.metric, F.col("a.id") != F.col("b.id")).where(F.col("cmp") < cap)
    best = met.groupBy("a_id").agg(F.min(F.struct("cmp", "b_id")).alias("b"))
    return cut(tail.join(best, tail.id == best.a_id, "left").select("id", *xs, F.coalesce("b.cmp", F.lit(cap)).alias("d_cmp"), F.col("b.b_id").alias("nn_id"), F.col("b").isNotNull().alias("exact")))


def refine_tail(state: Layers, lo: int, valued: DataFrame, g: float, what: str) -> Layers:
    """Layers lo and later replaced: points at the cap go to the layer before, the rest get new floors down to g."""
    xs = coords(state.objects)
    cols = ["id", *xs, "layer", "d_cmp", "nn_id", "exact"]
    cap = state.floors[lo - 2]
    up = valued.where(F.col("d_cmp") >= cap).withColumn("layer", F.lit(lo - 1))
    rest, floors = refine_layers(valued.where(F.col("d_cmp") < cap), g, state.metric)
    # a floor is worth a layer only below the one before it by half
    floors = [f for f in floors[:-1] if 2 * state.metric.from_cmp(f) <= state.metric.from_cmp(cap)] + [g]
    rest = rest.withColumn("layer", layer_column(F.col("d_cmp"), floors) + F.lit(lo - 1))
    head = state.objects.where(F.col("layer") < lo).select(*cols)
    objects = cut(head.unionByName(up.select(*cols)).unionByName(rest.withColumn("layer", F.col("layer").cast("int")).select(*cols)))
    hot = cut(valued.where("exact").select("id", "nn_id", F.col("d_cmp").alias("cmp")).where(F.col("cmp") <= g))
    return replace(state, objects=objects, floors=(*state.floors[: lo - 1], *floors), g=g, hot=hot, log=_count(state, what))


def relayer_hot(state: Layers) -> Layers:
    """Hot pairs anew from the last layers, one more at a time until tau scores lie under the next floor; from scratch where none do."""
    xs = coords(state.objects)
    t = tau_of(state.tau, state.n)
    for lo in range(state.m, 1, -1):
        valued = capped(state, lo)
        under = valued.where("exact").select(F.col("d_cmp").alias("cmp"))
        if under.limit(t).count() >= t:
            return refine_tail(state, lo, valued, threshold(under, t), "hot")
    fresh = build_layers(state.objects.select("id", *xs), state.tau, state.metric, state.domain)
    return replace(fresh, log=_count(state, "full"))


def relayer_tail(state: Layers, lo: int, what: str) -> Layers:
    """Layers lo and later refined on values computed anew under the cap."""
    if lo < 2:
        xs = coords(state.objects)
        return replace(build_layers(state.objects.select("id", *xs), state.tau, state.metric, state.domain), log=_count(state, "full"))
    valued = capped(state, lo)
    hot = valued.where("exact").where(F.col("d_cmp") <= state.g)
    g = state.g if hot.take(1) else 0.0
    return refine_tail(state, lo, valued, g, what)


def reserve_pairs(state: Layers) -> DataFrame:
    """(lo, hi, cmp): nearest pairs in the last layer with a distance from its floor to twice that, kept against frequent splits and merges."""
    xs = coords(state.objects)
    last = state.objects.where(F.col("layer") == state.m).select("id", *xs)
    floor = state.metric.from_cmp(state.floors[-1])
    return grid_pairs(last, 2 * floor, state.metric).where(F.col("cmp") >= state.floors[-1])


def aux_leaves(known: DataFrame | None, state: Layers, lo: int, turn: int, keep: int = 4) -> DataFrame:
    """(id, exp, turn): leaf cubes of the points that took part in the last ``keep`` repairs, those of layers ``lo`` and later taken anew.

    A small table beside the state, from which a repair of these points can seed its layers without a tree over all points.
    """
    xs = coords(state.objects)
    tail = state.objects.where(F.col("layer") >= lo).select("id", *xs)
    now = halving_leaves(tail, state.domain).select("id", "exp", F.lit(turn).alias("turn"))
    if known is None:
        return cut(now)
    alive = known.where(F.col("turn") > turn - keep).join(state.objects.select("id"), "id", "left_semi").join(tail.select("id"), "id", "left_anti")
    return cut(now.unionByName(alive.select("id", "exp", "turn")))


def maintained(state: Layers) -> Layers:
    """Checks the three triggers and repairs: too few hot pairs, a layer smaller than its tail, a last layer with few hot points."""
    if state.n == 0:
        return state
    if hot_pair_table(state).count() < tau_of(state.tau, state.n) / 2:
        state = relayer_hot(state)
    sizes = {r[0]: r[1] for r in state.objects.groupBy("layer").count().collect()}
    for i in range(1, state.m):
        tail = sum(sizes.get(j, 0) for j in range(i + 1, state.m + 1))
        if sizes.get(i, 0) < tail:
            state = relayer_tail(state, max(2, i), "tail") if i > 1 else relayer_tail(state, 1, "tail")
            sizes = {r[0]: r[1] for r in state.objects.groupBy("layer").count().collect()}
            break
    if state.m > 1 and 2 * state.hot.count() < sizes.get(state.m, 0):
        state = relayer_tail(state, state.m, "split")
    return state


def apply_batch(state: Layers, fresh: DataFrame | None, gone: DataFrame | None) -> Layers:
    """One batch of the change feed: deletions, then insertions as a set, then the triggers."""
    if gone is not None:
        state = expire(state, gone)
    if fresh is not None:
        state = arrive(state, fresh)
    return maintained(state)


#: Values of tau that are suggested, the costs of an update (a + b tau).
TAUS = (10, 20, 50, 100, 200, 500, 1000, 2000, 5000)
COST = (1.0, 0.02)


def tau_column(k_mean: Column, queries: Column, updates: Column, n: Column) -> Column:
    """suggest_tau for the rows of a table."""
    a, b = COST

    def cost(t: Column) -> Column:
        parts = F.greatest(F.lit(0), F.ceil(F.log2(F.greatest(F.lit(1.0), k_mean / t)))) + 1
        return updates * (a + b * t) + queries * ((F.pow(F.lit(2.0), parts) - 1) * t + k_mean * k_mean) * 0.01

    # ties to the smaller
    sized = F.filter(F.array(*[F.lit(t) for t in TAUS]), lambda t: t <= F.greatest(F.lit(10), F.floor(n / 2)))
    return F.array_min(F.transform(sized, lambda t: F.struct(cost(t).alias("cost"), t.alias("tau"))))["tau"]


def suggest_tau(k_mean: float, queries: float, updates: float, n: int, a: float = COST[0], b: float = COST[1]) -> int:
    """The tau of least estimated cost: updates cost a + b tau each, a query the (2^j - 1) tau points of the layers that k needs."""
    grid = [t for t in TAUS if t <= max(10, n // 2)]

    def cost(t: int) -> float:
        j = max(0, math.ceil(math.log2(max(1.0, k_mean / t)))) + 1
        return updates * (a + b * t) + queries * ((2**j - 1) * t + k_mean**2) * 0.01

    return min(grid, key=cost)

