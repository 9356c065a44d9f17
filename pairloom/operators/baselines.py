"""The structures that layers and the dense-cube tree are compared with; each gives the same exact answer.

Each baseline finds all nearest neighbours (or keeps pairs) with its own way of pruning and answers by closure.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cubes import AXES, Domain, cell, neighbours, side_for
from ..functions.metric import Metric, coords
from ..plans.scratch import cut
from .near import PART, many_axes, matrix, nearest_in_groups, nearest_of
from .layers import Layers, cp_layers, hot_points, tau_of
from .pairs import EUCLID, FEW_PAIRS, all_nearest, all_pairs, closure_search, cp_radius, distance_bound, few_a_place, grid_join, grid_pairs, in_order, nearest_pairs, ranked
from .trees import dense_leaves, dense_tree, halving_leaves, leaf_nearest

#: Points of a box or ball.
FANOUT = 64
#: Boxes or pivots up to this number are broadcast; more boxes are met from the top down.
MOST_BOXES = 4_096
#: Shells of a ball.
SHELLS = 16
#: Points of a block, and of them at once, where all pairs are compared.
BLOCK = 8_192
CHUNK = 64


class Unsupported(ValueError):
    """A buffer is asked for more pairs than it holds."""


def cp_brute(pts: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    """Every pair is compared, block against block of points; of a place only the k + 1 smallest ids take part, as others are in no answer."""
    few = cut(few_a_place(pts.select("id", *coords(pts)), k))
    n = few.count()
    few_pairs = n * n <= FEW_PAIRS or metric.kind == "minkowski"  # powers may round otherwise outside Spark
    return ranked(all_pairs(few, metric) if few_pairs else block_pairs(few, n, k, metric), k, metric)


def block_pairs(pts: DataFrame, n: int, k: int, metric: Metric) -> DataFrame:
    """(lo, hi, cmp) with the k closest pairs: a task compares all pairs of two blocks of points and keeps its k first."""
    xs = coords(pts)
    blocks = max(2, -(-n // BLOCK))
    block = F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")
    # a block meets itself and every other one
    dealt = pts.withColumn("own", block).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.withColumns({"left": F.least("own", "other"), "right": F.greatest("own", "other")})

    def measure(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = None
        for j in range(len(xs)):
            gap = np.abs(a[:, j, None] - b[None, :, j])
            if metric.kind in ("euclidean", "weighted"):
                gap *= gap
            if metric.kind == "weighted":
                gap *= metric.weights[j]
            out = gap if out is None else np.maximum(out, gap, out=out) if metric.kind == "chebyshev" else np.add(out, gap, out=out)
        return out

    def run(part: pd.DataFrame) -> pd.DataFrame:
        left, right = part["left"].iloc[0], part["right"].iloc[0]
        (i, x), (j, y) = ((p["id"].to_numpy(), p[xs].to_numpy(np.float64)) for p in (part[part["own"] == left], part[part["own"] == right]))
        cmp, lo, hi = np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)
        for at in range(0, len(i), CHUNK):
            mine = i[at : at + CHUNK]
            found = measure(x[at : at + CHUNK], y)
            if left == right:
                found[mine[:, None] >= j[None]] = np.inf
            limit = cmp[-1] if len(cmp) == k else np.partition(found, k - 1, axis=None)[k - 1] if found.size >= k else np.inf
            a, b = np.nonzero((found <= limit) & (found < np.inf))
            if not len(a):
                continue
            cmp, lo, hi = np.r_[cmp, found[a, b]], np.r_[lo, np.minimum(mine[a], j[b])], np.r_[hi, np.maximum(mine[a], j[b])]
            first = np.lexsort((hi, lo, cmp))[:k]
            cmp, lo, hi = cmp[first], lo[first], hi[first]
        return pd.DataFrame({"lo": lo, "hi": hi, "cmp": cmp})

    # a number of its own, as tasks of few bytes take long
    return dealt.repartition(blocks * (blocks + 1) // 2, "left", "right").groupBy("left", "right").applyInPandas(run, "lo long, hi long, cmp double")


def _by_closure(pts: DataFrame, nearest: DataFrame, k: int, metric: Metric, best: int | None = None) -> DataFrame:
    np = nearest_pairs(cut(nearest))
    found = closure_search(np, pts.select("id", *coords(pts)), best or k, metric)
    return ranked(found, k, metric)


def cp_halving(pts: DataFrame, k: int, metric: Metric = EUCLID, domain: Domain | None = None) -> DataFrame:
    dom = domain or Domain.of(pts)
    return _by_closure(pts, leaf_nearest(halving_leaves(pts, dom), dom, metric), k, metric)


def cp_dense_tree(pts: DataFrame, k: int, metric: Metric = EUCLID, domain: Domain | None = None) -> DataFrame:
    dom = domain or Domain.of(pts)
    tree = cut(dense_tree(pts, dom))
    return _by_closure(pts, leaf_nearest(dense_leaves(pts, tree, dom), dom, metric), k, metric)


# -- boxes --------------------------------------------------------------------------------------------------------


def halved_boxes(pts: DataFrame, fanout: int = FANOUT) -> DataFrame:
    """pts with box: disjoint boxes by halving at medians, axis after axis."""
    xs = coords(pts)
    n = pts.count()
    out = pts.withColumn("box", F.lit(0).cast("long"))
    for r in range(max(0, math.ceil(math.log2(max(1, n / fanout))))):
        x = xs[r % len(xs)]
        mid = out.groupBy("box").agg(F.percentile_approx(x, 0.5, 1_000).alias("mid"))
        out = out.join(mid, "box").withColumn("box", F.col("box") * 2 + F.when(F.col(x) > F.col("mid"), 1).otherwise(0)).drop("mid")
        if r % 6 == 5:
            out = cut(out)
    return out


def packed_boxes(pts: DataFrame, fanout: int = FANOUT) -> DataFrame:
    """pts with box: sorted into slabs by the first axis, then into leaves by the next (sort-tile packing by range partitions of equal size)."""
    xs = coords(pts)
    n = pts.count()
    leaves = max(1, math.ceil(n / fanout))
    if len(xs) > AXES:  # tiles of all axes: of two alone they would reach over the whole of the others
        return tiled_boxes(pts, max(1, math.ceil(leaves ** (1 / len(xs)))))
    slabs = max(1, math.ceil(math.sqrt(leaves)))
    share = [i / slabs for i in range(1, slabs)]
    first = pts.agg(F.percentile_approx(xs[0], F.array(*[F.lit(s) for s in share]), 10_000)).first()[0] if share else []
    slab = sum((F.when(F.col(xs[0]) > v, 1).otherwise(0) for v in sorted(set(first or []))), F.lit(0))
    if len(xs) == 1:
        return pts.withColumn("box", slab.cast("long"))
    placed = pts.withColumn("slab", slab)
    cuts = placed.groupBy("slab").agg(F.percentile_approx(xs[1], F.array(*[F.lit(s) for s in share]) if share else F.array(F.lit(0.5)), 10_000).alias("cuts"))
    row = F.size(F.filter("cuts", lambda v: F.col(xs[1]) > v))
    return placed.join(cuts, "slab").withColumn("box", (F.col("slab") * (slabs + 1) + row).cast("long")).drop("slab", "cuts")


def tiled_boxes(pts: DataFrame, slabs: int) -> DataFrame:
    """pts with box: cut into ``slabs`` of equal size along each axis in turn."""
    out = pts.withColumn("box", F.lit(0).cast("long"))
    share = F.array(*[F.lit(i / slabs) for i in range(1, slabs)])
    for x in coords(pts) if slabs > 1 else []:
        cuts = out.groupBy("box").agg(F.percentile_approx(x, share, 10_000).alias("cuts"))
        row = F.size(F.filter("cuts", lambda v: F.col(x) > v))  # noqa: B023
        out = cut(out.join(cuts, "box").withColumn("box", F.col("box") * slabs + row).drop("cuts"))
    return out


def box_bound(boxed: DataFrame, metric: Metric) -> DataFrame:
    """boxed with rho; in many axes neighbours along one of them lie far, so all points of the box are compared (null for a point alone in it)."""
    xs = coords(boxed)
    if not many_axes(xs, metric):
        return box_radius(boxed, metric)
    found = nearest_in_groups(boxed.withColumn("r", F.lit(float("inf"))), boxed, "box", max(8, boxed.count() // PART))
    return found.select("id", *xs, "box", (F.sqrt("cmp") * (1 + 1e-12)).alias("rho"))


def box_radius(boxed: DataFrame, metric: Metric) -> DataFrame:
    """boxed with rho from the neighbours inside the box along the first axis; a point alone in its box takes the next of the whole order."""
    xs = coords(boxed)
    w = W.partitionBy("box").orderBy(xs[0], "id")
    here = [F.col(x) for x in xs]
    inside = F.least(metric.cmp(here, [F.lag(x).over(w) for x in xs]), metric.cmp(here, [F.lead(x).over(w) for x in xs]))
    near = boxed.withColumn("_in", inside)
    if not near.where("_in is null").take(1):
        return near.withColumn("rho", metric.dist(F.col("_in")) * (1 + 1e-12)).drop("_in")
    whole = in_order(near, [xs[0], "id"], ["id", *xs])
    out = F.least(metric.cmp(here, [F.col(f"prev_{x}") for x in xs]), metric.cmp(here, [F.col(f"next_{x}") for x in xs]))
    return whole.select(*boxed.columns, (metric.dist(F.coalesce("_in", out)) * (1 + 1e-12)).alias("rho"))


def box_levels(boxes: DataFrame) -> list[DataFrame]:
    """The boxes, and the boxes over runs of FANOUT of their numbers, up to a level of at most MOST_BOXES."""
    axes = [c[2:] for c in boxes.columns if c.startswith("lo")]
    levels = [boxes]
    while levels[-1].count() > MOST_BOXES:
        up = levels[-1].groupBy(F.floor(F.col("box") / FANOUT).cast("long").alias("box"))
        levels.append(cut(up.agg(*[F.min(f"lo{x}").alias(f"lo{x}") for x in axes], *[F.max(f"hi{x}").alias(f"hi{x}") for x in axes])))
    return levels


def box_asks(probes: DataFrame, boxes: DataFrame, metric: Metric) -> DataFrame:
    """(id, x.., rho, box): the boxes (box, lo.., hi..) that each probe's ball meets.

    Boxes are grouped by runs of their numbers, as often as it takes to get to a few; only that top is broadcast, and every
    step down is an equi-join on the group.
    """
    xs = coords(probes)
    levels = box_levels(boxes)
    gaps = [F.greatest(F.col(f"lo{x}") - F.col(x), F.col(x) - F.col(f"hi{x}"), F.lit(0.0)) for x in xs]
    near = metric.dist(metric.cmp(gaps, [F.lit(0.0) for _ in xs])) <= F.col("rho") * (1 + 1e-12)
    out = None
    for table in reversed(levels):
        if out is None:
            out = probes.select("id", *xs, "rho").join(F.broadcast(table), near)
        else:
            out = out.withColumnRenamed("box", "up").join(table.withColumn("up", F.floor(F.col("box") / FANOUT).cast("long")), "up").where(near)
        out = out.select("id", *xs, "rho", "box")
    return out


def nearest_box(points: DataFrame, boxes: DataFrame, metric: Metric) -> DataFrame:
    """points with box, the one of least distance to each, ties to the smaller number; found from the top down, one group a step."""
    xs = coords(points)
    levels = box_levels(boxes)
    gaps = [F.greatest(F.col(f"lo{x}") - F.col(x), F.col(x) - F.col(f"hi{x}"), F.lit(0.0)) for x in xs]
    far = F.struct(metric.cmp(gaps, [F.lit(0.0) for _ in xs]).alias("far"), "box")
    out = points.select("id", *xs).crossJoin(F.broadcast(levels[-1])).groupBy("id", *xs).agg(F.min(far).alias("b")).select("id", *xs, F.col("b.box").alias("up"))
    for table in reversed(levels[:-1]):
        below = out.join(table.withColumn("up", F.floor(F.col("box") / FANOUT).cast("long")), "up")
        out = below.groupBy("id", *xs).agg(F.min(far).alias("b")).select("id", *xs, F.col("b.box").alias("up"))
    return out.withColumnRenamed("up", "box")


def extents(boxed: DataFrame) -> DataFrame:
    xs = coords(boxed)
    return boxed.groupBy("box").agg(*[F.min(x).alias(f"lo{x}") for x in xs], *[F.max(x).alias(f"hi{x}") for x in xs])


def met_in_boxes(probes: DataFrame, boxed: DataFrame, boxes: DataFrame, metric: Metric) -> DataFrame:
    """(id, nn_id, cmp) of probes (id, x.., rho) among the points of the boxes that they meet."""
    xs = coords(boxed)
    if many_axes(xs, metric):
        asks = cut(box_asks(probes, boxes, metric).withColumnRenamed("rho", "r"))
        found = nearest_in_groups(asks, boxed, "box", max(8, asks.count() // PART)).where("cmp is not null")
        return found.groupBy("id").agg(F.min(F.struct("cmp", "nn_id")).alias("best")).select("id", "best.nn_id", "best.cmp")
    on = (F.col("a.box") == F.col("b.box")) & (F.col("a.id") != F.col("b.id"))
    # of a place only the two smallest ids can be anybody's nearest
    met = box_asks(probes, boxes, metric).alias("a").join(few_a_place(boxed.select("id", *xs, "box"), 1, "box").alias("b"), on)
    best = met.select(F.col("a.id").alias("id"), F.struct(metric.between("a", "b", xs).alias("cmp"), F.col("b.id").alias("nn_id")).alias("best"))
    return best.groupBy("id").agg(F.min("best").alias("best")).select("id", "best.nn_id", "best.cmp")


def box_nearest(boxed: DataFrame, metric: Metric) -> DataFrame:
    """All nearest neighbours over boxes: a point asks the boxes that its radius meets."""
    if many_axes(coords(boxed), metric):
        sized = cut(box_bound(boxed, metric).withColumn("rho", F.coalesce("rho", F.lit(float("inf")))))
        return met_in_boxes(sized, sized.drop("rho"), cut(extents(sized)), metric)
    sized = cut(box_radius(boxed, metric)).where("rho is not null")
    return met_in_boxes(sized, sized, cut(extents(sized)), metric)


def cp_boxes(pts: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    return _by_closure(pts, box_nearest(halved_boxes(pts.select("id", *coords(pts))), metric), k, metric)


def cp_rtree(pts: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    return _by_closure(pts, box_nearest(packed_boxes(pts.select("id", *coords(pts))), metric), k, metric)


# -- lists --------------------------------------------------------------------------------------------------------


def list_radius(pts: DataFrame, metric: Metric) -> DataFrame:
    """(id, x.., rho) from the neighbours on one sorted list an axis; points that agree on it are sorted by the other axes, so that they lie near."""
    xs = coords(pts)
    near = pts.select("id", *xs)
    here = [F.col(x) for x in xs]
    best = None
    for i, axis in enumerate(xs):
        near = in_order(near, [axis, *[x for x in xs if x != axis], "id"], xs)
        both = F.least(metric.cmp(here, [F.col(f"prev_{x}") for x in xs]), metric.cmp(here, [F.col(f"next_{x}") for x in xs]))
        near = near.withColumn(f"_n{i}", both).drop(*[f"prev_{x}" for x in xs], *[f"next_{x}" for x in xs])
        best = F.col(f"_n{i}") if best is None else F.least(best, F.col(f"_n{i}"))
    return near.select("id", *xs, (metric.dist(best) * (1 + 1e-12)).alias("rho"))


def cp_lists(pts: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    """One sorted list an axis: the radius comes from the neighbours on the lists, candidates from one list's buckets, the others are residual tests."""
    return _by_closure(pts, all_nearest(list_radius(pts, metric), metric, "rho", axes=1), k, metric)


# -- balls --------------------------------------------------------------------------------------------------------


def pivots_of(pts: DataFrame) -> DataFrame:
    """(pivot, px..): points of smallest hash, as many as the square root of the set, at most MOST_BOXES."""
    xs = coords(pts)
    most = min(MOST_BOXES, max(1, math.isqrt(pts.count())))
    return pts.orderBy(F.xxhash64("id"), "id").limit(most).select(F.col("id").alias("pivot"), *[F.col(x).alias(f"p{x}") for x in xs])


def ball_home(pts: DataFrame, centre: DataFrame, metric: Metric) -> DataFrame:
    """(id, x.., pivot, ring): each point's nearest pivot and its distance."""
    xs = coords(pts)
    if many_axes(xs, metric):
        return home_in_tasks(pts, centre)
    far = metric.dist(metric.cmp([F.col(x) for x in xs], [F.col(f"p{x}") for x in xs]))
    # at most MOST_BOXES pivots
    each = pts.select("id", *xs).crossJoin(F.broadcast(centre)).withColumn("ring", far)
    return each.groupBy("id", *xs).agg(F.min(F.struct("ring", "pivot")).alias("h")).select("id", *xs, F.col("h.pivot").alias("pivot"), F.col("h.ring").alias("ring"))


def home_in_tasks(pts: DataFrame, centre: DataFrame) -> DataFrame:
    """ball_home with the pivots, at most MOST_BOXES, as an array in each task."""
    xs = coords(pts)
    rows = sorted(tuple(r) for r in centre.select("pivot", *[f"p{x}" for x in xs]).collect())
    ids, at = np.array([r[0] for r in rows], np.int64), np.array([r[1:] for r in rows], float).reshape(-1, len(xs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = matrix(b, xs)
            cmp, nn = nearest_of(x, np.full(len(x), -1), np.full(len(x), np.inf), at, np.arange(len(ids)))
            yield b.append_column("pivot", pa.array(ids[nn])).append_column("ring", pa.array(np.sqrt(cmp)))

    return pts.select("id", *xs).mapInArrow(run, f"id long, {', '.join(f'{x} double' for x in xs)}, pivot long, ring double")


def ball_nearest(home: DataFrame, some: DataFrame, centre: DataFrame, metric: Metric) -> DataFrame:
    """(id, nn_id, cmp) of the points of ``some``, which are in their balls; the triangle inequality prunes balls and rings."""
    xs = coords(home)
    w = W.partitionBy("pivot").orderBy("ring", "id")
    here = [F.col(x) for x in xs]
    far = metric.dist(metric.cmp(here, [F.col(f"p{x}") for x in xs]))
    if many_axes(xs, metric):
        # the nearest in the own ball; a point of another ball is no nearer to its pivot's rival, the own one, than to its pivot
        mine = home.join(some.select("id"), "id", "left_semi").withColumn("r", F.lit(float("inf")))
        own = nearest_in_groups(mine, home, "pivot", max(8, home.count() // PART))
        own = cut(own.join(home.select("id", "ring"), "id").select("id", *xs, "ring", F.col("pivot").alias("home"), "nn_id", "cmp", F.coalesce(F.sqrt("cmp") * (1 + 1e-12), F.lit(float("inf"))).alias("r")))
        balls = F.broadcast(home.groupBy("pivot").agg(F.max("ring").alias("wide")).join(centre, "pivot"))
        meets = (F.col("pivot") != F.col("home")) & (far <= (F.col("wide") + F.col("r")) * (1 + 1e-9)) & (far <= (F.col("ring") + 2 * F.col("r")) * (1 + 1e-9))
        asks = cut(own.join(balls, meets).select("id", *xs, "r", "pivot"))
        found = nearest_in_groups(asks, home, "pivot", max(8, asks.count() // PART)).select("id", "nn_id", "cmp").unionByName(own.select("id", "nn_id", "cmp")).where("cmp is not null")
        return found.groupBy("id").agg(F.min(F.struct("cmp", "nn_id")).alias("best")).select("id", "best.nn_id", "best.cmp")
    inside = F.least(metric.cmp(here, [F.lag(x).over(w) for x in xs]), metric.cmp(here, [F.lead(x).over(w) for x in xs]))
    sized = home.withColumn("rho", F.coalesce(metric.dist(inside) * (1 + 1e-12), F.lit(float("inf")))).join(some.select("id"), "id", "left_semi")
    balls = F.broadcast(home.groupBy("pivot").agg(F.max("ring").alias("wide")).join(centre, "pivot"))
    asks = sized.select("id", *xs, "rho").join(balls, far <= (F.col("wide") + F.col("rho")) * (1 + 1e-12)).select("id", *xs, "rho", "pivot", far.alias("away"))
    # the rings of a ball are cut into shells, so that a point meets only the shells that its radius reaches
    step = F.greatest(F.col("wide") / SHELLS, F.lit(1e-300))
    wide = home.groupBy("pivot").agg(F.max("ring").alias("wide"))
    slack = F.col("rho") * (1 + 1e-9) + F.col("away") * 1e-12
    low, high = F.greatest(F.col("away") - slack, F.lit(0.0)), F.least(F.col("away") + slack, F.col("wide"))
    asked = asks.join(F.broadcast(wide), "pivot").where(low <= high).withColumn("shell", F.explode(F.sequence(F.floor(low / step), F.floor(high / step))))
    held = few_a_place(home, 1, "pivot").join(F.broadcast(wide), "pivot").withColumn("shell", F.floor(F.col("ring") / step))
    on = (F.col("a.pivot") == F.col("b.pivot")) & (F.col("a.shell") == F.col("b.shell")) & (F.col("a.id") != F.col("b.id"))
    met = asked.alias("a").join(held.alias("b"), on).select(F.col("a.id").alias("id"), F.struct(metric.between("a", "b", xs).alias("cmp"), F.col("b.id").alias("nn_id")).alias("best"))
    return met.groupBy("id").agg(F.min("best").alias("best")).select("id", "best.nn_id", "best.cmp")


def cp_ball(pts: DataFrame, k: int, metric: Metric = EUCLID) -> DataFrame:
    """Balls around sampled pivots; the closure runs over the 2k best nearest pairs."""
    centre = cut(pivots_of(pts))
    home = cut(ball_home(pts, centre, metric))
    return _by_closure(pts, ball_nearest(home, home, centre, metric), k, metric, 2 * k)


# -- sieve --------------------------------------------------------------------------------------------------------


def sieve(pts: DataFrame, tau: int = 100, seed: int = 1, metric: Metric = EUCLID, max_rounds: int = 48) -> Layers:
    """Layers by repeated random pivots: points with nobody in the cubes around them, at the pivot's distance to its nearest, drop out with that floor."""
    xs = coords(pts)
    left = cut(pts.select("id", *xs))
    n = left.count()
    axes = xs[:AXES]
    floors: list[float] = []
    layers = None
    keep = tau_of(tau, max(2, n))
    size = n
    for r in range(max_rounds):
        if size <= 2 * keep:
            break
        pivot = left.orderBy(F.xxhash64("id", F.lit(seed + r)), "id").first()
        point = [F.lit(pivot[x]) for x in xs]
        low = left.where(F.col("id") != pivot["id"]).agg(F.min(metric.cmp([F.col(x) for x in xs], point))).first()[0]
        if not low or (floors and low > floors[-1] / 4):
            continue
        side = side_for(metric.reach(metric.from_cmp(low)))
        placed = left.withColumns({f"_c{a}": cell(F.col(x), side) for a, x in enumerate(axes)})
        cs = [f"_c{a}" for a in range(len(axes))]
        counts = placed.groupBy(*cs).agg(F.count("*").alias("c"))
        around = F.explode(F.array(*[F.struct(*[(F.col(c) + o).alias(c) for c, o in zip(cs, off, strict=True)]) for off in neighbours(cs)])).alias("k")
        spread = counts.select("c", around).select(*[F.col(f"k.{c}").alias(c) for c in cs], "c").groupBy(*cs).agg(F.sum("c").alias("near"))
        marked = cut(placed.join(spread, cs, "left").select("id", *xs, (F.coalesce("near", F.lit(1)) > 1).alias("stays")))
        out = marked.where("not stays").select("id", *xs).withColumn("layer", F.lit(len(floors) + 1)).withColumn("d_cmp", F.lit(float(low)))
        if not out.take(1):
            continue
        layers = out if layers is None else layers.unionByName(out)
        floors.append(float(low))
        left = cut(marked.where("stays").select("id", *xs))
        size = left.count()
    nearest = cut(all_nearest(left, metric))
    t = max(1, min(keep, size // 2)) if size else 1
    hot, g = hot_points(nearest, t)
    cap = floors[-1] if floors else None
    g = 0.0 if g is None else g
    if cap is not None and g >= cap:  # the last set alone does not reach tau scores under the last floor
        hot, g = nearest.where(F.col("cmp") < cap), cap
    last = left.withColumn("layer", F.lit(len(floors) + 1)).withColumn("d_cmp", F.lit(0.0))
    objects = last if layers is None else layers.unionByName(last)
    full = objects.withColumn("nn_id", F.lit(None).cast("long")).withColumn("exact", F.lit(False)).withColumn("layer", F.col("layer").cast("int"))
    hot_known = hot.where(F.col("cmp") <= g) if cap is None else hot.where((F.col("cmp") <= g) & (F.col("cmp") < cap))
    return Layers(cut(full), (*floors, g), g, tau, metric, Domain.of(pts), n, cut(hot_known.select("id", "nn_id", "cmp")))


def cp_sieve(pts: DataFrame, k: int, tau: int = 100, seed: int = 1, metric: Metric = EUCLID) -> DataFrame:
    return cp_layers(sieve(pts, tau, seed, metric), k)[0]


# -- buffer -------------------------------------------------------------------------------------------------------


@dataclass
class PairBuffer:
    """The n' best pairs with n' between the square root of n and twice that; a query for more raises Unsupported.

    ``mark`` is the place (cmp, lo, hi) up to which the buffer holds every pair; None where it holds all there are.
    """

    pts: DataFrame
    metric: Metric = EUCLID
    pairs: DataFrame | None = None
    held: int = 0
    mark: tuple[float, int, int] | None = None

    def __post_init__(self) -> None:
        self.pts = cut(self.pts.select("id", *coords(self.pts)))
        self.n = self.pts.count()
        self.refill()

    @property
    def least(self) -> int:
        return math.isqrt(self.n)

    def refill(self) -> None:
        most = max(1, 2 * self.least)
        self.pairs = cut(cp_radius(self.pts, most, self.metric).orderBy("cmp", "lo", "hi").limit(most))
        self.held = self.pairs.count()
        self.mark = self.last() if self.held == most else None

    def last(self) -> tuple[float, int, int] | None:
        row = self.pairs.agg(F.max(F.struct("cmp", "lo", "hi"))).first()[0]
        return tuple(row) if row else None

    def delete(self, ids: DataFrame) -> None:
        gone = ids.select("id")
        self.pts = cut(self.pts.join(gone, "id", "left_anti"))
        self.n = self.pts.count()
        kept = self.pairs.join(gone.withColumnRenamed("id", "lo"), "lo", "left_anti").join(gone.withColumnRenamed("id", "hi"), "hi", "left_anti")
        self.pairs = cut(kept.select("lo", "hi", "cmp"))
        self.held = self.pairs.count()
        if self.held < max(1, self.least) and self.mark is not None:
            self.refill()

    def insert(self, fresh: DataFrame) -> None:
        xs = coords(self.pts)
        fresh = cut(fresh.select("id", *xs))
        self.pts = cut(self.pts.unionByName(fresh))
        self.n = self.pts.count()
        if self.mark is None:
            self.refill()
            return
        met = grid_join(fresh, self.pts, self.metric.from_cmp(self.mark[0]), self.metric, F.col("a.id") != F.col("b.id"))
        news = met.select(F.least("a_id", "b_id").alias("lo"), F.greatest("a_id", "b_id").alias("hi"), "cmp").dropDuplicates(["lo", "hi"])
        cmp, lo, hi = (F.lit(v) for v in self.mark)
        # a pair behind the mark has others beside it that the buffer does not know
        news = news.where((F.col("cmp") < cmp) | ((F.col("cmp") == cmp) & ((F.col("lo") < lo) | ((F.col("lo") == lo) & (F.col("hi") <= hi)))))
        most = max(1, 2 * self.least)
        merged = cut(self.pairs.unionByName(news))
        self.pairs, self.held = merged, merged.count()
        if self.held > most:
            self.pairs, self.held = cut(merged.orderBy("cmp", "lo", "hi").limit(most)), most
            self.mark = self.last()
        if self.held < self.least:
            self.refill()

    def query(self, k: int) -> DataFrame:
        if k > self.held and self.mark is not None:
            raise Unsupported(f"the buffer holds {self.held} pairs")
        return ranked(self.pairs, k, self.metric)


def range_pairs(pts: DataFrame, r: float, metric: Metric = EUCLID) -> DataFrame:
    """(lo, hi, dist): all pairs within a radius that the user has to guess."""
    return grid_pairs(pts, r, metric).select("lo", "hi", F.round(metric.dist(F.col("cmp")), 6).alias("dist"))


def cp_approx(pts: DataFrame, k: int, shifts: int = 2, wide: float = 2.0, metric: Metric = EUCLID, seed: int = 3) -> DataFrame:
    """(rank, lo, hi, dist), approximate: only pairs that share a cell in one of a few shifted grids are seen.

    An extension: a pair at distance r is missed by a grid of side s with a chance of at most d r / s, so recall rises with ``shifts`` and ``wide``.
    """
    xs = coords(pts)
    r = distance_bound(pts, k, metric)
    if r is None:
        return cp_brute(pts, k, metric)
    if r == 0:  # k pairs share a place: cells of any side hold them, and a place needs no more of its points
        pts = few_a_place(pts, k)
    side = side_for(r * wide)
    out = None
    for s in range(shifts):
        off = [side * (((seed + s) * 0.6180339887 * (j + 1)) % 1.0) for j in range(len(xs))]
        placed = pts.select("id", *xs, *[cell(F.col(x) + off[j], side).alias(f"_c{j}") for j, x in enumerate(xs[:AXES])])
        on = F.col("a.id") < F.col("b.id")
        for j in range(min(AXES, len(xs))):
            on = on & (F.col(f"a._c{j}") == F.col(f"b._c{j}"))
        part = placed.alias("a").join(placed.alias("b"), on).select(F.col("a.id").alias("lo"), F.col("b.id").alias("hi"), metric.between("a", "b", xs).alias("cmp")).where(F.col("cmp") <= metric.to_cmp(r * (1 + 1e-12)))
        out = part if out is None else out.unionByName(part)
    return ranked(out.dropDuplicates(["lo", "hi"]), k, metric)
