"""The compared methods as states that change: each keeps its structure and its nearest pairs under deletions and insertions.

A state has pts, insert(points), delete(ids) and query(k). Deletions search anew for the points whose nearest left;
insertions search for the new points and let old ones take a new point that is nearer. Each method searches in its own
structure, which follows the changes and is not built anew.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cubes import AXES, Domain
from ..functions.metric import Metric, coords
from ..plans.scratch import cut
from . import baselines as B
from . import layers as L
from . import trees as T
from .near import many_axes, nearest_within
from .pairs import EUCLID, all_nearest, closure_search, met_in_cells, nearest_pairs, ranked


class Maintained:
    """All nearest neighbours kept under changes; the search is by grid cells."""

    best = 1  # nearest pairs per asked pair whose closure is searched

    def __init__(self, pts: DataFrame, tau: int = 100, metric: Metric = EUCLID, domain: Domain | None = None) -> None:
        self.xs, self.metric, self.tau = coords(pts), metric, tau
        self.pts = cut(pts.select("id", *self.xs))
        self.domain = domain or Domain.of(self.pts)
        self.build()
        self.nearest = cut(self.all_nearest())

    def build(self) -> None:
        """Makes the structure over self.pts."""

    def all_nearest(self) -> DataFrame:
        return all_nearest(self.pts, self.metric)

    def add(self, fresh: DataFrame) -> None:
        """Takes new points into the structure."""

    def drop(self, ids: DataFrame) -> None:
        """Takes points out of the structure."""

    def search(self, pts: DataFrame, some: DataFrame) -> DataFrame:
        """(id, nn_id, cmp) of ``some`` among pts, which holds them."""
        return T.research(pts, some, self.metric)

    def delete(self, ids: DataFrame) -> None:
        ids = cut(ids.select("id"))
        self.gone = ids
        self.drop(ids)
        self.pts, self.nearest = T.apply_deletes(self.pts, self.nearest, ids, self.metric, self.search)

    def insert(self, fresh: DataFrame) -> None:
        fresh = cut(fresh.select("id", *self.xs))
        if not fresh.take(1):
            return
        self.add(fresh)
        self.pts, self.nearest = T.apply_inserts(self.pts, self.nearest, fresh, self.metric, self.search)

    def query(self, k: int) -> DataFrame:
        found = closure_search(nearest_pairs(self.nearest), self.pts, self.best * k, self.metric, self.domain)
        return ranked(found, k, self.metric)


class Halving(Maintained):
    """Leaf cubes of the halving tree follow from neighbours in Morton order: the order is all there is to keep."""

    def leaves(self, pts: DataFrame) -> DataFrame:
        return T.halving_leaves(pts, self.domain)

    def all_nearest(self) -> DataFrame:
        return T.leaf_nearest(self.leaves(self.pts), self.domain, self.metric)

    def search(self, pts: DataFrame, some: DataFrame) -> DataFrame:
        near = self.leaves(pts).join(some.select("id"), "id", "left_semi")
        rho = F.lit(2 * self.metric.diam(len(self.xs)) * self.domain.unit) * F.pow(F.lit(2.0), F.col("exp"))
        return best_near(near.select("id", *self.xs, rho.alias("rho")), pts, self.metric)


class Dense(Halving):
    """The dense-cube tree: changed points rebuild the subtrees they fall in, and heavy grandchildren theirs."""

    def build(self) -> None:
        self.tree = cut(T.dense_tree(self.pts, self.domain))

    def leaves(self, pts: DataFrame) -> DataFrame:
        return T.dense_leaves(pts, self.tree, self.domain)

    def change(self, after: DataFrame, fresh: DataFrame | None, gone: DataFrame | None) -> None:
        tree = T.update_tree(after, self.tree, self.domain, fresh, gone) if after.take(1) else self.tree.limit(0)
        self.tree = cut(T.rebuild_heavy(after, cut(tree), self.domain))

    def add(self, fresh: DataFrame) -> None:
        self.change(cut(self.pts.unionByName(fresh)), fresh, None)

    def drop(self, ids: DataFrame) -> None:
        gone = cut(self.pts.join(ids, "id", "left_semi"))
        if gone.take(1):
            self.change(cut(self.pts.join(ids, "id", "left_anti")), None, gone)


class Boxes(Maintained):
    """Disjoint boxes from medians. A new point joins the box that is nearest to it; a box of over four times the fan-out is halved."""

    def boxed_points(self) -> DataFrame:
        return B.halved_boxes(self.pts)

    def build(self) -> None:
        self.boxed = cut(self.boxed_points())
        self.boxes = cut(B.extents(self.boxed))
        self.next = (self.boxes.agg(F.max("box")).first()[0] or 0) + 1

    def all_nearest(self) -> DataFrame:
        return B.box_nearest(self.boxed, self.metric)

    def drop(self, ids: DataFrame) -> None:
        self.boxed = cut(self.boxed.join(ids, "id", "left_anti"))
        self.boxes = cut(self.boxes.join(self.boxed.select("box").distinct(), "box", "left_semi"))  # extents stay as bounds

    def add(self, fresh: DataFrame) -> None:
        if not self.boxes.take(1):
            self.pts, kept = fresh, self.pts
            self.build()
            self.pts = kept
            return
        placed = cut(B.nearest_box(fresh, self.boxes, self.metric))
        self.boxed = cut(self.boxed.unionByName(placed.select(*self.boxed.columns)))
        touched = placed.select("box").distinct()
        size = self.boxed.join(touched, "box", "left_semi").groupBy("box").count()
        full = cut(size.where(F.col("count") > 4 * B.FANOUT).select("box"))
        if full.take(1):
            wide = B.extents(self.boxed.join(full, "box", "left_semi"))
            axis = F.array_max(F.array(*[F.struct((F.col(f"hi{x}") - F.col(f"lo{x}")).alias("w"), F.lit(-i).alias("i")) for i, x in enumerate(self.xs)]))
            halves = self.boxed.join(wide.select("box", axis.alias("axis")), "box").withColumn("v", F.array(*self.xs)[-F.col("axis.i")])
            part = F.ntile(2).over(W.partitionBy("box").orderBy("v", "id"))
            new = full.select("box", (F.row_number().over(W.orderBy("box")) + self.next - 1).cast("long").alias("new"))  # a row a full box
            split = halves.withColumn("part", part).join(new, "box").select("id", *self.xs, F.when(F.col("part") == 2, F.col("new")).otherwise(F.col("box")).alias("box"))
            self.boxed = cut(self.boxed.join(full, "box", "left_anti").unionByName(split.select(*self.boxed.columns)))
            self.next += full.count()
        changed = self.boxed.join(touched, "box", "left_semi").select("box").union(self.boxed.where(F.col("box") >= self.next - full.count()).select("box")).distinct()
        changed = cut(changed)
        self.boxes = cut(self.boxes.join(changed, "box", "left_anti").unionByName(B.extents(self.boxed.join(changed, "box", "left_semi")).select(*self.boxes.columns)))

    def search(self, pts: DataFrame, some: DataFrame) -> DataFrame:
        near = self.boxed.join(some.select("id"), "id", "left_semi").select("box").distinct()
        sized = B.box_bound(self.boxed.join(near, "box", "left_semi"), self.metric).join(some.select("id"), "id", "left_semi")
        probes = sized.select("id", *self.xs, F.coalesce("rho", F.lit(float("inf"))).alias("rho"))
        return B.met_in_boxes(cut(probes), self.boxed, self.boxes, self.metric)


class Packed(Boxes):
    """Boxes packed by sorting into tiles."""

    def boxed_points(self) -> DataFrame:
        return B.packed_boxes(self.pts)


class Lists(Maintained):
    """A sorted list an axis: the radius from the neighbours on the lists, candidates from the buckets of one list."""

    def all_nearest(self) -> DataFrame:
        return all_nearest(B.list_radius(self.pts, self.metric), self.metric, "rho", axes=1)

    def search(self, pts: DataFrame, some: DataFrame) -> DataFrame:
        sized = B.list_radius(pts, self.metric).join(some.select("id"), "id", "left_semi").where("rho is not null")
        return best_near(cut(sized), pts, self.metric, axes=1)


class Balls(Maintained):
    """Balls around pivots that stay; a new point joins its nearest pivot."""

    best = 2

    def build(self) -> None:
        self.centre = cut(B.pivots_of(self.pts))
        self.home = cut(B.ball_home(self.pts, self.centre, self.metric))

    def all_nearest(self) -> DataFrame:
        return B.ball_nearest(self.home, self.home, self.centre, self.metric)

    def add(self, fresh: DataFrame) -> None:
        if not self.centre.take(1):
            self.centre = cut(B.pivots_of(fresh))
        self.home = cut(self.home.unionByName(B.ball_home(fresh, self.centre, self.metric)))

    def drop(self, ids: DataFrame) -> None:
        self.home = cut(self.home.join(ids, "id", "left_anti"))

    def search(self, pts: DataFrame, some: DataFrame) -> DataFrame:
        return B.ball_nearest(self.home, some, self.centre, self.metric)


class Layered:
    """Score-floor layers, repaired where a trigger says so."""

    def __init__(self, pts: DataFrame, tau: int = 100, metric: Metric = EUCLID, domain: Domain | None = None) -> None:
        self.tau, self.metric, self.domain = tau, metric, domain
        self.state = self.built(pts)

    def built(self, pts: DataFrame) -> L.Layers:
        return L.build_layers(pts, self.tau, self.metric, self.domain)

    @property
    def pts(self) -> DataFrame:
        return self.state.objects.select("id", *coords(self.state.objects))

    def delete(self, ids: DataFrame) -> None:
        self.state = L.expire(self.state, ids)

    def insert(self, fresh: DataFrame) -> None:
        self.state = self.repaired(L.arrive(self.state, fresh))

    def repaired(self, state: L.Layers) -> L.Layers:
        return L.maintained(state)

    def query(self, k: int) -> DataFrame:
        return L.cp_layers(self.state, k)[0]


class Sieve(Layered):
    """Layers by random pivots; sieved anew where too few hot pairs are left."""

    def built(self, pts: DataFrame) -> L.Layers:
        return B.sieve(pts, self.tau, metric=self.metric)

    def repaired(self, state: L.Layers) -> L.Layers:
        if state.n and 2 * state.hot.count() < L.tau_of(self.tau, state.n):
            return self.built(state.objects.select("id", *coords(state.objects)))
        return state


class Buffered(B.PairBuffer):
    """The bounded pair buffer; it refills where it runs low, and has no threshold."""

    def __init__(self, pts: DataFrame, tau: int = 100, metric: Metric = EUCLID, domain: Domain | None = None) -> None:
        super().__init__(pts, metric)


def best_near(probes: DataFrame, pts: DataFrame, metric: Metric, axes: int = AXES) -> DataFrame:
    """(id, nn_id, cmp): the nearest of pts to each probe (id, x.., rho), which has one within rho."""
    if many_axes(coords(pts), metric):
        return nearest_within(probes, pts, metric)
    met = met_in_cells(probes, pts, metric, axes=axes)
    if met is None:
        return probes.sparkSession.createDataFrame([], "id long, nn_id long, cmp double")
    best = met.groupBy("id").agg(F.min(F.struct("cmp", F.col("other").alias("nn_id"))).alias("b"))
    return best.select("id", "b.nn_id", "b.cmp")


STATES: dict[str, Callable] = {
    "layers": Layered, "dense_tree": Dense, "halving": Halving, "all_nearest": Maintained, "boxes": Boxes, "rtree": Packed,
    "lists": Lists, "ball": Balls, "sieve": Sieve, "buffer": Buffered,
}
