"""One entry for all exact methods: a plan names the points, metric, k, method and filters, and builds a DataFrame."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.cubes import Domain
from ..functions.metric import Metric, coords
from ..operators import baselines as B
from ..operators import layers as L
from ..operators import pairs as P
from .scratch import cut


def by_closure(pts: DataFrame, k: int, metric: Metric, tau: int) -> DataFrame:
    return P.ranked(P.closure_search(P.nearest_pairs(P.nearest_for(pts, k, metric)), pts, k, metric), k, metric)


def by_loop(pts: DataFrame, k: int, metric: Metric, tau: int) -> DataFrame:
    nearest = cut(P.all_nearest(pts, metric))
    return P.ranked(P.closure_loop(P.nearest_pairs(nearest), pts, k, metric), k, metric)


METHODS: dict[str, Callable[[DataFrame, int, Metric, int], DataFrame]] = {
    "closure": by_closure,
    "closure_loop": by_loop,
    "radius": lambda p, k, m, t: P.ranked(P.cp_radius(p, k, m), k, m),
    "dense_tree": lambda p, k, m, t: B.cp_dense_tree(p, k, m),
    "halving": lambda p, k, m, t: B.cp_halving(p, k, m),
    "layers": lambda p, k, m, t: L.cp_layers(L.build_layers(p, t, m), k)[0],
    "boxes": lambda p, k, m, t: B.cp_boxes(p, k, m),
    "sieve": lambda p, k, m, t: B.cp_sieve(p, k, t, metric=m),
    "lists": lambda p, k, m, t: B.cp_lists(p, k, m),
    "ball": lambda p, k, m, t: B.cp_ball(p, k, m),
    "rtree": lambda p, k, m, t: B.cp_rtree(p, k, m),
    "buffer": lambda p, k, m, t: B.PairBuffer(p, m).query(k),
    "brute": lambda p, k, m, t: B.cp_brute(p, k, m),
}


@dataclass(frozen=True)
class CpPlan:
    """Immutable; each setter gives a new plan, build() the DataFrame (rank, lo, hi, dist)."""

    points: DataFrame
    k: int = 10
    metric: Metric = Metric()
    method: str = "radius"
    tau: int = 100
    group: str | None = None
    where: Column | None = None

    def with_(self, **changes: object) -> CpPlan:
        return replace(self, **changes)

    def build(self) -> DataFrame:
        pts = self.points if self.where is None else self.points.where(self.where)
        if self.group:
            return P.cp_by(pts, self.group, self.k, self.metric)
        return METHODS[self.method](pts.select("id", *coords(pts)), self.k, self.metric, self.tau)


def closest_pair(pts: DataFrame, metric: Metric = P.EUCLID) -> DataFrame:
    """The single closest pair: the smallest nearest pair."""
    np = P.nearest_pairs(P.all_nearest(pts, metric))
    return P.ranked(np, 1, metric)


def cross_tag(pts: DataFrame, k: int, same: bool = False, metric: Metric = P.EUCLID) -> DataFrame:
    """The k closest pairs whose tags differ (or agree): the radius grows until k such pairs are inside."""
    xs = coords(pts)
    dom = Domain.of(pts)
    test = F.col("a.tag") == F.col("b.tag") if same else F.col("a.tag") != F.col("b.tag")
    r = P.distance_bound(pts.select("id", *xs), k, metric, dom) or dom.unit
    top = dom.unit * 2.0 ** (dom.bits + 1) * metric.diam(dom.d)
    while True:
        found = P.grid_pairs(pts.select("id", "tag", *xs), min(r, top) * (1 + 1e-12), metric, test)
        if r >= top or found.limit(k).count() >= k:
            return P.ranked(found, k, metric)
        r = max(r * 2, dom.unit)


def greedy_matching(pts: DataFrame, metric: Metric = P.EUCLID, rest: int = 1_000) -> DataFrame:
    """(lo, hi, cmp): the closest pair leaves, again and again, until at most one point is left.

    In every round all pairs that are each other's nearest leave at once: nothing outside can come between them. Ties
    can leave one such pair a round, so the last ``rest`` points are matched over all their pairs, in order.
    """
    left = cut(pts.select("id", *coords(pts)))
    out, rounds = None, 0
    while (n := left.count()) > max(1, rest):
        pairs = cut(P.mutual_pairs(cut(P.all_nearest(left, metric))).select("lo", "hi", "cmp"))
        out = pairs if out is None else out.unionByName(pairs)
        rounds += 1
        if rounds % 32 == 0:
            out = cut(out)
        left = cut(left.join(pairs.select(F.explode(F.array("lo", "hi")).alias("id")), "id", "left_anti"))
    if n > 1:
        last = in_order(P.all_pairs(left, metric).select("lo", "hi", "cmp"))
        out = last if out is None else out.unionByName(last)
    return out if out is not None else pts.sparkSession.createDataFrame([], "lo long, hi long, cmp double")


def in_order(pairs: DataFrame) -> DataFrame:
    """Takes pairs by (cmp, lo, hi) where neither end is taken yet; one task, for the pairs of few points."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        used: set[int] = set()
        for b in batches:
            at = []
            for i, (lo, hi) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)):
                if lo not in used and hi not in used:
                    used.update((lo, hi))
                    at.append(i)
            yield b.take(pa.array(at, pa.int64()))

    return cut(pairs.coalesce(1).sortWithinPartitions("cmp", "lo", "hi").mapInArrow(run, pairs.schema))


def single_link(pts: DataFrame, r: float, metric: Metric = P.EUCLID) -> DataFrame:
    """(id, cluster): clusters of points joined by steps of at most r; the cluster is its smallest id."""
    pairs = cut(P.grid_pairs(pts, r, metric).select("lo", "hi"))
    both = cut(pairs.unionByName(pairs.select(F.col("hi").alias("lo"), F.col("lo").alias("hi"))))
    label = cut(pts.select("id", F.col("id").alias("cluster")))
    while True:  # labels only fall, so this ends
        near = both.join(label.select(F.col("id").alias("hi"), "cluster"), "hi").groupBy(F.col("lo").alias("id")).agg(F.min("cluster").alias("c"))
        met = label.join(near, "id", "left").select("id", "cluster", F.least("cluster", F.coalesce("c", "cluster")).alias("c"))
        # a label's own label is at least as small
        jump = cut(met.join(met.select(F.col("id").alias("c"), F.col("c").alias("cc")), "c", "left").select("id", "cluster", F.least("c", F.coalesce("cc", "c")).alias("c")))
        label = jump.select("id", F.col("c").alias("cluster"))
        if not jump.where("c <> cluster").take(1):
            break
    return label.select("id", "cluster")
