"""Trees over points as tables: leaf cubes of the halving tree from one sort, and the dense-cube tree.

The halving tree splits a cube into 2^d until each leaf holds one point; a leaf's depth follows from the longest
common prefix with the neighbours in Morton order. The dense-cube tree gives a node an extra child where half of the
points or more lie in a much smaller cube around the node's centre, which bounds its height by the logarithm of n.
A node is named by its path, so ancestors are prefixes and nothing is walked. Trees hold distinct quantised points.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cubes import Domain, bit_length, cover_cube_exp
from ..functions.metric import Metric, coords
from ..plans.scratch import cut
from .near import many_axes, nearest_within
from .pairs import EUCLID, all_nearest, in_morton_order

#: (points, some of them) -> (id, nn_id, cmp)
Search = Callable[[DataFrame, DataFrame], DataFrame]
#: Points of a node that one task finishes by itself.
LOCAL_CAP = 50_000


def halving_leaves(pts: DataFrame, domain: Domain | None = None) -> DataFrame:
    """(id, x.., exp int, depth int): the exponent of each point's leaf cube, in units of the domain, and its depth under the root.

    Points that share all quantised coordinates share a leaf of exponent 0.
    """
    dom = domain or Domain.of(pts)
    names = [f"q{j}" for j in range(dom.d)]
    near = in_morton_order(pts, dom, ["id", *names])
    gap = lambda side: F.greatest(*[F.col(q).bitwiseXOR(F.col(f"{side}_{q}")) for q in names]) if dom.d > 1 else F.col("q0").bitwiseXOR(F.col(f"{side}_q0"))
    closest = F.least(F.when(F.col("prev_id").isNotNull(), bit_length(gap("prev"))), F.when(F.col("next_id").isNotNull(), bit_length(gap("next"))))
    exp = F.coalesce(F.greatest(closest - 1, F.lit(0)), F.lit(dom.bits)).cast("int")
    return near.select(*pts.columns, exp.alias("exp")).withColumn("depth", (F.lit(dom.bits) - F.col("exp")).cast("int"))


# -- the dense-cube tree, inside one task ---------------------------------------------------------------------------


def lengths(x: np.ndarray) -> np.ndarray:
    """Bits of non-negative integers."""
    return np.where(x > 0, np.floor(np.log2(np.maximum(x, 1).astype(np.float64))) + 1, 0).astype(np.int64)


def cover_exp(q: np.ndarray) -> int:
    return int(lengths((q.min(axis=0) ^ q.max(axis=0)).max(keepdims=True))[0])


def dense_cube(q: np.ndarray) -> tuple[int, np.ndarray] | None:
    """(exponent, members) of the dense cube of a node, or None where halving does as well.

    The centre has the upper median of each axis; each point's smallest aligned cube with the centre has an exponent,
    and the lower median of these is the cube's. A point at the centre counts with the smallest other cube.
    """
    centre = np.sort(q, axis=0)[len(q) // 2]
    exps = lengths((q ^ centre).max(axis=1))
    apart = exps[exps > 0]
    if not len(apart):
        return None
    exps = np.where(exps == 0, apart.min(), exps)
    e = int(np.sort(exps)[-(-len(q) // 2) - 1])
    if e >= cover_exp(q) - 1:
        return None
    inside = (q >> e == centre >> e).all(axis=1)
    # of two points one may be alone with the centre; its leaf bound needs a companion
    return (e, inside) if inside.sum() > 1 else None


def grow(ids: np.ndarray, q: np.ndarray, path: str = "0", exp: int | None = None) -> Iterator[tuple[str, int, int, bool, int, int]]:
    """(path, exponent, points, dense, id, leaf exponent) of every node; id and leaf exponent only at leaves, else -1.

    ``q`` holds distinct points. ``exp`` is a leaf's cube; inner nodes use the smallest cube over their points.
    """
    todo = [(path, np.arange(len(ids)), exp, False)]
    while todo:
        name, rows, given, dense = todo.pop()
        here = q[rows]
        if len(rows) == 1:
            yield name, int(given or 0), 1, dense, int(ids[rows[0]]), int(given or 0)
            continue
        cover = cover_exp(here)
        yield name, cover, len(rows), dense, -1, -1
        found = dense_cube(here)
        rest = np.ones(len(rows), bool)
        cube = None
        if found:
            cube, inside = found
            todo.append((f"{name}.d", rows[inside], cube, True))
            rest = ~inside
        key = here[rest] >> (cover - 1)
        away = rows[rest]
        order = np.lexsort(key.T[::-1])
        key, away = key[order], away[order]
        starts = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]).any(axis=1)]) if len(key) else np.zeros(0, np.int64)
        for a, b in zip(starts, [*starts[1:], len(key)], strict=True):
            leaf = cover - 1
            if found and b - a == 1 and (here[found[1]] >> leaf == key[a]).all(axis=1).any():
                # beside a dense sibling in the same half: half of the smallest cube over both
                both = np.vstack([q[away[a]][None], here[found[1]]])
                leaf = min(leaf, cover_exp(both) - 1)
            corner = "".join(str(int(v & 1)) for v in key[a])
            todo.append((f"{name}.{corner}", away[a:b], leaf, False))


NODE = "path string, exp int, n long, dense boolean, id long, leaf_exp int"


def dense_tree(pts: DataFrame, domain: Domain | None = None, local_cap: int = LOCAL_CAP, max_rounds: int = 64) -> DataFrame:
    """(path, exp, n, dense, id, leaf_exp) of all nodes over the distinct quantised points of pts.

    Nodes above ``local_cap`` points are split in rounds of aggregations (their centre is an approximate median, which
    bears on cost and not on answers); smaller ones are finished by tasks.
    """
    dom = domain or Domain.of(pts)
    names = [f"q{j}" for j in range(dom.d)]
    distinct = dom.quantised(pts).groupBy(*names).agg(F.min("id").alias("id"))
    members = cut(distinct.withColumn("path", F.lit("0")).withColumn("given", F.lit(dom.bits)))
    upper = None
    for _ in range(max_rounds):
        size = members.groupBy("path").agg(F.count("*").alias("n"), cover_cube_exp(names).alias("cover"), *[F.percentile_approx(q, 0.5, 10_000).alias(f"m_{q}") for q in names])
        large = size.where(F.col("n") > local_cap)
        if not large.take(1):
            break
        big = members.join(large, "path")
        gaps = F.greatest(*[F.col(q).bitwiseXOR(F.col(f"m_{q}")) for q in names], F.lit(0).cast("long"))
        each = big.withColumn("e", bit_length(gaps))
        counts = each.groupBy("path", "e").agg(F.count("*").alias("c"))
        run = W.partitionBy("path").orderBy("e")  # at most 32 rows a node
        half = counts.join(large.select("path", "n", "cover"), "path").withColumn("upto", F.sum("c").over(run)).where((2 * F.col("upto") >= F.col("n")) & (F.col("e") > 0))
        side = half.groupBy("path").agg(F.min("e").alias("side")).join(large.select("path", "cover"), "path").where(F.col("side") < F.col("cover") - 1).select("path", "side")
        marked = each.join(side, "path", "left").withColumn("inside", F.col("side").isNotNull() & (F.col("e") <= F.col("side")))
        corner = F.concat_ws("", *[F.expr(f"cast(shiftright({q}, cast(cover - 1 as int)) & 1 as string)") for q in names])
        child = F.when(F.col("inside"), F.concat("path", F.lit(".d"))).otherwise(F.concat("path", F.lit("."), corner))
        moved = marked.select(child.alias("path"), *names, "id", F.when(F.col("inside"), F.col("side")).otherwise(F.col("cover") - 1).cast("int").alias("given"))
        inner = large.select("path", F.col("cover").alias("exp"), "n", F.col("path").endswith(".d").alias("dense"), F.lit(-1).cast("long").alias("id"), F.lit(-1).alias("leaf_exp"))
        upper = inner if upper is None else upper.unionByName(inner)
        upper = cut(upper)
        members = cut(members.join(large, "path", "left_anti").unionByName(moved.select(*members.columns)))

    def finish(part: pd.DataFrame) -> pd.DataFrame:
        rows = grow(part["id"].to_numpy(), part[names].to_numpy(), part["path"].iloc[0], int(part["given"].iloc[0]))
        out = pd.DataFrame(list(rows), columns=["path", "exp", "n", "dense", "id", "leaf_exp"])
        out.loc[0, "dense"] = part["path"].iloc[0].endswith(".d")
        return out

    lower = members.groupBy("path").applyInPandas(finish, NODE)
    return lower if upper is None else upper.unionByName(lower)


def dense_leaves(pts: DataFrame, tree: DataFrame, domain: Domain) -> DataFrame:
    """(id, x.., exp, depth) of every point: the leaf of its distinct quantised place in the tree."""
    names = [f"q{j}" for j in range(domain.d)]
    q = domain.quantised(pts)
    reps = q.groupBy(*names).agg(F.min("id").alias("rep"), F.count("*").alias("n_here"))
    leaf = tree.where("id >= 0").select(F.col("id").alias("rep"), F.col("leaf_exp").alias("exp"), (F.size(F.split("path", r"\.")) - 1).alias("depth"))
    near = q.join(reps, names).join(leaf, "rep")
    exp = F.when(F.col("n_here") > 1, F.lit(0)).otherwise(F.col("exp"))
    return near.select(*pts.columns, exp.cast("int").alias("exp"), F.col("depth").cast("int").alias("depth"))


def leaf_nearest(leaves: DataFrame, domain: Domain, metric: Metric = EUCLID) -> DataFrame:
    """All nearest neighbours with the search radius of each leaf's bound: twice the diameter of its cube."""
    xs = coords(leaves)
    rho = F.lit(2 * metric.diam(len(xs)) * domain.unit) * F.pow(F.lit(2.0), F.col("exp"))
    return all_nearest(leaves.select("id", *xs, rho.alias("rho")), metric, "rho", domain)


def ancestors(path: str) -> Column:
    """The paths from the root down to a node, itself included."""
    parts = F.split(path, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, 1, i), "."))


def node_max(tree: DataFrame, nearest: DataFrame) -> DataFrame:
    """(path, max_cmp): the largest score below each node, from leaves to all ancestors at once."""
    leaf = tree.where("id >= 0").select("path", "id").join(nearest.select("id", "cmp"), "id")
    parts = F.split("path", r"\.")
    up = leaf.select(F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, 1, i), "."))).alias("path"), "cmp")
    return up.groupBy("path").agg(F.max("cmp").alias("max_cmp"))


def tree_stats(tree: DataFrame) -> DataFrame:
    """(leaves, avg_depth, max_depth, nodes)."""
    depth = F.size(F.split("path", r"\.")) - 1
    leaf = F.col("id") >= 0
    return tree.agg(F.count_if(leaf).alias("leaves"), F.avg(F.when(leaf, depth)).alias("avg_depth"), F.max(depth).cast("int").alias("max_depth"), F.count("*").alias("nodes"))


def heavy_grandchildren(tree: DataFrame, share: float = 0.5) -> DataFrame:
    """(path, grandchild, n, n_below): nodes with a grandchild above a share of their points; none at build time at one half."""
    kin = tree.select(F.col("path").alias("grandchild"), F.col("n").alias("n_below")).withColumn("path", F.regexp_replace("grandchild", r"(\.[^.]*){2}$", "")).where(F.col("path") != F.col("grandchild"))
    return kin.join(tree.where("id < 0").select("path", "n"), "path").where(F.col("n_below") > F.col("n") * share).select("path", "grandchild", "n", "n_below")


def uncovered_dense(tree: DataFrame) -> DataFrame:
    """Dense nodes whose cube is not smaller than half of their parent's: none in a sound tree."""
    kid = tree.where("dense").select("path", "exp").withColumn("up", F.regexp_replace("path", r"\.[^.]*$", ""))
    par = tree.select(F.col("path").alias("up"), F.col("exp").alias("up_exp"))
    return kid.join(par, "up").where(F.col("exp") >= F.col("up_exp") - 1).select("path", "exp", "up_exp")


def unnested(tree: DataFrame, members: DataFrame, names: list[str]) -> DataFrame:
    """Inner nodes whose cube is not inside that of their parent: none in a sound tree."""
    cells = node_cells(tree, members, names)
    up = cells.select(F.col("path").alias("up"), F.col("exp").alias("up_exp"), *[F.col(f"cell{j}").alias(f"up{j}") for j in range(len(names))])
    both = cells.withColumn("up", F.regexp_replace("path", r"\.[^.]*$", "")).where(F.col("up") != F.col("path")).join(up, "up")
    out = F.col("exp") >= F.col("up_exp")
    for j in range(len(names)):
        out = out | (F.expr(f"shiftright(cell{j}, greatest(up_exp - exp, 0))") != F.col(f"up{j}"))
    return both.where(out).select("path", "exp", "up_exp")


def range_query(leaves: DataFrame, centre: tuple[float, ...], r: float, domain: Domain, metric: Metric = EUCLID) -> DataFrame:
    """(id, cmp) of points within r of a centre; leaf cubes beyond r are pruned first, and the pruning can be counted on the plan."""
    xs = coords(leaves)
    side = F.lit(domain.unit) * F.pow(F.lit(2.0), F.col("exp"))
    gap = None
    for x, c, o in zip(xs, centre, domain.origin, strict=True):
        low = F.floor((F.col(x) - o) / side) * side + o
        g = F.greatest(low - F.lit(c), F.lit(c) - (low + side), F.lit(0.0))
        gap = g if gap is None else F.greatest(gap, g)
    near = leaves.where(gap <= metric.reach(r))
    cmp = metric.cmp([F.col(x) for x in xs], [F.lit(float(c)) for c in centre])
    return near.select("id", cmp.alias("cmp")).where(F.col("cmp") <= metric.to_cmp(r))


# -- dynamics of the all-pairs state ------------------------------------------------------------------------------


def apply_deletes(pts: DataFrame, nearest: DataFrame, gone: DataFrame, metric: Metric = EUCLID, search: Search | None = None) -> tuple[DataFrame, DataFrame]:
    """(pts, nearest) without the ids of ``gone``; only points whose nearest left, and which stayed, are searched again."""
    search = search or (lambda all_, some: research(all_, some, metric))
    left = cut(pts.join(gone.select("id"), "id", "left_anti"))
    kept = nearest.join(gone.select("id"), "id", "left_anti")
    lost = kept.join(gone.select(F.col("id").alias("nn_id")), "nn_id", "left_semi")
    stay = kept.join(gone.select(F.col("id").alias("nn_id")), "nn_id", "left_anti").select("id", "nn_id", "cmp")
    again = search(left, cut(left.join(lost.select("id"), "id", "left_semi")))
    return left, cut(stay.unionByName(again))


def score_level(reach: Column) -> Column:
    """The exponent of a cell's side for a reach. At a reach of zero cells of any side do; of tiny ones, all points would be in the last."""
    return F.when(reach > 0, F.greatest(F.ceil(F.log2(2 * reach)).cast("int"), F.lit(-60))).otherwise(F.lit(0))


def apply_inserts(pts: DataFrame, nearest: DataFrame, fresh: DataFrame, metric: Metric = EUCLID, search: Search | None = None) -> tuple[DataFrame, DataFrame]:
    """(pts, nearest) with the new points: each searches its nearest, and old points take a new one that is nearer.

    Old points are met by classes of their score, so that only cells that a new point can improve are joined.
    """
    search = search or (lambda all_, some: research(all_, some, metric))
    xs = coords(pts)
    both = cut(pts.select("id", *xs).unionByName(fresh.select("id", *xs)))
    mine = search(both, fresh.select("id", *xs))
    old = pts.select("id", *xs).join(nearest, "id", "left").withColumn("reach", metric.reach(metric.dist(F.coalesce("cmp", F.lit(float("inf"))))))
    scored = old.where("cmp is not null")
    probe = scored.withColumn("level", score_level(F.col("reach")))
    levels = sorted(r[0] for r in probe.select("level").distinct().collect())
    from ..functions.cubes import AXES, cell
    from .pairs import _probe

    better = None
    if levels:
        side = F.pow(F.lit(2.0), F.col("level"))
        a = _probe(probe, xs, F.col("reach"), side)
        b = fresh.select("id", *xs).withColumn("level", F.explode(F.array(*[F.lit(v) for v in levels]))).withColumns({f"_c{j}": cell(F.col(x), side) for j, x in enumerate(xs[:AXES])})
        on = F.col("a.level") == F.col("b.level")
        for j in range(min(AXES, len(xs))):
            on = on & (F.col(f"a._c{j}") == F.col(f"b._c{j}"))
        met = a.alias("a").join(b.alias("b"), on).select(F.col("a.id").alias("id"), F.struct(metric.between("a", "b", xs).alias("cmp"), F.col("b.id").alias("nn_id")).alias("best"))
        better = met.groupBy("id").agg(F.min("best").alias("best")).select("id", "best.nn_id", "best.cmp")
    known = nearest.select("id", "nn_id", "cmp").unionByName(mine)
    if better is not None:
        known = known.unionByName(better)
    lonely = pts.select("id").join(nearest.select("id"), "id", "left_anti").take(1)
    if lonely:  # a single old point had no nearest: it searches like a new one
        known = known.unionByName(search(both, cut(both.join(pts.select("id").join(nearest.select("id"), "id", "left_anti"), "id", "left_semi"))))
    merged = known.groupBy("id").agg(F.min(F.struct("cmp", "nn_id")).alias("b")).select("id", "b.nn_id", "b.cmp")
    return both, cut(merged)


def research(pts: DataFrame, some: DataFrame, metric: Metric = EUCLID) -> DataFrame:
    """(id, nn_id, cmp) for the points of ``some`` against all of pts."""
    from .pairs import knn

    if not some.take(1):
        return some.sparkSession.createDataFrame([], "id long, nn_id long, cmp double")
    if many_axes(coords(pts), metric):
        return nearest_within(some.withColumn("rho", F.lit(float("inf"))), pts, metric)
    return knn(some, pts, 1, metric).select("id", "nn_id", "cmp")


def rebuild_heavy(pts: DataFrame, tree: DataFrame, domain: Domain, share: float = 0.75) -> DataFrame:
    """The tree with the subtrees of nodes that a grandchild outweighs (at least ``share``) built anew from their members; only those are touched."""
    heavy = heavy_grandchildren(tree, share - 1e-9).select("path").distinct()
    top = heavy.alias("h").join(heavy.alias("g"), F.col("h.path").startswith(F.concat("g.path", F.lit("."))), "left_anti")
    roots = [r[0] for r in top.collect()]  # disjoint subtrees, few by the amortised bound
    if not roots:
        return tree
    names = [f"q{j}" for j in range(domain.d)]
    q = domain.quantised(pts).groupBy(*names).agg(F.min("id").alias("id"))
    root = F.coalesce(*[F.when((F.col("path") == r) | F.col("path").startswith(r + "."), F.lit(r)) for r in roots])
    hit = tree.withColumn("root", root)
    part = hit.where("root is not null and id >= 0").select("root", "id").join(q, "id").join(tree.select(F.col("path").alias("root"), F.col("exp").alias("given"), F.col("dense").alias("was_dense")), "root")

    def build(rows: pd.DataFrame) -> pd.DataFrame:
        out = pd.DataFrame(list(grow(rows["id"].to_numpy(), rows[names].to_numpy(), rows["root"].iloc[0], int(rows["given"].iloc[0]))), columns=["path", "exp", "n", "dense", "id", "leaf_exp"])
        out.loc[0, "dense"] = bool(rows["was_dense"].iloc[0])
        return out

    return hit.where("root is null").drop("root").unionByName(part.groupBy("root").applyInPandas(build, NODE))


def node_cells(tree: DataFrame, members: DataFrame, names: list[str]) -> DataFrame:
    """(path, exp, n, cell0..) of inner nodes: the place of each node's cube, from any point below it."""
    parts = F.split("path", r"\.")
    below = tree.where("id >= 0").select("path", "id").join(members.select("id", *names), "id")
    up = below.select(F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, 1, i), "."))).alias("path"), *names)
    some = up.groupBy("path").agg(*[F.min(q).alias(q) for q in names])
    inner = tree.where("id < 0").select("path", "exp", "n").join(some, "path")
    return inner.select("path", "exp", "n", *[F.expr(f"shiftright({q}, exp)").alias(f"cell{j}") for j, q in enumerate(names)])


def update_tree(pts: DataFrame, tree: DataFrame, domain: Domain, fresh: DataFrame | None = None, gone: DataFrame | None = None, local_cap: int = LOCAL_CAP) -> DataFrame:
    """The tree after deletions and insertions; ``pts`` are the points after them.

    A changed point is located in the deepest inner node whose cube holds it, by an equi-join on (exponent, cell); only
    the subtree there is built anew from its members, or, under a node above ``local_cap``, the child in whose corner the
    point lies. Counts of the nodes above follow from the leaves. Places that are coincident change only their multiplicity.
    """
    names = [f"q{j}" for j in range(domain.d)]
    now = cut(domain.quantised(pts).groupBy(*names).agg(F.min("id").alias("id")))
    old = tree.where("id >= 0").select("path", "id")
    changed = None
    for part in (fresh, gone):
        if part is not None:
            q = domain.quantised(part).select(*names)
            changed = q if changed is None else changed.unionByName(q)
    if changed is None or not tree.where("id < 0").take(1):
        return tree if changed is None else dense_tree(pts, domain, local_cap)
    whole = pts.select("id", *coords(pts))
    if gone is not None:
        whole = whole.unionByName(gone.select("id", *coords(pts))).dropDuplicates(["id"])
    cells = cut(node_cells(tree, domain.quantised(whole), names))
    exps = sorted(r[0] for r in cells.select("exp").distinct().collect())  # at most one a bit
    probe = changed.distinct().withColumn("exp", F.explode(F.array(*[F.lit(e) for e in exps])))
    for j, q in enumerate(names):
        probe = probe.withColumn(f"cell{j}", F.expr(f"shiftright({q}, exp)"))
    keys = ["exp", *[f"cell{j}" for j in range(domain.d)]]
    corner = F.concat_ws("", *[F.expr(f"cast(shiftright({q}, cast(exp - 1 as int)) & 1 as string)") for q in names])
    hit = probe.join(cells, keys).groupBy(*names).agg(F.max(F.struct(F.length("path").alias("len"), "path", "exp", "n")).alias("b")).select(*names, "b.path", "b.exp", "b.n")
    if probe.select(*names).distinct().count() != hit.count():  # a point outside the root's cube: the root grows
        return dense_tree(pts, domain, local_cap)
    spots = cut(hit.select(*names, F.when(F.col("n") > local_cap, F.concat("path", F.lit("."), corner)).otherwise(F.col("path")).alias("root"), F.when(F.col("n") > local_cap, F.col("exp") - 1).otherwise(F.col("exp")).alias("given")))
    roots = cut(spots.select("root", "given").distinct())
    below = roots.select("root", F.explode(ancestors("root")).alias("up")).where("up <> root").join(roots.select(F.col("root").alias("up")), "up").select("root")
    top = cut(roots.join(below, "root", "left_anti"))  # disjoint subtrees
    # members of a rebuilt subtree: old leaves below its root that are still there, and new places located in it
    inside = cut(tree.select("path", F.explode(ancestors("path")).alias("root")).join(top, "root"))
    stay = old.join(inside, "path").join(now, "id").select("root", "given", "id", *names)
    come = spots.join(now, names).select(F.explode(ancestors("root")).alias("top"), "id", *names).withColumnRenamed("top", "root").join(top, "root").select("root", "given", "id", *names)
    part = stay.unionByName(come).dropDuplicates(["id"])
    dense = tree.select(F.col("path").alias("root"), F.col("dense").alias("was_dense"))

    def build(rows: pd.DataFrame) -> pd.DataFrame:
        out = pd.DataFrame(list(grow(rows["id"].to_numpy(), rows[names].to_numpy(), rows["root"].iloc[0], int(rows["given"].iloc[0]))), columns=["path", "exp", "n", "dense", "id", "leaf_exp"])
        out.loc[0, "dense"] = bool(rows["was_dense"].iloc[0])
        return out

    rebuilt = part.join(dense, "root", "left").na.fill({"was_dense": False}).groupBy("root").applyInPandas(build, NODE)
    kept = tree.join(inside, "path", "left_anti")
    # a point below a kept leaf's place may have another representative now
    both = cut(kept.unionByName(rebuilt))
    counts = both.where("id >= 0").select(F.explode(ancestors("path")).alias("path")).groupBy("path").agg(F.count("*").alias("n"))
    return both.drop("n").join(counts, "path").select("path", "exp", "n", "dense", "id", "leaf_exp")
