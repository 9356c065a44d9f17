"""Nearest neighbours in more axes than cells are cut along: points are dealt by space, and tasks search them in arrays.

Cells of three axes leave a point of four and more dimensions too many others to meet as rows. Here a halving of space from
a bounded sample (which bears on cost only) deals all points into parts; a point first searches its own part, and then the
parts that the ball of what it found meets. Inside a part, buckets whose box lies beyond the ball are left out; the rest is
compared as a matrix product, and what lies within its rounding error of the least is compared anew exactly.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cubes import AXES
from ..functions.metric import Metric, coords
from ..plans.scratch import cut

#: Points of a part, of a bucket inside it, and probes that a task compares at once.
PART = 8_192
BUCKET = 64
CHUNK = 64
#: Points that the parts are drawn from, and the most parts.
SAMPLE = 16_384
MOST_PARTS = 1_024


def many_axes(xs: list[str], metric: Metric) -> bool:
    return len(xs) > AXES and metric.kind == "euclidean"


def halved(x: np.ndarray, levels: int) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """(axis and value of each inner node in heap order, rows of each leaf) by medians of the widest axis."""
    axis, value = np.zeros(2**levels - 1, np.int64), np.full(2**levels - 1, np.inf)
    nodes = [np.arange(len(x))]
    for level in range(levels):
        below = []
        for i, rows in enumerate(nodes):
            at = 2**level - 1 + i
            if len(rows):
                here = x[rows]
                axis[at] = np.argmax(here.max(axis=0) - here.min(axis=0))
                v = here[:, axis[at]]
                value[at] = np.partition(v, (len(v) - 1) // 2)[(len(v) - 1) // 2]
                right = v > value[at]
                below += [rows[~right], rows[right]]
            else:
                below += [rows, rows]
        nodes = below
    return axis, value, nodes


def leaf_of(x: np.ndarray, axis: np.ndarray, value: np.ndarray) -> np.ndarray:
    """The leaf of each row: greater values go right."""
    at, rows = np.zeros(len(x), np.int64), np.arange(len(x))
    for _ in range((len(axis) + 1).bit_length() - 1):
        at = 2 * at + 1 + (x[rows, axis[at]] > value[at])
    return at - len(axis)


def leaf_boxes(axis: np.ndarray, value: np.ndarray, d: int) -> tuple[np.ndarray, np.ndarray]:
    """The closed boxes of all leaves, open to the outside."""
    lo, hi = np.full((1, d), -np.inf), np.full((1, d), np.inf)
    at = 0
    while at < len(axis):
        n = len(lo)
        lo, hi = np.repeat(lo, 2, axis=0), np.repeat(hi, 2, axis=0)
        a, v, i = axis[at : at + n], value[at : at + n], np.arange(n)
        hi[2 * i, a] = np.minimum(hi[2 * i, a], v)
        lo[2 * i + 1, a] = np.maximum(lo[2 * i + 1, a], v)
        at += n
    return lo, hi


def gaps(x: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Squared distance of each row to each box."""
    out = np.zeros((len(x), len(lo)))
    for j in range(x.shape[1]):
        g = np.maximum(np.maximum(lo[None, :, j] - x[:, j, None], x[:, j, None] - hi[None, :, j]), 0.0)
        out += g * g
    return out


def nearest_of(a: np.ndarray, asking: np.ndarray, r: np.ndarray, x: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(squared distance, id) of the nearest of x within r of each row of a, ties to the smaller id, its own id left out; (inf, -1) where there is none."""
    best, who = np.full(len(a), np.inf), np.full(len(a), -1, np.int64)
    if not len(ids) or not len(a):
        return best, who
    d = x.shape[1]
    order = np.lexsort((ids, *x.T))
    x, ids = x[order], ids[order]
    new = np.r_[True, (x[1:] != x[:-1]).any(axis=1)]
    first = np.flatnonzero(new)
    after = np.minimum(first + 1, len(ids) - 1)
    # a place answers with the smallest of its ids that does not ask
    place, one, two = x[first], ids[first], np.where((after > first) & ~new[after], ids[after], -1)
    levels = max(0, (len(place) // BUCKET).bit_length() - 1)
    axis, value, leaves = halved(place, levels)
    leaves = [rows for rows in leaves if len(rows)]
    perm = np.concatenate(leaves)
    place, one, two = place[perm], one[perm], two[perm]
    start = np.cumsum([0, *map(len, leaves)])
    lo, hi = np.minimum.reduceat(place, start[:-1], axis=0), np.maximum.reduceat(place, start[:-1], axis=0)
    centre = place.mean(axis=0)
    centred = place - centre
    norm = (centred * centred).sum(axis=1)
    by_id = np.argsort(one, kind="stable")
    at = by_id[np.minimum(np.searchsorted(one[by_id], asking), len(one) - 1)]
    alone = np.where((one[at] == asking) & (two[at] < 0), at, -1)  # the place that a row has for itself
    bound = np.square(r * (1 + 1e-9))

    def compare(rows: np.ndarray, some: np.ndarray) -> None:
        p = a[rows] - centre
        own = (p * p).sum(axis=1)
        v = norm[some] - 2 * (p @ centred[some].T)
        col = np.minimum(np.searchsorted(some, alone[rows]), len(some) - 1)
        self_ = np.flatnonzero((alone[rows] >= 0) & (some[col] == alone[rows]))
        v[self_, col[self_]] = np.inf
        error = 1e-13 * (own + norm.max())
        i, j = np.nonzero(v <= (np.minimum(v.min(axis=1), bound[rows] - own) + error)[:, None])
        if not len(i):
            return
        i, j = i[np.isfinite(v[i, j])], j[np.isfinite(v[i, j])]
        row, spot = rows[i], some[j]
        cmp = np.zeros(len(i))
        for c in range(d):
            g = a[row, c] - place[spot, c]
            cmp = cmp + g * g
        nn = np.where(one[spot] != asking[row], one[spot], two[spot])
        top = np.lexsort((nn, cmp, row))
        row, cmp, nn = row[top], cmp[top], nn[top]
        head = np.r_[True, row[1:] != row[:-1]][: len(row)]
        row, cmp, nn = row[head], cmp[head], nn[head]
        ok = (cmp <= bound[row]) & ((cmp < best[row]) | ((cmp == best[row]) & (nn < who[row])))
        best[row[ok]], who[row[ok]] = cmp[ok], nn[ok]
        bound[row[ok]] = np.minimum(bound[row[ok]], cmp[ok])

    leaf = leaf_of(a, axis, value)
    order = np.argsort(leaf, kind="stable")
    width = np.arange(len(place))
    for c in range(0, len(order), CHUNK):
        rows = order[c : c + CHUNK]
        near = gaps(a[rows], lo, hi)
        seen = np.zeros(len(lo), bool)
        if len(lo) > 8:  # the box nearest to each, so that the others are met with a small ball
            seen[near.argmin(axis=1)] = True
            compare(rows, np.concatenate([width[start[b] : start[b + 1]] for b in np.flatnonzero(seen)]))
        left = np.flatnonzero((near <= bound[rows][:, None] * (1 + 1e-9)).any(axis=0) & ~seen)
        if len(left):
            compare(rows, np.concatenate([width[start[b] : start[b + 1]] for b in left]))
    return best, who


def matrix(t: pa.Table, xs: list[str]) -> np.ndarray:
    return np.column_stack([t[x].to_numpy() for x in xs]).astype(np.float64).reshape(-1, len(xs))


def nearest_in_groups(asks: DataFrame, held: DataFrame, key: str, parts: int) -> DataFrame:
    """(key, id, x.., r, nn_id, cmp): each ask (key, id, x.., r) with the nearest of the points held under its key within r; null where there is none."""
    xs = coords(held)
    both = asks.select(F.col(key).cast("long").alias(key), "id", *xs, "r").unionByName(held.select(F.col(key).cast("long").alias(key), "id", *xs, F.lit(None).cast("double").alias("r")))

    def run(part: pa.Table) -> pa.Table:
        asked = pc.is_valid(part["r"])
        mine, points = part.filter(asked), part.filter(pc.invert(asked))
        cmp, nn = nearest_of(matrix(mine, xs), mine["id"].to_numpy(), mine["r"].to_numpy(), matrix(points, xs), points["id"].to_numpy())
        none = ~np.isfinite(cmp)
        return mine.append_column("nn_id", pa.array(nn, pa.int64(), mask=none)).append_column("cmp", pa.array(cmp, mask=none))

    schema = f"{key} long, id long, {', '.join(f'{x} double' for x in xs)}, r double, nn_id long, cmp double"
    # a number of its own, as tasks of few bytes take long
    return both.repartition(parts, key).groupBy(key).applyInArrow(run, schema)


def nearest_within(probes: DataFrame, pts: DataFrame, metric: Metric, n: int | None = None, all_ask: bool = False) -> DataFrame:
    """(id, nn_id, cmp) of the probes (id, x.., rho) that have another point within rho: the nearest, ties to the smaller id.

    Where points or probes are few, these go to the tasks of the others; else both are dealt by space. ``n`` is the number of
    points, where known (it bears on cost only); ``all_ask`` says that the probes are many as well.
    """
    xs = coords(pts)
    probes = probes.select("id", *xs, F.col("rho").cast("double").alias("r")).where("r is not null")
    pts = pts.select("id", *xs)
    rows = pts.orderBy(F.xxhash64("id"), "id").limit(SAMPLE).collect()
    array = lambda part: np.array([list(r)[1 : len(xs) + 1] for r in part], float).reshape(-1, len(xs))
    some = array(rows)
    axes = ", ".join(f"{x} double" for x in xs)
    found = "id long, nn_id long, cmp double"

    def answer(ids: np.ndarray, cmp: np.ndarray, nn: np.ndarray) -> pa.RecordBatch:
        ok = np.isfinite(cmp)
        return pa.RecordBatch.from_arrays([pa.array(ids[ok]), pa.array(nn[ok]), pa.array(cmp[ok])], ["id", "nn_id", "cmp"])

    if len(rows) < SAMPLE:
        ids = np.array([r.id for r in rows], np.int64)

        def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                mine = b.column(0).to_numpy()
                yield answer(mine, *nearest_of(matrix(b, xs), mine, b.column(b.num_columns - 1).to_numpy(), some, ids))

        return probes.mapInArrow(ask, found)
    asks = [] if all_ask else probes.limit(SAMPLE).collect()
    if not all_ask and len(asks) < SAMPLE:
        mine, at, r = np.array([p.id for p in asks], np.int64), array(asks), np.array([p.r for p in asks], float)

        def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield answer(mine, *nearest_of(at, mine, r, matrix(b, xs), b.column(0).to_numpy()))

        return pts.mapInArrow(tell, found).groupBy("id").agg(F.min(F.struct("cmp", "nn_id")).alias("b")).select("id", "b.nn_id", "b.cmp")
    levels = max(1, min(MOST_PARTS, (n or pts.count()) // PART)).bit_length()
    axis, value, _ = halved(some[: 64 * 2**levels], levels)
    lo, hi = leaf_boxes(axis, value, len(xs))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.append_column("part", pa.array(leaf_of(matrix(b, xs), axis, value), pa.int64()))

    def others(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The other parts that the ball of what was found meets."""
        for whole in batches:
            for at in range(0, whole.num_rows, 2_048):
                b = whole.slice(at, 2_048)
                r = b.column(b.schema.get_field_index("r")).to_numpy()
                found = b.column(b.schema.get_field_index("cmp")).to_numpy(zero_copy_only=False)
                ball = np.fmin(np.square(r * (1 + 1e-9)), found) * (1 + 1e-9)
                meets = gaps(matrix(b, xs), lo, hi) <= ball[:, None]
                meets[np.arange(len(r)), b.column(b.schema.get_field_index("part")).to_numpy()] = False
                i, j = np.nonzero(meets)
                near = pa.array(np.fmin(r, np.sqrt(found))[i])
                yield pa.RecordBatch.from_arrays([pa.array(j, pa.int64()), *(b.column(b.schema.get_field_index(c)).take(pa.array(i)) for c in ("id", *xs)), near], ["part", "id", *xs, "r"])

    held = cut(pts.mapInArrow(deal, f"id long, {axes}, part long"))
    parts = 2**levels
    own = cut(nearest_in_groups(probes.mapInArrow(deal, f"id long, {axes}, r double, part long"), held, "part", parts))
    away = nearest_in_groups(own.mapInArrow(others, f"part long, id long, {axes}, r double"), held, "part", parts)
    both = own.select("id", "nn_id", "cmp").unionByName(away.select("id", "nn_id", "cmp")).where("cmp is not null")
    return both.groupBy("id").agg(F.min(F.struct("cmp", "nn_id")).alias("b")).select("id", "b.nn_id", "b.cmp")
