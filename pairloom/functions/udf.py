"""User functions: Morton codes, the closest distance of a group, the closest pairs of a group as table functions, SQL functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, Row, SparkSession
from pyspark.sql import functions as F


def interleaved(q0: pd.Series, q1: pd.Series) -> pd.Series:
    """Interleaved bits of two axes, up to 31 bits each."""

    def spread(v: np.ndarray) -> np.ndarray:
        v = v.astype(np.uint64)
        for shift in (16, 8, 4, 2, 1):
            mask = np.uint64(sum(((1 << shift) - 1) << (2 * shift * i) for i in range(32 // shift)))
            v = (v | (v << np.uint64(shift))) & mask
        return v

    return pd.Series(((spread(q0.to_numpy()) << np.uint64(1)) | spread(q1.to_numpy())).astype(np.int64))


def closest(ids: np.ndarray, x: np.ndarray, k: int) -> list[tuple[int, int, float]]:
    """The k closest pairs of a group that fits in memory, by a sweep along the first axis."""
    order = np.lexsort((ids, x[:, 0]))
    ids, x = ids[order], x[order]
    best: list[tuple[float, int, int]] = []
    for i in range(1, len(ids)):
        limit = best[k - 1][0] if len(best) >= k else np.inf
        start = int(np.searchsorted(x[:i, 0], x[i, 0] - np.sqrt(limit), side="left")) if np.isfinite(limit) else 0
        d = ((x[start:i] - x[i]) ** 2).sum(axis=1)
        hit = np.flatnonzero(d <= limit)
        if len(hit):
            best = sorted(best + [(float(d[j]), int(min(ids[start + j], ids[i])), int(max(ids[start + j], ids[i]))) for j in hit])[:k]
    return [(a, b, c) for c, a, b in best]


def group_dist(x0: pd.Series, x1: pd.Series) -> float:
    """Aggregate: the distance of the closest pair of a group (null below two points)."""
    found = closest(np.arange(len(x0)), np.stack([x0.to_numpy(), x1.to_numpy()], axis=1), 1)
    return float(np.sqrt(found[0][2])) if found else float("nan")


def closest_table(part: pd.DataFrame) -> pd.DataFrame:
    """Grouped map: (grp, lo, hi, cmp) of the closest pair."""
    found = closest(part["id"].to_numpy(), part[["x0", "x1"]].to_numpy(), 1)
    return pd.DataFrame([(part["grp"].iloc[0], *f) for f in found], columns=["grp", "lo", "hi", "cmp"])


class ClosestPairs:
    """closest_pairs(TABLE(...) PARTITION BY grp, k): rows (grp, id, x0, x1) -> the k closest pairs of each partition."""

    def __init__(self) -> None:
        self.rows: list[tuple[int, float, float]] = []
        self.k, self.grp = 1, None

    def eval(self, row: Row, k: int) -> None:
        self.k, self.grp = k, row["grp"]
        self.rows.append((row["id"], row["x0"], row["x1"]))

    def terminate(self) -> Iterator[tuple]:
        if self.rows:
            ids = np.array([r[0] for r in self.rows])
            for i, (a, b, c) in enumerate(closest(ids, np.array([r[1:] for r in self.rows], float), self.k)):
                yield i + 1, a, b, c, self.grp


# The wrappers are made on the driver, when they are asked for: workers import this module without a session.


def morton_code(q0: str, q1: str) -> Column:
    return F.pandas_udf(interleaved, "long")(q0, q1)


def closest_dist(x0: str, x1: str) -> Column:
    return F.pandas_udf(group_dist, "double")(x0, x1)


def register_udtf(spark: SparkSession, name: str = "closest_pairs") -> None:
    spark.udtf.register(name, F.udtf(ClosestPairs, returnType="rank int, lo long, hi long, cmp double, grp int"))


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL functions over two axes."""
    spark.sql("create or replace temporary function squared_distance(ax double, ay double, bx double, b_y double) returns double return (ax - bx) * (ax - bx) + (ay - b_y) * (ay - b_y)")
