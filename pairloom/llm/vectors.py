"""Nearest neighbours by inner product over four-bit codes with a score-aware (anisotropic) quantiser.

Vectors are cut into short subspaces, each coded with one of 16 centres, two codes a byte. Codebooks are fitted on a
bounded sample so that the part of the residual parallel to the vector, which is what hurts large inner products,
weighs more than the orthogonal part; codes of all vectors are refined under the same loss by coordinate descent.
Search goes over blocks of queries against blocks of codes: a query's table of 256 sums for each byte is scanned over
the codes; every candidate whose estimate, with a margin from its own residual, reaches the k-th best estimate of the block
is scored exactly, so no cap on candidates is needed, however dense a cluster is.

Cases: vectors that are null, zero, of another length, or hold a null or non-finite component take no part; rows with a
null id take none either; repeated rows count once each; fewer candidates than k give them all; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import table, written

#: Vectors that the codebooks are fitted on, those of smallest hash.
FIT_ROWS = 8_192
#: Components of a subspace.
SUB = 2
CENTRES = 16
#: Weight of the parallel residual against the orthogonal one.
PARALLEL = 4.0
#: Candidates are kept within this many typical errors of the k-th best estimate.
MARGIN = 3.0
#: Vectors of one code block and queries of one query block.
CODE_BLOCK = 16_384
QUERY_BLOCK = 4_096
#: Queries scanned together.
SCAN_ROWS = 64


@dataclass(frozen=True)
class Codebook:
    centres: np.ndarray  # (subspaces, CENTRES, SUB)
    dim: int


def padded(x: np.ndarray) -> np.ndarray:
    """Columns up to an even number of subspaces."""
    more = -x.shape[1] % (2 * SUB)
    return np.hstack([x, np.zeros((len(x), more), x.dtype)]) if more else x


def fit(x: np.ndarray, rounds: int = 8, seed: int = 5) -> Codebook:
    """Lloyd rounds of each subspace on directions, with the parallel part of the residual weighted."""
    dim = x.shape[1]
    x = padded(np.asarray(x, np.float64))
    m = x.shape[1] // SUB
    rng = np.random.default_rng(seed)
    norm = np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
    unit = x / norm
    centres = np.empty((m, CENTRES, SUB))
    parts = unit.reshape(len(x), m, SUB)
    for s in range(m):
        p = parts[:, s]
        c = p[rng.choice(len(p), CENTRES, replace=len(p) < CENTRES)] + rng.normal(0, 1e-4, (CENTRES, SUB))
        for _ in range(rounds):
            d = anisotropic(p, p, c)
            at = d.argmin(axis=1)
            for k in range(CENTRES):
                own = p[at == k]
                if not len(own):
                    c[k] = p[rng.integers(len(p))]
                    continue
                # minimises sum of |x - c|^2 + (PARALLEL - 1) ((x - c) . x / |full x|)^2
                a = len(own) * np.eye(SUB) + (PARALLEL - 1) * own.T @ own
                b = own.sum(axis=0) + (PARALLEL - 1) * (own * (own * own).sum(axis=1, keepdims=True)).sum(axis=0)
                c[k] = np.linalg.solve(a, b)
        centres[s] = c
    return Codebook(centres, dim)


def anisotropic(p: np.ndarray, direction: np.ndarray, c: np.ndarray) -> np.ndarray:
    r = p[:, None, :] - c[None, :, :]
    return (r * r).sum(axis=2) + (PARALLEL - 1) * (r * direction[:, None, :]).sum(axis=2) ** 2


def encode(book: Codebook, x: np.ndarray, sweeps: int = 2) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(two codes a byte, scale, residual norm) of each vector; the loss couples subspaces by the parallel residual."""
    x = padded(np.asarray(x, np.float64))
    norm = np.maximum(np.linalg.norm(x, axis=1), 1e-300)
    unit = x / norm[:, None]
    m = x.shape[1] // SUB
    parts = unit.reshape(len(x), m, SUB)
    codes = np.empty((len(x), m), np.uint8)
    along = np.zeros(len(x))
    for s in range(m):
        d = anisotropic(parts[:, s], parts[:, s], book.centres[s])
        codes[:, s] = d.argmin(axis=1)
        along += ((parts[:, s] - book.centres[s][codes[:, s]]) * parts[:, s]).sum(axis=1)
    for _ in range(sweeps):
        for s in range(m):
            r = parts[:, s, None, :] - book.centres[s][None]
            par = (r * parts[:, s, None, :]).sum(axis=2)
            rows = np.arange(len(x))
            rest = along - par[rows, codes[:, s]]
            loss = (r * r).sum(axis=2) + (PARALLEL - 1) * (rest[:, None] + par) ** 2
            new = loss.argmin(axis=1)
            along = rest + par[rows, new]
            codes[:, s] = new
    back = decode(book, codes)
    left = np.linalg.norm(unit - back, axis=1) * norm
    return codes[:, ::2] | (codes[:, 1::2] << 4), norm, left


def decode(book: Codebook, codes: np.ndarray) -> np.ndarray:
    return np.concatenate([book.centres[s][codes[:, s]] for s in range(codes.shape[1])], axis=1)


def lookup_tables(book: Codebook, q: np.ndarray) -> np.ndarray:
    """(bytes, queries, 256): the inner product of each query with every pair of centres under one byte."""
    q = padded(q)
    m = q.shape[1] // SUB
    half = np.einsum("qms,mcs->mqc", q.reshape(len(q), m, SUB), book.centres)
    low, high = half[::2], half[1::2]
    return (high[:, :, :, None] + low[:, :, None, :]).reshape(m // 2, len(q), CENTRES * CENTRES).astype(np.float32)


def search_block(book: Codebook, q_id: np.ndarray, q: np.ndarray, v_id: np.ndarray, v: np.ndarray, codes: np.ndarray, norm: np.ndarray, left: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, vector, score) of each query's best k in the block, its own row left out; ties to the smaller id."""
    order = np.argsort(v_id, kind="stable")
    v_id, v, codes, norm, left = v_id[order], v[order].astype(np.float64), codes[order], norm[order].astype(np.float32), left[order].astype(np.float32)
    dim = v.shape[1]
    columns = np.ascontiguousarray(codes.T)
    out_q, out_v, out_s = [], [], []
    for i in range(0, len(q), SCAN_ROWS):
        qs = q[i : i + SCAN_ROWS].astype(np.float64)
        tables = lookup_tables(book, qs)
        est = np.zeros((len(qs), len(v_id)), np.float32)
        for j in range(len(columns)):
            est += tables[j][:, columns[j]]
        est *= norm
        slack = (MARGIN / np.sqrt(dim)) * np.linalg.norm(qs, axis=1).astype(np.float32)[:, None] * left[None, :]
        for r in range(len(qs)):
            me = v_id == q_id[i + r]
            n = len(v_id) - int(me.sum())
            if n <= 0:
                continue
            mine = est[r]
            mine[me] = -np.inf
            if n > k:
                floor = np.partition(mine, len(mine) - k)[len(mine) - k]
                near = np.flatnonzero(mine + slack[r] >= floor)
            else:
                near = np.flatnonzero(~me)
            score = np.einsum("ij,j->i", v[near], qs[r])
            best = np.lexsort((v_id[near], -score))[:k]
            out_q.append(np.full(len(best), q_id[i + r]))
            out_v.append(v_id[near][best])
            out_s.append(score[best])
    if not out_q:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    return np.concatenate(out_q), np.concatenate(out_v), np.concatenate(out_s)


def usable(vectors: DataFrame, id_column: str, vector_column: str) -> DataFrame:
    """(vec_id, v array<float>) of rows that take part."""
    v = F.col("v")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return (
        vectors.select(F.col(id_column).cast("long").alias("vec_id"), F.col(vector_column).cast("array<float>").alias("v"))
        .where("vec_id is not null and v is not null and size(v) > 0")
        .where(fine & F.exists(v, lambda x: x != 0))
    )


def nearest(vectors: DataFrame, k: int = 20, every: int = 20, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score) of queries, ids divisible by ``every``, against all other rows."""
    spark = vectors.sparkSession
    good = usable(vectors, id_column, vector_column)
    shape = good.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    if shape is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    dim, n = shape
    good = good.where(F.size("v") == dim)
    sample = np.array([r[0] for r in good.orderBy(F.xxhash64("vec_id"), "vec_id").limit(FIT_ROWS).select("v").collect()], np.float64)
    book = fit(sample)

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            x = b.column(1).flatten().to_numpy().reshape(-1, dim)
            c, norm, left = encode(book, x)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([r.tobytes() for r in c], pa.binary()), pa.array(norm), pa.array(left)], ["vec_id", "v", "code", "norm", "residual"])

    coded, _ = written(good.mapInArrow(code, "vec_id long, v array<float>, code binary, norm double, residual double"), "vector-codes")
    queries = good.where(F.col("vec_id") % every == 0).dropDuplicates(["vec_id"])
    code_blocks = max(16, -(-n // CODE_BLOCK))
    query_blocks = max(1, -(-queries.count() // QUERY_BLOCK))
    salted = lambda salt, m: F.pmod(F.xxhash64("vec_id", F.lit(salt)), F.lit(m)).cast("int")
    # every query block meets every code block; rows are dealt by blocks, not paired
    left = queries.withColumn("qb", salted(1, query_blocks)).withColumn("cb", F.explode(F.sequence(F.lit(0), F.lit(code_blocks - 1))))
    right = coded.withColumn("cb", salted(2, code_blocks)).withColumn("qb", F.explode(F.sequence(F.lit(0), F.lit(query_blocks - 1))))

    def run(q: pd.DataFrame, c: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(c):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype({"query_id": "int64", "vec_id": "int64", "score": "float64"})
        codes = np.frombuffer(b"".join(c["code"]), np.uint8).reshape(len(c), -1)
        a, b, s = search_block(book, q["vec_id"].to_numpy(), np.stack(q["v"].to_list()), c["vec_id"].to_numpy(), np.stack(c["v"].to_list()), codes, c["norm"].to_numpy(), c["residual"].to_numpy(), k)
        return pd.DataFrame({"query_id": a, "vec_id": b, "score": s})

    found = left.groupBy("qb", "cb").cogroup(right.groupBy("qb", "cb")).applyInPandas(run, "query_id long, vec_id long, score double")
    ranked = found.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op4_anisotropic_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest of every twentieth vector."""
    return nearest(table(spark, sf_dir, "embeddings"))
