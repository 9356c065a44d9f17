"""Quality by compression: two zstandard dictionaries, one of good and one of bad labelled text.

A text is cut into blocks (so that the dictionary and not the text's own history explains each); every block is
compressed with both dictionaries. The difference of the two sizes over the raw size, the two ratios themselves and
their squares go through a logistic calibration that was fitted on labelled texts kept out of the dictionaries.

The fit reads a bounded sample of labelled rows (FIT_ROWS a class, texts up to FIT_CHARS); scores read whole texts.

Cases: null and empty texts get the fitted share of good labels; where labels of one class are missing every text gets
the share of good labels that there is (0.5 with none at all); repeated rows give repeated results; extra columns are ignored.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import free_name, quoted, slices, table

#: Labelled rows of each class that the fit reads, those of smallest hash.
FIT_ROWS = 1_600
#: Longer texts are left out of the fit.
FIT_CHARS = 40_000
BLOCK_BYTES = 4_096
DICT_BYTES = 65_536
LEVEL = 3


@dataclass(frozen=True)
class Model:
    good: bytes
    bad: bytes
    weights: tuple[float, ...]
    centre: tuple[float, ...]
    scale: tuple[float, ...]
    prior: float


@functools.lru_cache(maxsize=4)
def compressors(good: bytes, bad: bytes) -> tuple[zstandard.ZstdCompressor, zstandard.ZstdCompressor]:
    out = []
    for raw in (good, bad):
        d = zstandard.ZstdCompressionDict(raw)
        d.precompute_compress(level=LEVEL)
        out.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False))
    return out[0], out[1]


def sizes(text: str, good: bytes, bad: bytes) -> tuple[int, int, int]:
    """(raw, with the good dictionary, with the bad one) in bytes, over all blocks."""
    raw = text.encode("utf-8", "surrogatepass")
    g, b = compressors(good, bad)
    with_good = with_bad = 0
    for i in range(0, len(raw), BLOCK_BYTES):
        block = raw[i : i + BLOCK_BYTES]
        with_good += len(g.compress(block))
        with_bad += len(b.compress(block))
    return len(raw), with_good, with_bad


def features(raw: np.ndarray, with_good: np.ndarray, with_bad: np.ndarray) -> np.ndarray:
    n = np.maximum(raw, 1)
    diff = (with_bad - with_good) / n
    norm = (with_bad - with_good) / np.maximum(with_bad + with_good, 1)
    rg, rb = with_good / n, with_bad / n
    return np.stack([diff, norm, rg, rb, diff * diff, rg * rg], axis=1)


def train_dictionary(texts: list[str]) -> bytes:
    """A trained dictionary over blocks of the texts; where there is too little to train on, the text itself."""
    blocks = [raw[i : i + BLOCK_BYTES] for t in texts for raw in [t.encode("utf-8", "surrogatepass")] for i in range(0, len(raw), BLOCK_BYTES)]
    blocks = [b for b in blocks if len(b) >= 16]
    total = sum(map(len, blocks))
    try:
        if len(blocks) >= 32 and total >= 8 * 1024:
            return zstandard.train_dictionary(min(DICT_BYTES, max(1024, total // 8)), blocks).as_bytes()
    except zstandard.ZstdError:
        pass
    return b"".join(blocks)[-DICT_BYTES:] or b"\x00" * 16


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, rounds: int = 60) -> np.ndarray:
    """Weights (the last is the intercept) by Newton's method."""
    a = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(a.shape[1])
    reg = ridge * len(x) * np.eye(a.shape[1])
    reg[-1, -1] = 1e-9
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve(a.T @ (a * (p * (1 - p))[:, None]) + reg, a.T @ (y - p) - reg @ w)
        norm = np.abs(step).max()
        w += step * min(1.0, 5 / max(norm, 1e-12))
        if norm < 1e-7:
            break
    return w


def fit(good: list[str], bad: list[str], prior: float) -> Model:
    """Half of each class trains the dictionaries, the other half the calibration, weighted to the given share of good."""
    if not good or not bad:
        return Model(b"\x00" * 16, b"\x00" * 16, (0.0,) * 7, (0.0,) * 6, (1.0,) * 6, prior)
    dg, db = train_dictionary(good[::2] or good), train_dictionary(bad[::2] or bad)
    rest_g, rest_b = good[1::2] or good, bad[1::2] or bad
    z = np.array([sizes(t, dg, db) for t in [*rest_g, *rest_b]], float)
    y = np.r_[np.ones(len(rest_g)), np.zeros(len(rest_b))]
    x = features(*z.T)
    centre, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-9)
    w = logistic((x - centre) / scale, y)
    # from the sample's shares to the corpus's
    share = len(rest_g) / len(y)
    w[-1] += np.log(prior / (1 - prior)) - np.log(share / (1 - share))
    return Model(dg, db, tuple(w), tuple(centre), tuple(scale), prior)


def score(model: Model, texts: list[str | None]) -> np.ndarray:
    z = np.array([sizes(t or "", model.good, model.bad) for t in texts], float).reshape(-1, 3)
    x = (features(*z.T) - np.array(model.centre)) / np.array(model.scale)
    p = 1 / (1 + np.exp(-np.clip(x @ np.array(model.weights[:-1]) + model.weights[-1], -30, 30)))
    blind = (z[:, 0] == 0) | (not any(model.weights))
    return np.where(blind, model.prior, p)


def held_out(doc_id: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 3 == 1, F.lit(False))


def labelled(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS, chars: int = FIT_CHARS) -> tuple[list[str], list[str], float]:
    """(good texts, bad texts, share of good labels) of rows that are not held out."""
    known = labels.where("quality in (0, 1) and doc_id is not null").where(~held_out()).select(F.col("doc_id").cast("long").alias("doc_id"), "quality").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    count = {r[0]: r[1] for r in known.groupBy("quality").count().collect()}
    picked = None
    for q in (0, 1):
        part = known.where(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
        picked = part if picked is None else picked.unionByName(part)
    # at most 2 * rows ids, and one row of each
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(F.length("text").between(1, chars)).join(F.broadcast(picked), "doc_id")
    got = found.groupBy("doc_id", "quality").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text")).alias("r")).select("doc_id", "quality", "r.text")
    texts: dict[int, list[str]] = {0: [], 1: []}
    for r in sorted(got.collect(), key=lambda r: (r.doc_id, r.text)):
        texts[r.quality].append(r.text)
    total = sum(count.values())
    share = count.get(1, 0) / total if total else 0.5
    return texts[1], texts[0], min(max(share, 1e-3), 1 - 1e-3) if total else 0.5


def scored(docs: DataFrame, model: Model, keep: list[str] | None = None, score_name: str = "_score") -> DataFrame:
    """(doc_id, score) a row, or with ``keep`` those columns and the score."""
    columns = keep if keep is not None else ["doc_id"]
    src = docs.select(*map(quoted, columns), *([] if "text" in columns else ["text"]))
    schema = StructType([*(f for f in src.schema if f.name in columns), StructField(score_name, DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text"):
                s = score(model, b.column(b.schema.get_field_index("text")).to_pylist())
                yield pa.RecordBatch.from_arrays([*(b.column(b.schema.get_field_index(c)) for c in columns), pa.array(s)], names=[*columns, score_name])

    return src.mapInArrow(run, schema)


def op9_quality_compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A quality score for every document."""
    docs = table(spark, sf_dir, "documents")
    model = fit(*labelled(docs, table(spark, sf_dir, "labels")))
    out = scored(docs.select("doc_id", "text"), model)
    return out.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("_score").alias("score"), (F.col("_score") >= 0.5).cast("int").alias("predicted"))


def stage_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier takes for good, all columns kept."""
    model = fit(*labelled(docs, table(spark, sf_dir, "labels")))
    name = free_name(docs, "_score")
    return scored(docs, model, docs.columns, name).where(F.col(name) >= 0.5).drop(name)
