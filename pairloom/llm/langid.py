"""Language identification by error-correcting output codes.

Every language has a codeword; a linear logistic classifier over hashed character n-grams predicts each bit; the
language whose codeword has the smallest weighted loss against all predicted bits wins. A small gap between the two
nearest codewords flags the text as ambiguous.

The fit reads a bounded sample (FIT_ROWS rows with a language, in which the languages take turns; texts up to FIT_CHARS);
predictions read whole texts.

Cases: a null text or one without a letter is `und` with score 0; without any learned language every text is `und`;
repeated rows give repeated results; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import slices, table

FIT_ROWS = 3_000
FIT_CHARS = 40_000
#: Hashed n-gram features.
WIDTH = 2_048
ORDERS = (1, 2, 3)
#: Characters turned into n-grams at a time.
STEP = 1 << 20
#: Relative loss gap under which a prediction is ambiguous.
AMBIGUOUS = 0.05


def code_matrix(k: int) -> np.ndarray:
    """k codewords of -1 and +1: the exhaustive code up to 7 languages, else random columns with the widest smallest distance."""
    if k <= 1:
        return np.ones((k, 1))
    if k <= 7:
        cols = [c for c in product((-1, 1), repeat=k) if c[0] == 1 and -1 in c]
        return np.array(cols, float).T
    rng = np.random.default_rng(7)
    width = int(10 * np.ceil(np.log2(k)))
    tries = (rng.choice((-1.0, 1.0), (k, width)) for _ in range(200))
    return max(tries, key=lambda m: np.min((width - m @ m.T) / 2 + width * np.eye(k)))


def ngram_counts(texts: list[str]) -> np.ndarray:
    """Counts of hashed n-grams of the lower-cased texts, a row each; every character counts."""
    out = np.zeros((len(texts), WIDTH), np.float32)
    rows, parts, size = [], [], 0

    def flush() -> None:
        nonlocal rows, parts, size
        if not parts:
            return
        owner = np.repeat(np.array(rows), [len(p) for p in parts])
        c = np.concatenate(parts).astype(np.uint32)
        first = int(rows[0])
        span = int(rows[-1]) - first + 1
        for n in ORDERS:
            if len(c) < n:
                continue
            h = np.full(len(c) - n + 1, n * 0x9E3779B1 & 0xFFFFFFFF, np.uint32)
            for j in range(n):
                h = (h ^ c[j : len(c) - n + 1 + j]) * np.uint32(0x01000193)
                h ^= h >> np.uint32(15)
            own = owner[: len(h)]
            ok = own == owner[n - 1 :]
            key = (own[ok] - first) * WIDTH + (h[ok] * np.uint32(0x85EBCA6B) >> np.uint32(21)).astype(np.int64)
            out[first : first + span] += np.bincount(key, minlength=span * WIDTH).reshape(span, WIDTH)
        rows, parts, size = [], [], 0

    for i, t in enumerate(texts):
        a = np.frombuffer(f" {t.lower()} ".encode("utf-32-le", "surrogatepass"), np.uint32)
        for s in range(0, len(a), STEP):
            piece = a[max(0, s - max(ORDERS) + 1) : s + STEP] if s else a[:STEP]
            if s:  # n-grams that end before the cut are counted already
                flush()
                before = ngram_prefix(piece[: max(ORDERS) - 1])
                out[i] -= before
            rows.append(i)
            parts.append(piece)
            size += len(piece)
            if size >= STEP or len(rows) >= 512:
                flush()
    flush()
    return out


def ngram_prefix(c: np.ndarray) -> np.ndarray:
    """Counts of the n-grams inside a few characters."""
    out = np.zeros(WIDTH, np.float32)
    for n in ORDERS:
        for s in range(len(c) - n + 1):
            h = n * 0x9E3779B1 & 0xFFFFFFFF
            for j in range(n):
                h = ((h ^ int(c[s + j])) * 0x01000193) & 0xFFFFFFFF
                h ^= h >> 15
            out[((h * 0x85EBCA6B) & 0xFFFFFFFF) >> 21] += 1
    return out


def normalised(counts: np.ndarray) -> np.ndarray:
    """Square roots of the shares, of unit length: long texts and short ones alike."""
    x = np.sqrt(counts)
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


@dataclass(frozen=True)
class Model:
    langs: tuple[str, ...]
    code: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    bit_weight: np.ndarray
    sharpness: float


def fit_bit(x: np.ndarray, y: np.ndarray, rounds: int = 120, rate: float = 6.0, ridge: float = 2e-6) -> tuple[np.ndarray, float]:
    """A logistic classifier by accelerated gradient descent on balanced classes; y is -1 or +1."""
    n = len(y)
    pos = max(1, int((y > 0).sum()))
    weight = np.where(y > 0, n / (2 * pos), n / (2 * max(1, n - pos))).astype(np.float32)
    w, b = np.zeros(x.shape[1], np.float32), 0.0
    pw, pb = w.copy(), b
    for r in range(1, rounds + 1):
        m = (r - 1) / (r + 2)
        vw, vb = w + m * (w - pw), b + m * (b - pb)
        p = weight * y / (1 + np.exp(np.clip(y * (x @ vw + vb), -30, 30)))
        pw, pb = w, b
        w = vw + rate * ((x.T @ p) / n - ridge * vw)
        b = vb + rate * 0.2 * float(p.mean())
    return w.astype(np.float32), b


def fit(texts: list[str], langs: list[str]) -> Model:
    names = tuple(sorted(set(langs)))
    code = code_matrix(len(names))
    if not names:
        return Model((), code, np.zeros((WIDTH, 1), np.float32), np.zeros(1), np.ones(1), 1.0)
    x = normalised(ngram_counts(texts)).astype(np.float32)
    at = np.array([names.index(v) for v in langs])
    train = np.arange(len(at)) % 5 != 0 if len(at) >= 50 else np.ones(len(at), bool)
    ws, bs, bw, margins = [], [], [], []
    for j in range(code.shape[1]):
        y = code[at, j].astype(np.float32)
        w, b = fit_bit(x[train], y[train])
        test = ~train if (~train).any() else train
        m = x[test] @ w + b
        err = np.clip(np.mean(m * y[test] <= 0), 0.01, 0.49)
        bw.append(np.log((1 - err) / err))
        margins.append(m)
        ws.append(w)
        bs.append(b)
    bw = np.array(bw) / np.sum(bw)
    model = Model(names, code, np.stack(ws, axis=1), np.array(bs), bw, 1.0)
    test = ~train if (~train).any() else train
    # sharpness of the scores: one number, by likelihood
    loss = losses(model, np.stack(margins, axis=1))
    best = max((0.5, 1, 2, 4, 8, 16, 32), key=lambda s: np.log(np.maximum(softmin(loss, s)[np.arange(test.sum()), at[test]], 1e-12)).sum())
    return Model(names, code, model.weights, model.bias, bw, float(best))


def losses(model: Model, margins: np.ndarray) -> np.ndarray:
    """Weighted logistic loss of each codeword: (rows, languages)."""
    return np.stack([(np.logaddexp(0, -np.clip(margins * c, -30, 30)) * model.bit_weight).sum(axis=1) for c in model.code], axis=1)


def softmin(loss: np.ndarray, sharpness: float) -> np.ndarray:
    z = -sharpness * (loss - loss.min(axis=1, keepdims=True))
    e = np.exp(z)
    return e / e.sum(axis=1, keepdims=True)


def predict(model: Model, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(language, score, ambiguous) of each text."""
    known = np.array([t is not None and any(map(str.isalpha, t)) for t in texts], bool)
    langs, score, vague = ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts), bool)
    at = np.flatnonzero(known)
    if not len(at) or not model.langs:
        return langs, score, vague
    margins = normalised(ngram_counts([texts[i] for i in at])) @ model.weights + model.bias
    loss = losses(model, margins)
    order = np.argsort(loss, axis=1, kind="stable")
    p = softmin(loss, model.sharpness)
    for row, i in enumerate(at):
        langs[i] = model.langs[order[row, 0]]
        score[i] = min(1.0, max(0.0, float(p[row, order[row, 0]])))
        if len(model.langs) > 1:
            a, b = loss[row, order[row, 0]], loss[row, order[row, 1]]
            vague[i] = b - a < AMBIGUOUS * max(b, 1e-12)
    return langs, score, vague


def held_out(doc_id: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 4 == 2, F.lit(False))


def training_rows(docs: DataFrame, rows: int = FIT_ROWS, chars: int = FIT_CHARS) -> tuple[list[str], list[str]]:
    """(texts, languages) of at most ``rows`` ids with a language, not held out: the languages take turns, each by smallest hash; one row an id."""
    ok = docs.where("lang is not null and doc_id is not null").where(~held_out()).where(F.length("text").between(1, chars))
    turn = F.row_number().over(W.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    first = ok.groupBy("doc_id").agg(F.min("lang").alias("lang")).withColumn("turn", turn).where(F.col("turn") <= rows)
    ids = first.orderBy("turn", "lang").limit(rows).select("doc_id", "lang")
    found = ok.select("doc_id", "lang", "text").join(F.broadcast(ids), ["doc_id", "lang"])
    got = found.groupBy("doc_id", "lang").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text")).alias("r")).select("doc_id", "lang", "r.text").collect()
    got.sort(key=lambda r: (r.doc_id, r.lang, r.text))
    return [r.text for r in got], [r.lang for r in got]


def predicted(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, lang_pred, score, ambiguous) for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text", 2 << 20):
                langs, score, vague = predict(model, b.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(langs, pa.string()), pa.array(score), pa.array(vague)], ["doc_id", "lang_pred", "score", "ambiguous"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double, ambiguous boolean")


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language of every document."""
    docs = table(spark, sf_dir, "documents")
    return predicted(docs, fit(*training_rows(docs))).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "ambiguous")
