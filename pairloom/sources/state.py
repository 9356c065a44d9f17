"""Versioned state directories: tables under version=N, and a pointer to each that is written last."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.cubes import Domain
from ..functions.metric import Metric, coords
from ..operators.layers import Layers

POINTER = "_current-"
#: Rows of a layer in one file.
FILE_ROWS = 1_000_000


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def _pointers(spark: SparkSession, folder: str) -> list[int]:
    """Versions that have a pointer, oldest first."""
    fs, p = _fs(spark, folder)
    if not fs.exists(p):
        return []
    names = (s.getPath().getName() for s in fs.listStatus(p))
    return sorted(int(n[len(POINTER) :]) for n in names if n.startswith(POINTER))


def pointer(spark: SparkSession, folder: str) -> dict | None:
    """The newest complete version, or None. There is no moment without one: each version has its own, made by one rename."""
    known = _pointers(spark, folder)
    return json.loads(spark.read.text(f"{folder}/{POINTER}{known[-1]}").first()[0]) if known else None


def save_state(state: Layers, folder: str, version: int, batch_id: int = -1) -> None:
    """Writes objects (by layer, large layers in several files) and hot pairs, then the pointer."""
    spark = state.objects.sparkSession
    at = f"{folder}/version={version}"
    files = max(1, -(-state.n // FILE_ROWS))
    state.objects.repartition("layer", F.pmod(F.xxhash64("id"), F.lit(files))).write.mode("overwrite").partitionBy("layer").parquet(f"{at}/objects")
    state.hot.write.mode("overwrite").parquet(f"{at}/hot")
    meta = {
        "version": version, "batch_id": batch_id, "g": state.g, "tau": state.tau, "floors": list(state.floors), "n": state.n, "log": state.log,
        "metric": [state.metric.kind, state.metric.p if state.metric.p != float("inf") else "inf", list(state.metric.weights)],
        "domain": [list(state.domain.origin), state.domain.unit, state.domain.bits], "axes": len(coords(state.objects)),
    }
    spark.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.mode("overwrite").text(f"{folder}/_next")
    fs, target = _fs(spark, f"{folder}/{POINTER}{version}")
    fs.delete(target, True)
    if not fs.rename(_fs(spark, f"{folder}/_next")[1], target):
        raise OSError(f"the pointer of version {version} could not be set")


def load_state(spark: SparkSession, folder: str) -> tuple[Layers, dict] | None:
    meta = pointer(spark, folder)
    if meta is None:
        return None
    at = f"{folder}/version={meta['version']}"
    xs = "".join(f"x{j} double, " for j in range(meta["axes"]))
    # the schema is given, so that a state without points can be read
    objects = spark.read.schema(f"id long, {xs}d_cmp double, nn_id long, exact boolean, layer int").parquet(f"{at}/objects")
    kind, p, weights = meta["metric"]
    metric = Metric(kind, float(p), tuple(weights))
    origin, unit, bits = meta["domain"]
    hot = spark.read.schema("id long, nn_id long, cmp double").parquet(f"{at}/hot")
    state = Layers(objects, tuple(meta["floors"]), meta["g"], meta["tau"], metric, Domain(tuple(origin), unit, bits), meta["n"], hot, meta["log"])
    return state, meta


def drop_versions(spark: SparkSession, folder: str, before: int) -> None:
    """Removes versions older than ``before``, pointers first."""
    for mark in (POINTER, "version="):
        fs, p = _fs(spark, folder)
        for s in fs.listStatus(p):
            name = s.getPath().getName()
            if name.startswith(mark) and int(name[len(mark) :]) < before:
                fs.delete(s.getPath(), True)


def table_bytes(df: DataFrame, path: str) -> int:
    """Bytes of a table written as Parquet."""
    df.write.mode("overwrite").parquet(path)
    fs, p = _fs(df.sparkSession, path)
    return fs.getContentSummary(p).getLength()
