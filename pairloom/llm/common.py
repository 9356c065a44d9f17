"""Helpers shared by the corpus operators: scratch tables in the cluster's shared folder, table loading, Arrow batches."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.scratch import shared_dir


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """Cuts the lineage: writes ``df`` as Parquet into the shared folder and reads it back with the same schema."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def drop_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quoted(name: str) -> str:
    """A column's name as an expression, whatever characters it has."""
    return "`" + name.replace("`", "``") + "`"


def free_name(df: DataFrame, base: str) -> str:
    """``base``, or ``base`` with underscores before it, so that no column of df has the name."""
    taken = {c.lower() for c in df.columns}
    while base.lower() in taken:
        base = "_" + base
    return base


def with_length(docs: DataFrame) -> DataFrame:
    """docs with n_chars, where there is such a column, set to the length of a text that is not null."""
    if "n_chars" not in docs.columns:
        return docs
    kind = docs.schema["n_chars"].dataType
    return docs.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text")).otherwise(F.col("n_chars")).cast(kind))


def slices(batch: pa.RecordBatch, column: str, most_bytes: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts a batch so that the strings of ``column`` in one slice hold about ``most_bytes`` (a longer single row stands alone)."""
    col = batch.column(batch.schema.get_field_index(column))
    if len(col) == 0:
        return
    sizes = np.asarray(pc.fill_null(pc.binary_length(col), 0)).astype(np.int64)
    ends = np.cumsum(sizes)
    start = 0
    while start < len(col):
        base = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, base + most_bytes, side="right")))
        yield batch.slice(start, stop - start)
        start = stop


def sorted_runs(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[dict[str, np.ndarray | pa.Array]]:
    """From batches sorted by ``keys`` (no nulls), yields tables that hold whole runs of equal keys.

    A run is kept in memory until it ends; callers split hot keys before.
    """
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows == 0:
            continue
        cols = [batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False) for k in keys]
        if held:
            last = held[-1]
            tail = [last.column(last.schema.get_field_index(k))[last.num_rows - 1].as_py() for k in keys]
            if any(c[0] != t for c, t in zip(cols, tail, strict=True)):
                yield pa.Table.from_batches(held)
                held = []
        same = np.ones(batch.num_rows, bool)
        for c in cols:
            same &= c == c[-1]
        # rows before the last run are complete
        change = np.flatnonzero(~same)
        cut = int(change[-1]) + 1 if len(change) else 0
        if cut:
            yield pa.Table.from_batches([*held, batch.slice(0, cut)])
            held = []
        held.append(batch.slice(cut))
    if held:
        yield pa.Table.from_batches(held)


def run_bounds(cols: list[np.ndarray]) -> np.ndarray:
    """Starts of runs of equal rows, with the length at the end."""
    n = len(cols[0])
    new = np.zeros(n, bool)
    new[0] = True
    for c in cols:
        new[1:] |= c[1:] != c[:-1]
    return np.append(np.flatnonzero(new), n)
