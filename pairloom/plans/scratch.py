"""Written intermediate tables in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Bytes of a table up to which Spark may broadcast it by its own choice.
BROADCAST_BYTES = 256 * 1024
#: Paths of the tables that cut has written, for each dropped_tables that lasts.
_written: list[list[str]] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a local folder only where a local session names none."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="pairloom-shared-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """The same rows with their lineage cut: written as Parquet and read again."""
    path = f"{shared_dir(df.sparkSession).rstrip('/')}/cut-{uuid.uuid4().hex}"
    if _written:
        _written[-1].append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@contextmanager
def dropped_tables(spark: SparkSession) -> Iterator[None]:
    """Deletes the tables that cut writes while it lasts; only collected rows may leave it. For one thread."""
    _written.append([])
    try:
        yield
    finally:
        for path in _written.pop():
            p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@contextmanager
def small_broadcasts(spark: SparkSession) -> Iterator[None]:
    """While it lasts, Spark broadcasts of its own choice only tables of up to BROADCAST_BYTES; hints hold as before.

    A table that grows with the input is small as Parquet long before its rows are small for the driver, which gathers
    them for a broadcast. Plans are made when a table is written or counted, so all of that belongs inside.
    """
    conf, keys = spark.conf, ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold")
    before = {key: conf.get(key, None) for key in keys}
    least = min(spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold(), BROADCAST_BYTES)
    try:
        for key in keys:
            conf.set(key, str(least))
        yield
    finally:
        for key, value in before.items():
            conf.unset(key) if value is None else conf.set(key, value)
