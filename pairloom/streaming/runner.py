"""Structured Streaming over points: the change-feed runner, window queries, joins on grid cells and a stateful cell operator."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import StructType

from ..functions.cubes import cell
from ..functions.metric import Metric, coords
from ..operators.layers import Layers, apply_batch, build_layers, cp_layers
from ..operators.pairs import EUCLID
from ..plans.scratch import cut, shared_dir
from ..sources.feed import net
from ..sources.state import drop_versions, load_state, pointer, save_state


def stream_points(spark: SparkSession, folder: str, schema: StructType | str, per_trigger: int = 1) -> DataFrame:
    """A stream over Parquet files, a few files a trigger."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def drained(stream: DataFrame, name: str, mode: str = "append", watermark_dir: str | None = None) -> DataFrame:
    """Runs a stream over what is there into a Parquet (append) or memory table and returns it as a batch."""
    spark = stream.sparkSession
    base = watermark_dir or f"{shared_dir(spark).rstrip('/')}/stream-{name}-{uuid.uuid4().hex}"
    if mode == "append":
        stream.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{base}/log").option("path", f"{base}/out").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    rows: list[DataFrame] = []

    def keep(batch: DataFrame, _: int) -> None:
        rows[:] = [cut(batch)]

    stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{base}/log").trigger(availableNow=True).start().awaitTermination()
    return rows[0] if rows else spark.createDataFrame([], stream.schema)


class LayerRunner:
    """Applies a change feed (op, id, x0.., seq) batch by batch to versioned layer state; a batch seen again after a restart is skipped."""

    def __init__(self, spark: SparkSession, folder: str, tau: int = 100, metric: Metric = EUCLID, on_state: Callable[[Layers, int], None] | None = None, keep: int = 2) -> None:
        self.spark, self.folder, self.tau, self.metric, self.on_state, self.keep = spark, folder, tau, metric, on_state, keep

    def batch(self, changes: DataFrame, batch_id: int) -> None:
        known = pointer(self.spark, self.folder)
        if known and batch_id <= known["batch_id"]:
            return
        xs = coords(changes)
        changes = cut(changes)
        kind = net(changes)
        fresh = cut(changes.where("op = 'I'").join(kind.where("op = 'I'").select("id"), "id", "left_semi").select("id", *xs).dropDuplicates(["id"]))
        gone = cut(kind.where("op = 'D'").select("id"))
        loaded = load_state(self.spark, self.folder)
        if loaded is None:
            if not fresh.take(1):
                return
            state, version = build_layers(fresh, self.tau, self.metric), 0
        else:
            state, meta = loaded
            state = apply_batch(state, fresh, gone)
            version = meta["version"] + 1
        save_state(state, self.folder, version, batch_id)
        drop_versions(self.spark, self.folder, version - self.keep + 1)
        if self.on_state:
            self.on_state(state, batch_id)

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def query(self, k: int) -> DataFrame:
        state, _ = load_state(self.spark, self.folder)
        return cp_layers(state, k)[0]


def windowed_counts(events: DataFrame, width: str, slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts and sums by time window and type, with a watermark."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")).select(F.col("w.start").alias("start"), "event_type", "n", "cents")


def session_counts(events: DataFrame, gap: str, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def late_rows(stream: DataFrame, late_seconds: float, folder: str, checkpoint: str) -> tuple[str, str]:
    """Splits a stream into rows in time and late ones, against the greatest time stamp of earlier batches; both land in tables.

    The greatest stamp of each batch is written beside them, so that a restarted stream goes on with it.
    """
    spark = stream.sparkSession

    def split(batch: DataFrame, batch_id: int) -> None:
        batch = cut(batch)
        t = F.unix_micros(F.col("ts").cast("timestamp")) / 1e6
        seen = spark.read.schema("top double, batch long").parquet(f"{folder}/top").where(F.col("batch") < batch_id).agg(F.max("top")).first()[0] if batch_id else None
        limit = (seen if seen is not None else float("-inf")) - late_seconds
        batch.where(t >= limit).write.mode("overwrite").parquet(f"{folder}/kept/batch={batch_id}")
        batch.where(t < limit).write.mode("overwrite").parquet(f"{folder}/late/batch={batch_id}")
        batch.agg(F.max(t).alias("top")).write.mode("overwrite").parquet(f"{folder}/top/batch={batch_id}")

    stream.writeStream.foreachBatch(split).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return f"{folder}/kept", f"{folder}/late"


def stream_static(points: DataFrame, fixed: DataFrame, r: float, metric: Metric = EUCLID) -> DataFrame:
    """(id, other, cmp): streamed points within r of a table's points, by cells; stateless."""
    from ..operators.pairs import grid_join

    return grid_join(points, fixed, r, metric).select(F.col("a_id").alias("id"), F.col("b_id").alias("other"), "cmp")


def stream_stream(left: DataFrame, right: DataFrame, r: float, seconds: int, late: str = "10 minutes", metric: Metric = EUCLID) -> DataFrame:
    """(lo, hi, cmp): points of two streams within r and ``seconds`` of each other; state is bounded by the watermark.

    The right side sits in its own cell, the left side in every cell that its radius meets.
    """
    from ..functions.cubes import ball_cells, side_for

    xs = coords(left)[:2]
    side = side_for(2 * r)
    a = left.withWatermark("ts", late)
    for j, x in enumerate(xs):
        a = a.withColumn(f"c{j}", F.explode(ball_cells(F.col(x), F.lit(float(r)), F.lit(side))))
    a = a.select(F.col("id").alias("a_id"), F.col("ts").alias("a_ts"), *[F.col(x).alias(f"a_{x}") for x in coords(left)], *[F.col(f"c{j}").alias(f"a_c{j}") for j in range(len(xs))])
    b = right.withWatermark("ts", late).select(F.col("id").alias("b_id"), F.col("ts").alias("b_ts"), *[F.col(x).alias(f"b_{x}") for x in coords(left)], *[cell(F.col(x), side).alias(f"b_c{j}") for j, x in enumerate(xs)])
    on = (F.col("a_id") < F.col("b_id")) & F.expr(f"b_ts >= a_ts - interval {seconds} seconds") & F.expr(f"b_ts <= a_ts + interval {seconds} seconds")
    for j in range(len(xs)):
        on = on & (F.col(f"a_c{j}") == F.col(f"b_c{j}"))
    cmp = metric.cmp([F.col(f"a_{x}") for x in coords(left)], [F.col(f"b_{x}") for x in coords(left)])
    return a.join(b, on).where(cmp <= metric.to_cmp(r)).select(F.col("a_id").alias("lo"), F.col("b_id").alias("hi"), cmp.alias("cmp"))


#: Radii on the side of a state cell: few points lie near a border.
CELL_RADII = 16


#: A live point in a cell's state, and pairs that are tried at once.
LIVE = np.dtype([("id", "<i8"), ("x0", "<f8"), ("x1", "<f8"), ("home", "?"), ("ms", "<i8")])
AT_ONCE = 1 << 20


def new_pairs(live: np.ndarray, fresh: np.ndarray, r: float, keep_ms: int) -> Iterator[pd.DataFrame]:
    """(lo, hi, cmp) of each fresh point with the live ones and those beside it; only points within r on the first axis are tried."""
    both = np.concatenate([live, fresh])
    new = np.arange(len(both)) >= len(live)
    order = np.argsort(both["x0"], kind="stable")
    both, new = both[order], new[order]
    x = both["x0"]
    count = np.searchsorted(x, x + r * (1 + 1e-12) + np.abs(x) * 1e-15, "right") - np.arange(len(both)) - 1
    ends = np.cumsum(count)
    at = 0
    while at < len(both):
        base = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, base + AT_ONCE, "right")))
        n = count[at:stop]
        i = np.repeat(np.arange(at, stop), n)
        j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)
        at = stop
        near = new[i] | new[j]
        i, j = i[near], j[near]
        a, b = both[i], both[j]
        cmp = (a["x0"] - b["x0"]) ** 2 + (a["x1"] - b["x1"]) ** 2
        told = np.where(a["id"] > b["id"], a["home"], b["home"])
        ok = told & (cmp <= r * r) & (np.abs(a["ms"] - b["ms"]) <= keep_ms) & (a["id"] != b["id"])
        if ok.any():
            a, b = a["id"][ok], b["id"][ok]
            yield pd.DataFrame({"lo": np.minimum(a, b), "hi": np.maximum(a, b), "cmp": cmp[ok]})


class CellPairs(StatefulProcessor):
    """Keyed by coarse cell: remembers live points and emits close pairs of each arrival with those before it; timers let points expire.

    Each point reaches its own cell as ``home`` and the cells that its radius meets as a halo; a pair is told in the cell that is home to its larger id.
    A cell's points are one value, read and written once a batch.
    """

    def __init__(self, r: float, keep_ms: int) -> None:
        self.r, self.keep_ms = r, keep_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.points = handle.getValueState("points", "live binary")

    def live(self) -> np.ndarray:
        return np.frombuffer(self.points.get()[0], LIVE) if self.points.exists() else np.zeros(0, LIVE)

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        live = self.live()
        latest = 0
        for part in rows:
            fresh = np.zeros(len(part), LIVE)
            for name in LIVE.names:
                fresh[name] = part[name].to_numpy()
            yield from new_pairs(live, fresh, self.r, self.keep_ms)
            # of an id that comes again the last row stays
            live = np.concatenate([live, fresh])[::-1]
            live = live[np.sort(np.unique(live["id"], return_index=True)[1])][::-1]
            latest = max(latest, int(fresh["ms"].max(initial=0)))
        self.points.update((live.tobytes(),))
        self.handle.registerTimer(max(latest, timerValues.getCurrentWatermarkInMs()) + 2 * self.keep_ms)

    def handleExpiredTimer(self, key: tuple, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        live = self.live()
        stay = live[live["ms"] + 2 * self.keep_ms >= expiredTimerInfo.getExpiryTimeInMs()]
        if len(stay):
            self.points.update((stay.tobytes(),))
        else:
            self.points.clear()
        yield pd.DataFrame({"lo": [], "hi": [], "cmp": []}).astype({"lo": "int64", "hi": "int64", "cmp": "float64"})

    def close(self) -> None:
        pass


def cell_pairs(points: DataFrame, r: float, keep_ms: int, late: str = "10 minutes") -> DataFrame:
    """(lo, hi, cmp) of streamed points within r and ``keep_ms`` of each other, by a stateful operator over cells."""
    side = float(max(r, 1e-300)) * CELL_RADII
    dealt = points.withWatermark("ts", late)
    home = F.lit(True)
    for j in (0, 1):
        x = F.col(f"x{j}")
        dealt = dealt.withColumn(f"c{j}", F.explode(F.sequence(cell(x - r, side), cell(x + r, side))))
        home = home & (F.col(f"c{j}") == cell(x, side))
    dealt = dealt.select("id", "x0", "x1", F.unix_millis(F.col("ts").cast("timestamp")).alias("ms"), "ts", "c0", "c1", home.alias("home"))
    return dealt.groupBy("c0", "c1").transformWithStateInPandas(CellPairs(r, keep_ms), "lo long, hi long, cmp double", "append", "EventTime")


ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def drained_cell_pairs(points: DataFrame, r: float, keep_ms: int, name: str) -> DataFrame:
    """cell_pairs run to its end; its several state variables need the RocksDB store, which is set for this query alone."""
    conf, key = points.sparkSession.conf, "spark.sql.streaming.stateStore.providerClass"
    before = conf.get(key)
    conf.set(key, ROCKS)
    try:
        return drained(cell_pairs(points, r, keep_ms), name)
    finally:
        conf.set(key, before)


def deduped(stream: DataFrame, keys: list[str], late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)
