"""Change feeds over point tables, the query workload, and a generator data source."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

from ..operators.pairs import ranked_globally

#: (step, op 'I'/'D', id): deletions of a step come before its insertions.


def count_window(pts: DataFrame, order: str, n: int, per_step: int) -> DataFrame:
    """A point leaves after the next n arrivals; ``per_step`` arrive in each step."""
    ranked = ranked_globally(pts.select(*dict.fromkeys(["id", order])), list(dict.fromkeys([order, "id"])), "seq").select("id", "seq")
    come = ranked.select(F.floor(F.col("seq") / per_step).cast("int").alias("step"), F.lit("I").alias("op"), "id", "seq")
    leave = ranked.select(F.floor((F.col("seq") + n) / per_step).cast("int").alias("step"), F.lit("D").alias("op"), "id", "seq")
    return come.unionByName(leave)


def time_window(pts: DataFrame, width: float, per_step: float, ts: str = "ts") -> DataFrame:
    """A point leaves ``width`` seconds after its time stamp; a step is ``per_step`` seconds."""
    t = F.unix_micros(F.col(ts).cast("timestamp")) / 1e6
    low = pts.agg(F.min(t)).first()[0]
    base = pts.select("id", (t - F.lit(low or 0.0)).alias("t"))
    come = base.select(F.floor(F.col("t") / per_step).cast("int").alias("step"), F.lit("I").alias("op"), "id", F.col("t").cast("long").alias("seq"))
    leave = base.select(F.ceil((F.col("t") + width) / per_step).cast("int").alias("step"), F.lit("D").alias("op"), "id", F.col("t").cast("long").alias("seq"))
    return come.unionByName(leave)


def random_expiry(pts: DataFrame, steps: int, seed: int = 1) -> DataFrame:
    """Arrival and expiry steps from independent md5 digests; expiry never before arrival."""
    draw = lambda tag: (F.conv(F.substring(F.md5(F.concat(F.col("id").cast("string"), F.lit(f"-{tag}{seed}"))), 1, 8), 16, 10).cast("long") % steps).cast("int")
    a, b = draw("come"), draw("stay")
    base = pts.select("id", a.alias("come"), b.alias("stay"))
    come = base.select(F.col("come").alias("step"), F.lit("I").alias("op"), "id", F.col("id").alias("seq"))
    leave = base.select((F.col("come") + F.col("stay") + 1).alias("step"), F.lit("D").alias("op"), "id", F.col("id").alias("seq"))
    return come.unionByName(leave)


def rate(pts: DataFrame, order: str, n: int, share: float) -> DataFrame:
    """A count window of n points of which a share changes in each step."""
    return count_window(pts, order, n, max(1, round(n * share)))


def net(batch: DataFrame) -> DataFrame:
    """One row an id: an id inserted and deleted in the same batch cancels."""
    return batch.groupBy("id").agg(F.count_if(F.col("op") == "I").alias("i"), F.count_if(F.col("op") == "D").alias("d")).where("i <> d").select("id", F.when(F.col("i") > F.col("d"), "I").otherwise("D").alias("op"))


def alive(feed: DataFrame, step: int) -> DataFrame:
    """Ids present after a step."""
    return feed.where(F.col("step") <= step).groupBy("id").agg(F.sum(F.when(F.col("op") == "I", 1).otherwise(-1)).alias("n")).where("n > 0").select("id")


def query_draws(asked: DataFrame, mean_k: int) -> DataFrame:
    """(qid, k) for a table of query ids: k is normal about its mean with a deviation of 1, rounded, at least 1; drawn from md5 sums, the same on every engine."""
    total = sum((F.conv(F.substring(F.md5(F.concat(F.lit(f"{half}-"), F.col("qid").cast("string"))), 1 + 4 * i, 4), 16, 10).cast("long") for half in (0, 1) for i in range(6)), F.lit(0).cast("long"))
    return asked.select("qid", F.greatest(F.lit(1), F.round((total - 393_210) / 65_536.0 + mean_k)).cast("int").alias("k"))


def query_load(spark: SparkSession, mean_k: int, queries: int = 100) -> DataFrame:
    """(qid, k) of queries numbered from 0."""
    return query_draws(spark.range(queries).withColumnRenamed("id", "qid"), mean_k)


def query_draws_sql(asked: str, mean_k: int) -> str:
    terms = " + ".join(f"cast(('0x' || substr(md5('{half}-' || cast(qid as varchar)), {1 + 4 * i}, 4)) as bigint)" for half in (0, 1) for i in range(6))
    return f"select qid, cast(greatest(1, round(({terms} - 393210) / 65536.0 + {mean_k})) as integer) as k from ({asked})"


def query_load_sql(mean_k: int, queries: int = 100) -> str:
    return query_draws_sql(f"select unnest(range({queries})) as qid", mean_k)


# -- generator ----------------------------------------------------------------------------------------------------


class Range(InputPartition):
    def __init__(self, start: int, stop: int) -> None:
        self.start, self.stop = start, stop


def made(ids: np.ndarray, d: int, dist: str, seed: int) -> pa.RecordBatch:
    """The generator's rows of some ids: the same rows whatever the partitioning."""
    cols = []
    for j in range(d):
        total = np.zeros(len(ids))
        for r in range(12 if dist == "normal" else 1):
            h = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((seed * 1_000_003 + j * 97 + r) * 0xBF58476D1CE4E5B9 & 0xFFFFFFFFFFFFFFFF)
            for s, m in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
                h = (h ^ (h >> np.uint64(s))) * np.uint64(m)
            total += ((h ^ (h >> np.uint64(31))) >> np.uint64(40)).astype(np.float64)
        cols.append(pa.array(total))
    return pa.RecordBatch.from_arrays([pa.array(ids), *cols], ["id", *[f"x{j}" for j in range(d)]])


class PointFeed(DataSource):
    """spark.read/readStream.format("point_feed"): options rows, d, dist (uniform or normal), seed, parts, perBatch."""

    @classmethod
    def name(cls) -> str:
        return "point_feed"

    def schema(self) -> str:
        return "id long, " + ", ".join(f"x{j} double" for j in range(int(self.options.get("d", 2))))

    def reader(self, schema) -> DataSourceReader:
        return PointFeedReader(self.options)

    def streamReader(self, schema) -> DataSourceStreamReader:
        return PointFeedStream(self.options)


class PointFeedReader(DataSourceReader):
    def __init__(self, options) -> None:
        self.rows, self.d = int(options.get("rows", 1000)), int(options.get("d", 2))
        self.dist, self.seed, self.parts = options.get("dist", "uniform"), int(options.get("seed", 1)), int(options.get("parts", 4))

    def partitions(self) -> list[InputPartition]:
        edge = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [Range(a, b) for a, b in zip(edge, edge[1:], strict=False) if a < b] or [Range(0, 0)]

    def read(self, part: Range) -> Iterator[pa.RecordBatch]:
        for a in range(part.start, part.stop, 65_536):
            yield made(np.arange(a, min(part.stop, a + 65_536), dtype=np.int64), self.d, self.dist, self.seed)


class PointFeedStream(DataSourceStreamReader):
    def __init__(self, options) -> None:
        self.inner = PointFeedReader(options)
        self.step = int(options.get("perBatch", 100))
        self.at = 0

    def initialOffset(self) -> dict:
        return {"row": 0}

    def latestOffset(self) -> dict:
        self.at = min(self.at + self.step, self.inner.rows)
        return {"row": self.at}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        return [Range(start["row"], end["row"])]

    def read(self, part: Range) -> Iterator[pa.RecordBatch]:
        return self.inner.read(part)

    def commit(self, end: dict) -> None:
        self.at = max(self.at, end["row"])


def point_feed(spark: SparkSession, **options: object) -> DataFrame:
    spark.dataSource.register(PointFeed)
    return spark.read.format("point_feed").options(**{k: str(v) for k, v in options.items()}).load()


def points_of_rows(keys: DataFrame, d: int = 2, dist: str = "uniform", seed: int = 1) -> DataFrame:
    """(id, x0..) as the generator gives them, a point for every row of a table of ids; null ids give none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield made(b.column(0).to_numpy(zero_copy_only=False), d, dist, seed)

    return keys.select(F.col("id").cast("long")).where("id is not null").mapInArrow(run, PointFeed({"d": str(d)}).schema())
