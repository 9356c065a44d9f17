"""Relational operators that Spark lacks or that need care at scale: band, interval, as-of and salted joins, exact medians, top-k forms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cubes import cell
from ..functions.metric import coords

#: Rows up to which a side is broadcast by small_join.
SMALL_ROWS = 100_000


def small_join(big: DataFrame, small: DataFrame, key: str) -> DataFrame:
    """An inner join that broadcasts ``small`` behind a check of its size, and leaves the choice to the planner beyond."""
    side = F.broadcast(small) if small.limit(SMALL_ROWS + 1).count() <= SMALL_ROWS else small
    return big.join(side, key)


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """An inner join for skewed keys: rows of ``big`` are dealt over salts, rows of ``small`` are repeated for each."""
    dealt = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    spread = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return dealt.join(spread, [key, "_salt"]).drop("_salt")


def band_join(a: DataFrame, b: DataFrame, x: str, r: float) -> DataFrame:
    """(a_id, b_id) with values within r: an equi-join on bins of width 2r, one bin for each b and at most three for each a."""
    width = 2 * r if r > 0 else 1.0
    left = a.withColumn("_bin", F.explode(F.sequence(cell(F.col(x) - r, width), cell(F.col(x) + r, width))))
    right = b.withColumn("_bin", cell(F.col(x), width))
    return left.alias("a").join(right.alias("b"), (F.col("a._bin") == F.col("b._bin")) & (F.abs(F.col(f"a.{x}") - F.col(f"b.{x}")) <= r)).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))


def kind(events: DataFrame, event_type: str) -> DataFrame:
    return events.where(F.col("event_type") == event_type).select(F.col("event_id").alias("id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))


def interval_join(a: DataFrame, b: DataFrame, before_s: int, after_s: int) -> DataFrame:
    """(a_id, b_id) where b's time lies from ``before_s`` before to ``after_s`` after a's; bins as wide as the interval."""
    width = (before_s + after_s) * 1_000_000
    low, high = F.col("us") - before_s * 1_000_000, F.col("us") + after_s * 1_000_000
    bin_of = lambda c: F.floor(c / width).cast("long")
    left = a.withColumn("_bin", F.explode(F.sequence(bin_of(low), bin_of(high))))
    right = b.withColumn("_bin", bin_of(F.col("us")))
    cond = (F.col("a._bin") == F.col("b._bin")) & F.col("b.us").between(F.col("a.us") - before_s * 1_000_000, F.col("a.us") + after_s * 1_000_000)
    return left.alias("a").join(right.alias("b"), cond).select(F.col("a.id").alias("a_id"), F.col("b.id").alias("b_id"))


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """left with right_<value>, the latest of right up to the same time within ``by``: one union and one window, no range join."""
    a = left.select("*", F.lit(1).alias("_side"), F.lit(None).cast(left.schema[value].dataType).alias("_v"))
    b = right.select(F.col(by), F.col(on), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    w = W.partitionBy(by).orderBy(on, "_side", F.col("_v").asc_nulls_last()).rowsBetween(W.unboundedPreceding, W.currentRow)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(f"right_{value}", F.last("_v", ignorenulls=True).over(w))
    return both.where("_side = 1").drop("_side", "_v")


def exact_median(df: DataFrame, group: str, value: Column, upper: bool) -> DataFrame:
    """(group, median): the upper median is item floor(n / 2) from 0, the lower one item ceil(n / 2) - 1."""
    v = df.select(group, value.alias("v"))
    w = W.partitionBy(group).orderBy("v")
    n = F.count("*").over(W.partitionBy(group))
    place = F.floor(n / 2) if upper else F.ceil(n / 2) - 1
    return v.withColumn("i", F.row_number().over(w) - 1).withColumn("m", place).where("i = m").select(group, F.col("v").alias("median"))


def dyadic_histogram(df: DataFrame, value: Column) -> DataFrame:
    """(u, n): counts by the exponent of the largest power of two up to a positive whole value."""
    v = df.select(value.alias("v")).where("v > 0")
    return v.groupBy((F.length(F.bin("v")) - 1).cast("int").alias("u")).agg(F.count("*").alias("n"))


def heavy_cells(pts: DataFrame, side: float, most: int) -> DataFrame:
    """(c0.., n) of cells with over ``most`` points."""
    xs = coords(pts)
    return pts.groupBy(*[cell(F.col(x), side).alias(f"c{j}") for j, x in enumerate(xs)]).agg(F.count("*").alias("n")).where(F.col("n") > most)


def top_with_ties(df: DataFrame, order: str, k: int) -> DataFrame:
    """The k first rows and all that tie with the last of them; only a value travels to the driver."""
    last = df.select(order).orderBy(order).limit(k).agg(F.max(order)).first()[0]
    return df.where(F.col(order) <= F.lit(last)) if last is not None else df.limit(0)


def top_by(df: DataFrame, group: str, order: list[Column], k: int) -> DataFrame:
    """The k first rows of each group."""
    return df.withColumn("_r", F.row_number().over(W.partitionBy(group).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def lateral_top(spark: SparkSession, nation: DataFrame, customer: DataFrame) -> DataFrame:
    """The two richest customers of each nation, by a lateral subquery over a per-nation ranking."""
    ranked = customer.withColumn("r", F.row_number().over(W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")))
    return spark.sql("select n_name, t.c_custkey, cast(round(t.c_acctbal * 100) as bigint) as cents from {n} n, lateral (select c_custkey, c_acctbal from {c} c where c.c_nationkey = n.n_nationkey and c.r <= 2) t", n=nation, c=ranked)


def map_distance(part: DataFrame) -> DataFrame:
    """(p_partkey, dist): Manhattan distance of sparse named features to a fixed row; a feature on one side alone counts fully."""
    mine = F.create_map(F.lit("size"), F.col("p_size").cast("long"), F.lit("price"), F.floor("p_retailprice").cast("long"), F.lit("one"), F.lit(1).cast("long"))
    other = F.map_from_arrays(F.array(F.lit("size"), F.lit("price")), F.array(F.lit(10).cast("long"), F.lit(1000).cast("long")))
    gaps = F.map_zip_with(mine, other, lambda k, x, y: F.abs(F.coalesce(x, F.lit(0)) - F.coalesce(y, F.lit(0))))
    return part.select("p_partkey", F.aggregate(F.map_values(gaps), F.lit(0).cast("long"), lambda a, x: a + x).alias("dist"))
