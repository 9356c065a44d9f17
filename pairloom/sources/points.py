"""Points from tables: specifications, checks, filters, and the fixtures that stand in for the experiment's data sets.

A fixture is one SELECT that Spark and DuckDB both run; {name} stands for a table, and a few marked expressions differ by dialect.
Coordinates are doubles that hold integers, so that both engines order distances alike.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metric import coords

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """A table, pruned to some columns."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def load_text(spark: SparkSession, path: str, schema: str, fmt: str) -> DataFrame:
    """CSV, JSON or ORC with a schema given, never inferred."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


@dataclass(frozen=True)
class PointSpec:
    """Which columns make a point."""

    id: str
    cols: tuple[str, ...]
    weights: tuple[float, ...] = ()
    ts: str | None = None
    tag: str | None = None


def to_points(df: DataFrame, spec: PointSpec) -> DataFrame:
    """(id, x0.., ts, tag): numbers, decimals, timestamps (as microseconds) and booleans become doubles; weights scale axes by their roots."""
    kinds = dict(df.dtypes)
    out = [F.col(spec.id).cast("long").alias("id")]
    for j, c in enumerate(spec.cols):
        x = F.unix_micros(F.col(c).cast("timestamp")) if kinds.get(c) in ("timestamp", "date") else F.col(c)
        x = x.cast("double")
        if spec.weights:
            x = x * F.lit(spec.weights[j] ** 0.5)
        out.append(x.alias(f"x{j}"))
    if spec.ts:
        out.append(F.col(spec.ts).alias("ts"))
    if spec.tag:
        out.append(F.col(spec.tag).alias("tag"))
    return df.select(*out)


def array_points(df: DataFrame, id_col: str, array_col: str, d: int) -> DataFrame:
    """Points of the first d items of an array; shorter arrays give null coordinates, which reject_bad finds."""
    return df.select(F.col(id_col).cast("long").alias("id"), *[F.get(F.col(array_col), j).cast("double").alias(f"x{j}") for j in range(d)])


def bad(df: DataFrame):
    wrong = F.col("id").isNull()
    for x in coords(df):
        wrong = wrong | F.col(x).isNull() | F.isnan(x) | (F.abs(F.col(x)) == float("inf"))
    return wrong


def reject_bad(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(sound points, rejected rows): null ids, and null, NaN or infinite coordinates."""
    return df.where(~bad(df)), df.where(bad(df))


def in_box(pts: DataFrame, lo: tuple[float, ...], hi: tuple[float, ...]) -> DataFrame:
    """Points of a closed box; plain comparisons, so they reach the scan."""
    out = pts
    for x, a, b in zip(coords(pts), lo, hi, strict=True):
        out = out.where(F.col(x).between(a, b))
    return out


def tagged(pts: DataFrame, tags: list[str]) -> DataFrame:
    return pts.where(F.col("tag").isin(tags))


#: Trips are numbered in this order; rows that agree in all of it are the same point.
TRIP_ORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax"

# -- dialects -----------------------------------------------------------------------------------------------------


def hex_int(text: str, start: int, digits: int, dialect: str) -> str:
    """An integer from hexadecimal digits of an md5."""
    part = f"substr(md5({text}), {start}, {digits})"
    return f"cast(conv({part}, 16, 10) as bigint)" if dialect == "spark" else f"cast(('0x' || {part}) as bigint)"


def micros(ts: str, dialect: str) -> str:
    return f"unix_micros(cast({ts} as timestamp))" if dialect == "spark" else f"epoch_us({ts})"


def day(ts: str, since_days: int, dialect: str) -> str:
    return f"(floor({micros(ts, dialect)} / 86400000000) - {since_days})" if dialect == "spark" else f"(floor({micros(ts, dialect)} / 86400000000.0) - {since_days})"


def uniform(key: str, j: int, dialect: str) -> str:
    """24 bits from md5."""
    return f"cast({hex_int(f"concat(cast({key} as string), '-', '{j}')" if dialect == 'spark' else f"concat(cast({key} as varchar), '-', '{j}')", 1, 6, dialect)} as double)"


def normal(key: str, j: int, dialect: str, bits: int = 16) -> str:
    """The sum of twelve 16-bit integers from two md5 digests (bits < 16 keeps the leading ones)."""
    word = lambda half: f"concat(cast({key} as {'string' if dialect == 'spark' else 'varchar'}), '-', '{j}-{half}')"
    terms = [hex_int(word(h), 1 + 4 * i, 4, dialect) for h in (0, 1) for i in range(6)]
    cut = 2 ** (16 - bits)
    total = " + ".join(terms)
    return f"cast(({total}) as double)" if cut == 1 else f"cast(floor(({total}) / {cut}.0) as double)"


def fixture_sql(name: str, dialect: str) -> str:
    """The SELECT of a fixture: id, x0.., and extras. {table} marks are left in."""
    g = "cast(round({0}) as double)".format
    if m := re.fullmatch(r"(uniform|normal|mixture)_d(\d)", name):
        kind, d = m[1], int(m[2])
        key = "c_custkey"
        if kind == "uniform":
            xs = [uniform(key, j, dialect) for j in range(d)]
        elif kind == "normal":
            xs = [normal(key, j, dialect) for j in range(d)]
        else:
            xs = [f"{uniform(f'(c_custkey % 1024)', j, dialect)} + {normal(key, j, dialect, 10)}" for j in range(d)]
        return f"select c_custkey as id, {', '.join(f'{x} as x{j}' for j, x in enumerate(xs))} from {{customer}}"
    if m := re.fullmatch(r"embed_d(\d)", name):
        at = lambda j: f"embedding[{j}]" if dialect == "spark" else f"embedding[{j + 1}]"
        return f"select vec_id as id, {', '.join(f'cast(round(cast({at(j)} as double) * 1000000) as double) as x{j}' for j in range(int(m[1])))}, label as tag from {{embeddings}}"
    days = lambda c: day(c, 8035, dialect)  # since 1992-01-01
    return {
        "customers": f"select c_custkey as id, {g('c_acctbal * 100')} as x0, cast(c_nationkey * 10000 as double) as x1, c_mktsegment as tag, c_nationkey as grp from {{customer}}",
        "suppliers": f"select s_suppkey as id, {g('s_acctbal * 100')} as x0, cast(s_nationkey * 10000 as double) as x1, s_nationkey as grp from {{supplier}}",
        "parts": f"select p_partkey as id, cast(p_size * 100 as double) as x0, {g('p_retailprice * 100')} as x1, p_type as tag from {{part}}",
        "event_plane": f"select event_id as id, {g('value * 100')} as x0, cast(floor(({micros('ts', dialect)} - 1704067200000000) / 60000000{'.0' if dialect != 'spark' else ''}) as double) as x1, event_type as tag, user_id as grp, ts from {{events}}",
        "bookings": f"select o_orderkey as id, cast(c_nationkey * 100 as double) as x0, {g('c_acctbal')} as x1, cast({days('o_orderdate')} as double) as x2 from {{orders}} join {{customer}} on o_custkey = c_custkey",
        "docs": f"select doc_id as id, cast(length(text) as double) as x0, cast(length(text) - length(replace(text, ' ', '')) as double) as x1, cast(length(text) - length(replace(text, 'e', '')) as double) as x2, lang as tag from {{documents}} where text is not null",
        "trips": (
            f"select {TRIP_ORDER if dialect == 'spark' else f'cast(row_number() over (order by {TRIP_ORDER}) as bigint) as id'}, "
            f"cast(s_nationkey * 100 as double) as x0, {g('s_acctbal')} as x1, cast(c_nationkey * 100 as double) as x2, {g('c_acctbal')} as x3, cast({days('l_shipdate')} as double) as x4 "
            "from {lineitem} join {orders} on l_orderkey = o_orderkey join {customer} on o_custkey = c_custkey join {supplier} on l_suppkey = s_suppkey"
        ),
        "ticks": (
            f"select l_partkey * 1000 + cast(floor({days('l_shipdate')} / 30{'.0' if dialect != 'spark' else ''}) as bigint) as id, "
            "cast(floor(sum(cast(round(l_extendedprice * 100) as bigint)) / sum(l_quantity)) as double) as x0, cast(sum(cast(l_quantity as bigint)) as double) as x1, "
            f"cast(floor({days('l_shipdate')} / 30{'.0' if dialect != 'spark' else ''}) as bigint) as grp from {{lineitem}} group by l_partkey, cast(floor({days('l_shipdate')} / 30{'.0' if dialect != 'spark' else ''}) as bigint)"
        ),
    }[name]


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    sql = fixture_sql(name, "spark")
    used = {t: load(spark, sf_dir, t) for t in TABLES if "{" + t + "}" in sql}
    df = spark.sql(sql, **used)
    if name == "trips":  # numbered over range partitions
        from ..operators.pairs import ranked_globally

        xs = coords(df)
        return ranked_globally(df, TRIP_ORDER.split(", "), "_place").select((F.col("_place") + 1).alias("id"), *xs)
    return df


def fixture_duck(name: str) -> str:
    sql = fixture_sql(name, "duckdb")
    for t in TABLES:
        sql = sql.replace("{" + t + "}", t)
    return sql
