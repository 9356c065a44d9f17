"""Queries of the closest-pairs engine, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .plans import operator_queries, pair_queries, stream_queries, workloads

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {**pair_queries.QUERIES, **stream_queries.QUERIES, **operator_queries.QUERIES, **workloads.QUERIES}
SQL: dict[str, str] = {**pair_queries.SQL, **stream_queries.SQL, **operator_queries.SQL, **workloads.SQL}
