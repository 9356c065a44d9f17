"""Connected components of an edge table by alternating large-star and small-star contractions.

The edges never leave the executors; each round is one written table in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_path, written


#: Edges in one file of a round.
EDGES_A_FILE = 500_000


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(a, b) undirected edges over long ids -> (node, root) for every node with an edge to another; root is the smallest id reached.

    Null ends and self-loops are ignored; repeated edges count once; no edges give an empty table.
    """
    spark = edges.sparkSession
    e, path = written(
        edges.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(),
        "edges",
    )
    seen = _mark(e)
    for _ in range(max_rounds):
        if seen[0] == 0:
            break
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(down.select("u", F.col("m").alias("v"))).distinct()
        # contraction makes no new edges: as few files as the last count asks for
        e, new_path = written(small.coalesce(max(1, -(-seen[0] // EDGES_A_FILE))), "edges")
        now = _mark(e)
        drop_path(spark, path)
        path = new_path
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError("components did not settle")
    roots = e.select("v").distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots.select(F.col("v").alias("node"), F.col("v").alias("root")))


def _mark(e: DataFrame) -> tuple[int, int]:
    """A count and an order-free digest, to see that a round changed nothing."""
    row = e.agg(F.count("*"), F.coalesce(F.bit_xor(F.xxhash64("u", "v")), F.lit(0))).first()
    return row[0], row[1]
