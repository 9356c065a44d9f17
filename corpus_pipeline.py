"""The corpus pipeline: quality, repeated lines, near-duplicates, secrets, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each result as Parquet into the shared
folder and reads it again as the next stage's documents. Empty tables, nulls, ties and repeated rows are handled by the stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pairloom.llm.common import drop_path, table, written
from pairloom.llm.lines import stage_line_dedup
from pairloom.llm.packing import stage_packing
from pairloom.llm.quality import stage_quality
from pairloom.llm.secrets import stage_secrets
from pairloom.llm.simhash import stage_near_dedup

STAGES = [
    ("quality classifier", stage_quality),
    ("line dedup", stage_line_dedup),
    ("simhash near-dedup", stage_near_dedup),
    ("secret scans", stage_secrets),
    ("best-fit packing", stage_packing),
]

#: SQL cannot express the stages; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs, path = written(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
        if before:
            drop_path(spark, before)
        before = path
    return docs
