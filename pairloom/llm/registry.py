"""Queries over the corpus operators, one opN_ each, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .bpe import op3_byte_bpe
from .html import op2_html_extraction
from .langid import op7_language_id
from .lines import op5_line_dedup
from .media import op10_media_columns
from .packing import op6_best_fit_packing
from .quality import op9_quality_compression
from .secrets import op8_secret_scan
from .simhash import op1_simhash_near_dedup
from .vectors import op4_anisotropic_neighbours

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_simhash_near_dedup,
        op2_html_extraction,
        op3_byte_bpe,
        op4_anisotropic_neighbours,
        op5_line_dedup,
        op6_best_fit_packing,
        op7_language_id,
        op8_secret_scan,
        op9_quality_compression,
        op10_media_columns,
    )
}

#: None of the ten is expressible in portable SQL (hash functions, tokenizers, compression); tests hold them against brute force.
SQL: dict[str, str] = {}
