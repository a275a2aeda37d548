"""The queries of this package and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import ann, html_extraction, licenses, linededup, mixing, neardup, packing, quality, toxicity, warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_mixing": mixing.op1_mixing,
    "op2_near_duplicates": neardup.op2_near_duplicates,
    "op3_nearest_neighbours": ann.op3_nearest_neighbours,
    "op4_quality_rules": quality.op4_quality_rules,
    "op5_license_scan": licenses.op5_license_scan,
    "op6_html_extraction": html_extraction.op6_html_extraction,
    "op7_warc": warc.op7_warc,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_packing": packing.op9_packing,
    "op10_line_dedup": linededup.op10_line_dedup,
}
SQL: dict[str, str] = {"op1_mixing": mixing.OP1_SQL, "op2_near_duplicates": neardup.OP2_SQL, "op5_license_scan": licenses.OP5_SQL, "op10_line_dedup": linededup.OP10_SQL}
