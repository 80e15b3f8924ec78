"""Queries of the corpus operators, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import oracles
from .decontaminate import op4_decontamination
from .html import op7_html_extraction
from .licenses import op10_license_scan
from .neardup import op8_near_duplicates
from .packing import op2_packing
from .quality import op6_quality_rules
from .substring import op9_substring_dedup
from .toolcalls import OP5_SQL, op5_tool_call_linking
from .toxicity import op3_toxicity
from .urlfilter import OP1_SQL, op1_url_filter


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_url_filter": op1_url_filter,
        "op2_packing": op2_packing,
        "op3_toxicity": op3_toxicity,
        "op4_decontamination": op4_decontamination,
        "op5_tool_call_linking": op5_tool_call_linking,
        "op6_quality_rules": op6_quality_rules,
        "op7_html_extraction": op7_html_extraction,
        "op8_near_duplicates": op8_near_duplicates,
        "op9_substring_dedup": op9_substring_dedup,
        "op10_license_scan": op10_license_scan,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_url_filter": OP1_SQL, "op4_decontamination": oracles.OP4, "op5_tool_call_linking": OP5_SQL, "op8_near_duplicates": oracles.OP8, "op9_substring_dedup": oracles.OP9, "op10_license_scan": oracles.license_sql()}
