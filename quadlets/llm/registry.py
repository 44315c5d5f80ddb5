"""The queries of the operators in this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline

from quadlets.llm import sql
from quadlets.llm.op01_substring_dedup import op1_substring_dedup
from quadlets.llm.op02_near_dedup import op2_near_dedup
from quadlets.llm.op03_media import op3_media
from quadlets.llm.op04_decontamination import op4_decontamination
from quadlets.llm.op05_token_counts import op5_token_counts
from quadlets.llm.op06_token_files import op6_token_files
from quadlets.llm.op07_language_id import op7_language_id
from quadlets.llm.op08_packing import op8_packing
from quadlets.llm.op09_suffix_dedup import op9_suffix_dedup
from quadlets.llm.op10_lm_scoring import op10_lm_scoring


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_substring_dedup": op1_substring_dedup,
        "op2_near_dedup": op2_near_dedup,
        "op3_media": op3_media,
        "op4_decontamination": op4_decontamination,
        "op5_token_counts": op5_token_counts,
        "op6_token_files": op6_token_files,
        "op7_language_id": op7_language_id,
        "op8_packing": op8_packing,
        "op9_suffix_dedup": op9_suffix_dedup,
        "op10_lm_scoring": op10_lm_scoring,
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    found = {"op1_substring_dedup": sql.SUBSTRING_DEDUP, "op2_near_dedup": sql.NEAR_DEDUP, "op4_decontamination": sql.DECONTAMINATION, "op9_suffix_dedup": sql.SUFFIX_DEDUP}
    return found | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
