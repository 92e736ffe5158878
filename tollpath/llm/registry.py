"""Registered queries of the text operators, and the SQL that checks them where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .decontaminate import op8_decontaminate
from .language import op6_language
from .line_dedup import op2_line_dedup
from .near_dup import op1_near_dup
from .oracle import ORACLES
from .packing import op5_packing
from .quality import op9_quality
from .repeats import op4_repeats
from .token_store import op10_token_store
from .toxicity import op3_toxicity
from .warc import op7_warc


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_near_dup": op1_near_dup,
        "op2_line_dedup": op2_line_dedup,
        "op3_toxicity": op3_toxicity,
        "op4_repeats": op4_repeats,
        "op5_packing": op5_packing,
        "op6_language": op6_language,
        "op7_warc": op7_warc,
        "op8_decontaminate": op8_decontaminate,
        "op9_quality": op9_quality,
        "op10_token_store": op10_token_store,
    }


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
