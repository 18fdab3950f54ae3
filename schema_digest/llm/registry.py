"""The queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from . import byte_bpe, chat_format, decontaminate, license_scan, near_duplicates, pii, pivot_search, repeated_passages, run_length_index, toxicity
from .sql import SQL


def queries() -> dict:
    return {
        "op1_bbit_minhash": near_duplicates.query,
        "op2_pivot_search": pivot_search.query,
        "op3_personal_data": pii.query,
        "op4_repeated_passages": repeated_passages.query,
        "op5_toxicity": toxicity.query,
        "op6_chat_format": chat_format.query,
        "op7_run_length_index": run_length_index.query,
        "op8_byte_bpe": byte_bpe.query,
        "op9_decontaminate": decontaminate.query,
        "op10_license_scan": license_scan.query,
    }


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
