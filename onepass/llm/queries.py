"""Queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from onepass.llm.decontam import op6_decontamination
from onepass.llm.embeddings import OP8_SQL, op8_embedding_duplicates
from onepass.llm.linededup import OP9_SQL, op9_line_dedup
from onepass.llm.neardup import OP1_SQL, op1_near_duplicates
from onepass.llm.packing import op2_packing
from onepass.llm.paragraphs import OP4_SQL, op4_paragraph_dedup
from onepass.llm.quality import op10_quality_classifier
from onepass.llm.substrings import op7_suffix_array_dedup
from onepass.llm.toxicity import op3_toxicity
from onepass.llm.urlrules import OP5_SQL, op5_url_filters


def queries():
    return {
        "op1_near_duplicates": op1_near_duplicates,
        "op2_packing": op2_packing,
        "op3_toxicity": op3_toxicity,
        "op4_paragraph_dedup": op4_paragraph_dedup,
        "op5_url_filters": op5_url_filters,
        "op6_decontamination": op6_decontamination,
        "op7_suffix_array_dedup": op7_suffix_array_dedup,
        "op8_embedding_duplicates": op8_embedding_duplicates,
        "op9_line_dedup": op9_line_dedup,
        "op10_quality_classifier": op10_quality_classifier,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_near_duplicates": OP1_SQL,
        "op4_paragraph_dedup": OP4_SQL,
        "op5_url_filters": OP5_SQL,
        "op8_embedding_duplicates": OP8_SQL,
        "op9_line_dedup": OP9_SQL,
    }
