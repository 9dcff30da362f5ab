"""Queries of the training-data operators, and SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, decontaminate, embedding_links
from .html_text import op2_html_text
from .language_id import op1_language_id
from .passages import op6_substring_dedup
from .pii import op7_pii
from .quality import op4_quality_classifier
from .sentencepiece_tokens import op10_sentencepiece
from .simhash import op8_simhash_dedup


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_language_id": op1_language_id,
        "op2_html_text": op2_html_text,
        "op3_decontaminate": decontaminate.op3_decontaminate,
        "op4_quality_classifier": op4_quality_classifier,
        "op5_chat_format": chat.op5_chat_format,
        "op6_substring_dedup": op6_substring_dedup,
        "op7_pii": op7_pii,
        "op8_simhash_dedup": op8_simhash_dedup,
        "op9_embedding_dedup": embedding_links.op9_embedding_dedup,
        "op10_sentencepiece": op10_sentencepiece,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_decontaminate": decontaminate.ORACLE,
        "op5_chat_format": chat.ORACLE,
        "op9_embedding_dedup": embedding_links.ORACLE,
    }
