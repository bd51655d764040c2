"""Queries of this subpackage, by name, and SQL for those that SQL can express."""

from __future__ import annotations

from vertimine.llm.chat import op3_chat_formatting
from vertimine.llm.decontaminate import op10_benchmark_decontamination
from vertimine.llm.jaccard_join import op9_ngram_jaccard_join
from vertimine.llm.lm_score import op1_lm_scoring
from vertimine.llm.media import op2_media_columns
from vertimine.llm.oracle import SQL
from vertimine.llm.quality import op7_quality_classifier
from vertimine.llm.sentencepiece import op5_sentencepiece
from vertimine.llm.substring_dedup import op4_substring_dedup
from vertimine.llm.token_counts import op6_token_counts
from vertimine.llm.url_filter import op8_url_filters

OPERATORS = (
    op1_lm_scoring, op2_media_columns, op3_chat_formatting, op4_substring_dedup, op5_sentencepiece, op6_token_counts, op7_quality_classifier, op8_url_filters,
    op9_ngram_jaccard_join, op10_benchmark_decontamination,
)


def queries() -> dict:
    return {f.__name__: f for f in OPERATORS}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
