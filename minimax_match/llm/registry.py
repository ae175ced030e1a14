"""Queries of the training-data operators and the SQL that some of them equal."""

from __future__ import annotations

from minimax_match.llm.exact_dedup import OP1_SQL, op1_exact_dedup
from minimax_match.llm.html_extract import op4_html_extract
from minimax_match.llm.media_avi import op10_media_avi
from minimax_match.llm.packing import op5_packing
from minimax_match.llm.simhash import op2_simhash
from minimax_match.llm.source_mix import OP8_SQL, op8_source_mix
from minimax_match.llm.suffix_dedup import op9_suffix_dedup
from minimax_match.llm.token_count import op3_token_count
from minimax_match.llm.toxicity import op6_toxicity
from minimax_match.llm.url_filter import OP7_SQL, op7_url_filter

QUERIES = {
    "op1_exact_dedup": op1_exact_dedup,
    "op2_simhash": op2_simhash,
    "op3_token_count": op3_token_count,
    "op4_html_extract": op4_html_extract,
    "op5_packing": op5_packing,
    "op6_toxicity": op6_toxicity,
    "op7_url_filter": op7_url_filter,
    "op8_source_mix": op8_source_mix,
    "op9_suffix_dedup": op9_suffix_dedup,
    "op10_media_avi": op10_media_avi,
}
SQL = {"op1_exact_dedup": OP1_SQL, "op7_url_filter": OP7_SQL, "op8_source_mix": OP8_SQL}


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(SQL)
