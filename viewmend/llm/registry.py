"""Queries of this subpackage's ten operations and their SQL; the pipeline at the top registers itself beside them."""

from __future__ import annotations

from viewmend.llm import exact_dedup, html_text, jaccard_join, language_id, mixing, neighbour_graph, sentencepiece_codec, sharding, suffix_dedup, token_files


def queries():
    return {
        "op1_mixing": mixing.op1_mixing,
        "op2_shards": sharding.op2_shards,
        "op3_sentencepiece": sentencepiece_codec.op3_sentencepiece,
        "op4_token_files": token_files.op4_token_files,
        "op5_jaccard_join": jaccard_join.op5_jaccard_join,
        "op6_html_text": html_text.op6_html_text,
        "op7_exact_dedup": exact_dedup.op7_exact_dedup,
        "op8_language_id": language_id.op8_language_id,
        "op9_suffix_dedup": suffix_dedup.op9_suffix_dedup,
        "op10_neighbours": neighbour_graph.op10_neighbours,
    }


def oracle_sql():
    """Only exact dedup and mixing are expressible in SQL; the others are tested against brute force."""
    return {"op1_mixing": mixing.ORACLE, "op7_exact_dedup": exact_dedup.ORACLE}
