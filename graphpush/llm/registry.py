"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from . import decontaminate, embeddings, extract, jaccard, language, mixing, quality, repeats, tokens, toxicity

QUERIES = {
    "op1_html_extract": extract.op1_html_extract,
    "op2_jaccard_join": jaccard.op2_jaccard_join,
    "op3_suffix_dedup": repeats.op3_suffix_dedup,
    "op4_quality": quality.op4_quality,
    "op5_poisson_mix": mixing.op5_poisson_mix,
    "op6_token_counts": tokens.op6_token_counts,
    "op7_embedding_dedup": embeddings.op7_embedding_dedup,
    "op8_decontaminate": decontaminate.op8_decontaminate,
    "op9_language": language.op9_language,
    "op10_toxicity": toxicity.op10_toxicity,
}

ORACLE_SQL = {
    "op2_jaccard_join": jaccard.ORACLE_SQL,
    "op3_suffix_dedup": repeats.ORACLE_SQL,
    "op5_poisson_mix": mixing.ORACLE_SQL,
    "op7_embedding_dedup": embeddings.ORACLE_SQL,
    "op8_decontaminate": decontaminate.ORACLE_SQL,
}
