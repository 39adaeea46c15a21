"""The queries of the training-data operators and their SQL."""

from __future__ import annotations

from . import chat, decontamination, language, mixing, near_dedup, quality, repeats, token_counts, toxicity, vector_dedup

QUERIES = {
    "op1_mixing": mixing.query,
    "op2_toxicity": toxicity.query,
    "op3_quality": quality.query,
    "op4_decontamination": decontamination.query,
    "op5_token_counts": token_counts.query,
    "op6_chat": chat.query,
    "op7_language": language.query,
    "op8_vector_dedup": vector_dedup.query,
    "op9_near_dedup": near_dedup.query,
    "op10_repeats": repeats.query,
}
ORACLES = {"op1_mixing": mixing.SQL, "op4_decontamination": decontamination.SQL, "op6_chat": chat.SQL, "op8_vector_dedup": vector_dedup.SQL, "op9_near_dedup": near_dedup.SQL}
