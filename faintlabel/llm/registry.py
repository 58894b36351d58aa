"""The registered queries of the training-data operators and their SQL."""

from __future__ import annotations

import corpus_pipeline

from . import chat_format, context_tree, decontaminate, embedding_neardup, line_dedup, mixing, quality_crf, simhash_neardup, token_counts, toxicity


def queries() -> dict:
    return {
        "op1_mixing": mixing.query,
        "op2_decontamination": decontaminate.query,
        "op3_chat_format": chat_format.query,
        "op4_line_dedup": line_dedup.query,
        "op5_quality_crf": quality_crf.query,
        "op6_toxicity": toxicity.query,
        "op7_token_counts": token_counts.query,
        "op8_context_tree": context_tree.query,
        "op9_simhash_neardup": simhash_neardup.query,
        "op10_embedding_neardup": embedding_neardup.query,
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_mixing": mixing.ORACLE, "op3_chat_format": chat_format.ORACLE}
