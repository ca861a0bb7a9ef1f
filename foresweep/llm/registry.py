"""Queries and SQL of this subpackage."""

from __future__ import annotations

from . import forest_dedup, hmm_score, line_chunks, ngram_join, phrase_index, piece_codec, pseudonyms, toxicity, warc_index


def queries() -> dict:
    return {
        "op1_piece_codec": piece_codec.op1_piece_codec,
        "op2_hmm_score": hmm_score.op2_hmm_score,
        "op3_forest_dedup": forest_dedup.op3_forest_dedup,
        "op4_line_chunks": line_chunks.op4_line_chunks,
        "op5_decontaminate": phrase_index.op5_decontaminate,
        "op6_compression_toxicity": toxicity.op6_compression_toxicity,
        "op7_token_counts": piece_codec.op7_token_counts,
        "op8_ngram_join": ngram_join.op8_ngram_join,
        "op9_feistel_pseudonyms": pseudonyms.op9_feistel_pseudonyms,
        "op10_warc_index": warc_index.op10_warc_index,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_forest_dedup": forest_dedup.OP3_SQL, "op5_decontaminate": phrase_index.OP5_SQL, "op8_ngram_join": ngram_join.OP8_SQL, "op10_warc_index": warc_index.OP10_SQL}
