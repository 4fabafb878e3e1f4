"""Queries and SQL of the training-data operators, for the entry module."""

from __future__ import annotations

from . import exact_dedup, html_text, jaccard_join, language, line_dedup, mixing, pieces, quality, sharding, video


def queries() -> dict:
    return {
        "op1_language_id": language.op1_language_id,
        "op2_line_dedup": line_dedup.op2_line_dedup,
        "op3_hilbert_sharding": sharding.op3_hilbert_sharding,
        "op4_video_media": video.op4_video_media,
        "op5_jaccard_join": jaccard_join.op5_jaccard_join,
        "op6_html_text": html_text.op6_html_text,
        "op7_piece_encoding": pieces.op7_piece_encoding,
        "op8_exact_dedup": exact_dedup.op8_exact_dedup,
        "op9_source_mixing": mixing.op9_source_mixing,
        "op10_quality": quality.op10_quality,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_jaccard_join": jaccard_join.SQL, "op8_exact_dedup": exact_dedup.SQL, "op9_source_mixing": mixing.SQL}
