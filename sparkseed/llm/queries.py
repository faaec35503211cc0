"""Queries of the training-data operators, and the SQL twins of those that SQL can express."""

from __future__ import annotations

from . import dart_minhash, html_text, language_mixture, line_dedup, line_quality, media_store, mixture_packing, pii_crf, piece_codec, suffix_dedup


def queries() -> dict:
    return {
        "op1_html_text": html_text.query,
        "op2_line_dedup": line_dedup.query,
        "op3_line_quality": line_quality.query,
        "op4_piece_codec": piece_codec.query,
        "op5_dart_minhash": dart_minhash.query,
        "op6_suffix_dedup": suffix_dedup.query,
        "op7_media_store": media_store.query,
        "op8_mixture_packing": mixture_packing.query,
        "op9_language_mixture": language_mixture.query,
        "op10_pii_crf": pii_crf.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op2_line_dedup": line_dedup.SQL,
        "op3_line_quality": line_quality.SQL,
    }
