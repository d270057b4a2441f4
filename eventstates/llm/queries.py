"""Queries and oracle SQL of this subpackage, by name."""

from __future__ import annotations

from . import bpe, licenses, media_audio, mixing, ngram_join, pii, quality_rules, quality_trees, revisits, substring_dedup


def queries() -> dict:
    return {
        "op1_license_digests": licenses.op1_license_digests,
        "op2_audio_features": media_audio.op2_audio_features,
        "op3_revisits": revisits.op3_revisits,
        "op4_word_bpe": bpe.op4_word_bpe,
        "op5_quality_rules": quality_rules.op5_quality_rules,
        "op6_personal_data": pii.op6_personal_data,
        "op7_source_mix": mixing.op7_source_mix,
        "op8_ngram_join": ngram_join.op8_ngram_join,
        "op9_substring_dedup": substring_dedup.op9_substring_dedup,
        "op10_quality_trees": quality_trees.op10_quality_trees,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_license_digests": licenses.OP1_SQL,
        "op3_revisits": revisits.OP3_SQL,
        "op5_quality_rules": quality_rules.OP5_SQL,
        "op7_source_mix": mixing.OP7_SQL,
        "op8_ngram_join": ngram_join.OP8_SQL,
        "op9_substring_dedup": substring_dedup.OP9_SQL,
    }
