"""The queries of this folder and their SQL, for __spark_entry__."""

from __future__ import annotations

from . import (
    bpe_automaton,
    license_rules,
    line_dedup,
    media,
    packing,
    prefix_forest,
    quality,
    simhash,
    token_counts,
    toxicity,
)


def queries() -> dict:
    return {
        "op1_harmonic_packing": packing.op1_harmonic_packing,
        "op2_token_counts": token_counts.op2_token_counts,
        "op3_nearest_vectors": prefix_forest.op3_nearest_vectors,
        "op4_quality": quality.op4_quality,
        "op5_media_sniffing": media.op5_media_sniffing,
        "op6_simhash_near_dups": simhash.op6_simhash_near_dups,
        "op7_toxicity": toxicity.op7_toxicity,
        "op8_license_rules": license_rules.op8_license_rules,
        "op9_bpe_automaton": bpe_automaton.op9_bpe_automaton,
        "op10_line_dedup": line_dedup.op10_line_dedup,
    }


def oracle_sql() -> dict[str, str]:
    return {"op8_license_rules": license_rules.sql()}
