"""The registered queries of the corpus operators and their SQL."""

from __future__ import annotations

from erasegb.llm import bpe, ctph, linededup, mixing, quality, rollups, secrets, simhash, toxicity, wrappers

QUERIES = {
    "op1_wrapper_extraction": wrappers.op1_wrapper_extraction,
    "op2_ownership_secrets": secrets.op2_ownership_secrets,
    "op3_segment_tree_bpe": bpe.op3_segment_tree_bpe,
    "op4_delta_rollups": rollups.op4_delta_rollups,
    "op5_piecewise_fingerprints": ctph.op5_piecewise_fingerprints,
    "op6_adaptive_quality": quality.op6_adaptive_quality,
    "op7_ball_simhash": simhash.op7_ball_simhash,
    "op8_nearest_toxic": toxicity.op8_nearest_toxic,
    "op9_patience_line_dedup": linededup.op9_patience_line_dedup,
    "op10_capped_water_filling": mixing.op10_capped_water_filling,
}
ORACLES = {
    "op2_ownership_secrets": secrets.ORACLE,
    "op4_delta_rollups": rollups.ORACLE,
    "op6_adaptive_quality": quality.ORACLE,
    "op10_capped_water_filling": mixing.ORACLE,
}
