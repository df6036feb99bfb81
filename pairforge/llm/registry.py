"""Queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from pairforge.llm import decontam, hmm, language, licenses, linededup, media, packing, simhash, suffixdedup, toxicity

QUERIES = {
    "op1_chunked_media": media.op1_chunked_media,
    "op2_site_spread_lines": linededup.op2_site_spread_lines,
    "op3_hmm_language_model": hmm.op3_hmm_language_model,
    "op4_curve_packing": packing.op4_curve_packing,
    "op5_diagonal_license_scan": licenses.op5_diagonal_license_scan,
    "op6_centroid_language": language.op6_centroid_language,
    "op7_interval_suffix_dedup": suffixdedup.op7_interval_suffix_dedup,
    "op8_latent_decontamination": decontam.op8_latent_decontamination,
    "op9_noisy_channel_toxicity": toxicity.op9_noisy_channel_toxicity,
    "op10_simhash_near_dedup": simhash.op10_simhash_near_dedup,
}
ORACLE_SQL: dict[str, str] = {
    "op2_site_spread_lines": linededup.OP2_SQL,
    "op5_diagonal_license_scan": licenses.OP5_SQL,
}
