"""Queries of the pipeline operators, by name, and their SQL."""

from __future__ import annotations

from . import decontaminate, jaccard, language_model, licenses, mixing, neighbours, repeats, secret_scan, token_counts, toxicity

QUERIES = {
    "op1_token_counts": token_counts.op1_token_counts,
    "op2_benchmark_decontamination": decontaminate.op2_benchmark_decontamination,
    "op3_nearest_neighbours": neighbours.op3_nearest_neighbours,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_mix_sources": mixing.op5_mix_sources,
    "op6_language_model": language_model.op6_language_model,
    "op7_repeated_strings": repeats.op7_repeated_strings,
    "op8_license_scan": licenses.op8_license_scan,
    "op9_secret_scan": secret_scan.op9_secret_scan,
    "op10_ngram_jaccard": jaccard.op10_ngram_jaccard,
}
ORACLES = {
    "op2_benchmark_decontamination": decontaminate.ORACLE,
    "op3_nearest_neighbours": neighbours.ORACLE,
    "op5_mix_sources": mixing.ORACLE,
    "op8_license_scan": licenses.oracle(),
    "op10_ngram_jaccard": jaccard.ORACLE,
}
