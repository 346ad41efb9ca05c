"""Registered queries of the training-data operators, and their DuckDB answers."""

from __future__ import annotations

from . import exact_dedup, hmm, html_extract, licenses, mixing, pieces, pii, quality, sketch_dedup, toxicity
from .common import table

QUERIES = {
    "op1_quality_lines": lambda spark, d: quality.measure(table(spark, d, "documents")),
    "op2_pii_bootstrapped": lambda spark, d: pii.report(table(spark, d, "documents")),
    "op3_license_signatures": lambda spark, d: licenses.report(table(spark, d, "documents")),
    "op4_mix_water_filling": lambda spark, d: mixing.report(table(spark, d, "documents")),
    "op5_toxicity_kneser_ney": lambda spark, d: toxicity.report(spark, d),
    "op6_html_minimum_cut": lambda spark, d: html_extract.report(spark, d),
    "op7_hmm_language_model": lambda spark, d: hmm.score(table(spark, d, "documents")),
    "op8_sentencepiece_lattice": lambda spark, d: pieces.report(table(spark, d, "documents")),
    "op9_setsketch_near_dedup": lambda spark, d: sketch_dedup.report(table(spark, d, "documents")),
    "op10_exact_dedup_stream": lambda spark, d: exact_dedup.report(table(spark, d, "documents")),
}
ORACLES = {
    "op1_quality_lines": quality.ORACLE,
    "op2_pii_bootstrapped": pii.ORACLE,
    "op3_license_signatures": licenses.ORACLE,
    "op4_mix_water_filling": mixing.ORACLE,
    "op9_setsketch_near_dedup": sketch_dedup.ORACLE,
    "op10_exact_dedup_stream": exact_dedup.ORACLE,
}


def _pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES["pipeline"] = _pipeline
