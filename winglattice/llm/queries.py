"""Queries of the training-data operators and the SQL that some of them are checked against."""

from __future__ import annotations

from . import decontaminate, exact_dedup, packing, pii_spans, quality_qda, simhash_dedup, substring_dedup, suffix_dedup, url_filter, warc_derivatives



def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    "pipeline": pipeline,
    "op1_length_packing": packing.op1_length_packing,
    "op2_url_filter": url_filter.op2_url_filter,
    "op3_simhash_pigeonring": simhash_dedup.op3_simhash_pigeonring,
    "op4_warc_derivatives": warc_derivatives.op4_warc_derivatives,
    "op5_decontaminate": decontaminate.op5_decontaminate,
    "op6_substring_dedup": substring_dedup.op6_substring_dedup,
    "op7_quality_qda": quality_qda.op7_quality_qda,
    "op8_pii_spans": pii_spans.op8_pii_spans,
    "op9_suffix_dedup": suffix_dedup.op9_suffix_dedup,
    "op10_exact_dedup": exact_dedup.op10_exact_dedup,
}
ORACLES = {
    "op2_url_filter": url_filter.OP2_SQL,
    "op5_decontaminate": decontaminate.OP5_SQL,
    "op6_substring_dedup": substring_dedup.OP6_SQL,
    "op9_suffix_dedup": suffix_dedup.OP9_SQL,
    "op10_exact_dedup": exact_dedup.OP10_SQL,
}
