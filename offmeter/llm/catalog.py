"""Queries and SQL of the training-data operators, for the entry module."""

from __future__ import annotations

from . import decontam, htmltext, minhash, ogg, packing, substring, suffixdedup, tokencounts, toxicity, warc

QUERIES = {
    "op1_warc": warc.op1_warc,
    "op2_packing": packing.op2_packing,
    "op3_minhash": minhash.op3_minhash,
    "op4_substring": substring.op4_substring,
    "op5_token_counts": tokencounts.op5_token_counts,
    "op6_ogg": ogg.op6_ogg,
    "op7_decontamination": decontam.op7_decontamination,
    "op8_suffix_array": suffixdedup.op8_suffix_array,
    "op9_toxicity": toxicity.op9_toxicity,
    "op10_html_extraction": htmltext.op10_html_extraction,
}
ORACLES = {"op1_warc": warc.OP1_SQL}
