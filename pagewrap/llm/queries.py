"""Queries of the corpus operators, and SQL for those that SQL can express."""

from __future__ import annotations

from . import bpe, decontaminate, htmltext, imatch, pseudolm, quality, simhash, suffixdedup, urlfilter, warc

QUERIES = {
    "op1_imatch": imatch.op1_imatch,
    "op2_simhash": simhash.op2_simhash,
    "op3_quality": quality.op3_quality,
    "op4_url_filter": urlfilter.op4_url_filter,
    "op5_pseudo_lm": pseudolm.op5_pseudo_lm,
    "op6_suffix_dedup": suffixdedup.op6_suffix_dedup,
    "op7_warc": warc.op7_warc,
    "op8_decontamination": decontaminate.op8_decontamination,
    "op9_html_text": htmltext.op9_html_text,
    "op10_byte_bpe": bpe.op10_byte_bpe,
}
ORACLES = {"op4_url_filter": urlfilter.ORACLE_SQL, "op8_decontamination": decontaminate.ORACLE_SQL}
