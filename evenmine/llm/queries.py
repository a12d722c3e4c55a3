"""Registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from . import fingerprint, hmm_lm, line_dedup, packing, pii, quality, simhash, spm_sampling, url_filter, warc

QUERIES = {
    "op1_line_dedup": line_dedup.query,
    "op2_packing": packing.query,
    "op3_url_filter": url_filter.query,
    "op4_warc": warc.query,
    "op5_spm_sampling": spm_sampling.query,
    "op6_hmm_lm": hmm_lm.query,
    "op7_simhash": simhash.query,
    "op8_quality": quality.query,
    "op9_fingerprint": fingerprint.query,
    "op10_pii": pii.query,
}

ORACLES = {
    "op1_line_dedup": line_dedup.SQL,
    "op3_url_filter": url_filter.SQL,
    "op4_warc": warc.SQL,
}
