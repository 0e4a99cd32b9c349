"""Queries over the given tables, one for each operator, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import bpe, decontam, iblt, langmix, licences, packing, simhash, substrings, tokencount, urlfilter

QUERIES = {
    "op1_url_filter": urlfilter.op1_url_filter,
    "op2_language_mixture": langmix.op2_language_mixture,
    "op3_token_counts": tokencount.op3_token_counts,
    "op4_byte_bpe": bpe.op4_byte_bpe,
    "op5_bfd_packing": packing.op5_bfd_packing,
    "op6_licence_scan": licences.op6_licence_scan,
    "op7_iblt_fingerprint": iblt.op7_iblt_fingerprint,
    "op8_decontaminate": decontam.op8_decontaminate,
    "op9_substring_dedup": substrings.op9_substring_dedup,
    "op10_simhash_near_dedup": simhash.op10_simhash_near_dedup,
}
ORACLES: dict[str, str] = {}
