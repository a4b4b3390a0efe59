"""Queries of the corpus operators and their SQL, by name."""

from __future__ import annotations

from . import decontaminate, exact_dedup, jaccard, license_scan, packing, quality, sharding, toxicity, url_filter, warc_archive

QUERIES = {
    "op1_license_scan": license_scan.op1_license_scan,
    "op2_toxicity": toxicity.op2_toxicity,
    "op3_sharding": sharding.op3_sharding,
    "op4_warc_archive": warc_archive.op4_warc_archive,
    "op5_best_fit_packing": packing.op5_best_fit_packing,
    "op6_quality": quality.op6_quality,
    "op7_ngram_jaccard": jaccard.op7_ngram_jaccard,
    "op8_url_filter": url_filter.op8_url_filter,
    "op9_decontaminate": decontaminate.op9_decontaminate,
    "op10_exact_dedup": exact_dedup.op10_exact_dedup,
}

ORACLE_SQL = {
    "op1_license_scan": license_scan.OP1_SQL,
    "op3_sharding": sharding.OP3_SQL,
    "op4_warc_archive": warc_archive.OP4_SQL,
    "op8_url_filter": url_filter.OP8_SQL,
    "op10_exact_dedup": exact_dedup.OP10_SQL,
}
