"""Queries of this subpackage and the SQL that expresses them."""

from __future__ import annotations

import corpus_pipeline

from . import bpe, decontaminate, html_text, licenses, media, quality, simhash, suffix_dedup, token_counts, url_filter


def queries():
    return {
        "pipeline": corpus_pipeline.run,
        "op1_quality": quality.op1_quality,
        "op2_media_columns": media.op2_media_columns,
        "op3_html_text": html_text.op3_html_text,
        "op4_license_scan": licenses.op4_license_scan,
        "op5_decontamination": decontaminate.op5_decontamination,
        "op6_simhash_links": simhash.op6_simhash_links,
        "op7_token_counts": token_counts.op7_token_counts,
        "op8_bpe_round_trip": bpe.op8_bpe_round_trip,
        "op9_url_filter": url_filter.op9_url_filter,
        "op10_suffix_dedup": suffix_dedup.op10_suffix_dedup,
    }


def oracle_sql():
    return {"op4_license_scan": licenses.OP4_SQL, "op9_url_filter": url_filter.OP9_SQL}
