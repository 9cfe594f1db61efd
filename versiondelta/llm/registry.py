"""The subpackage's queries and their DuckDB oracles."""

from __future__ import annotations

from . import decontamination, html_extract, jaccard_join, license_scan, quality_classifier, quality_rules, secret_scan, sentencepiece_wfst, token_counts, warc_archive

MODULES = (quality_rules, secret_scan, license_scan, jaccard_join, decontamination, token_counts, sentencepiece_wfst, quality_classifier, html_extract, warc_archive)


def queries() -> dict:
    return {k: q for m in MODULES for k, q in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: q for m in MODULES for k, q in m.SQL.items() if q}
