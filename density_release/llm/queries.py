"""Registered queries of the corpus operators and their DuckDB oracles."""

from __future__ import annotations

import corpus_pipeline
from density_release.llm import embedding_links, html_text, license_scan, media_columns, mixing, packing, quality, simhash, substring_dedup, url_filter

MODULES = (packing, substring_dedup, media_columns, embedding_links, mixing, license_scan, simhash, quality, html_text, url_filter)


def queries() -> dict:
    return {k: v for m in MODULES for k, v in m.QUERIES.items()} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict:
    return {k: v for m in MODULES for k, v in getattr(m, "ORACLES", {}).items()}
