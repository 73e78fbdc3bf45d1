"""Queries of the corpus operators by name, with their SQL twins."""

from __future__ import annotations

from . import decontaminate, language, licenses, media, mixing, ngram_join, quality, secrets, suffix_dedup, url_filter

MODULES = (mixing, suffix_dedup, secrets, url_filter, ngram_join, licenses, quality, decontaminate, media, language)


def queries() -> dict:
    return {name: f for m in MODULES for name, f in m.QUERIES.items()}


def oracles() -> dict[str, str]:
    return {name: sql for m in MODULES for name, sql in m.ORACLES.items()}
