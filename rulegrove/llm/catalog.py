"""All queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from . import bpe_codec, decontamination, line_quality, near_dedup, pii, suffix_dedup, token_counts, token_records, url_filters, warc_derivatives

MODULES = (warc_derivatives, suffix_dedup, decontamination, token_records, pii, token_counts, bpe_codec, url_filters, near_dedup, line_quality)
QUERIES = {k: q for m in MODULES for k, q in m.QUERIES.items()}
ORACLES = {k: q for m in MODULES for k, q in m.ORACLES.items()}
