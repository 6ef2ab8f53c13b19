"""Queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from . import oracles
from .embeddings import op1_embedding_codes
from .licenses import op6_license_patience
from .minhash import op3_minhash
from .mixing import op2_mix_sources
from .packing import op5_pack_best_fit
from .pages import op10_wrapper_induction
from .quality import op9_quality_votes
from .secrets import op7_secret_formats
from .substrings import op4_recompression
from .urls import op8_url_rules

QUERIES = {
    "op1_embedding_codes": op1_embedding_codes,
    "op2_mix_sources": op2_mix_sources,
    "op3_minhash": op3_minhash,
    "op4_recompression": op4_recompression,
    "op5_pack_best_fit": op5_pack_best_fit,
    "op6_license_patience": op6_license_patience,
    "op7_secret_formats": op7_secret_formats,
    "op8_url_rules": op8_url_rules,
    "op9_quality_votes": op9_quality_votes,
    "op10_wrapper_induction": op10_wrapper_induction,
    **oracles.QUERIES,
}

SQL: dict[str, str] = {**oracles.SQL}
