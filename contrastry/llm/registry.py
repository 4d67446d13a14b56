"""Queries and SQL of this subpackage, by name."""

from __future__ import annotations

from . import bpe, fingerprint, images, language, mixing, ngram_join, pii, quality, url_lists, warc

QUERIES = {
    "op1_pii": pii.op1_pii,
    "op2_image_copies": images.op2_image_copies,
    "op3_exact_digest": fingerprint.op3_exact_digest,
    "op4_quality": quality.op4_quality,
    "op5_byte_bpe": bpe.op5_byte_bpe,
    "op6_language_id": language.op6_language_id,
    "op7_ngram_join": ngram_join.op7_ngram_join,
    "op8_url_lists": url_lists.op8_url_lists,
    "op9_source_mix": mixing.op9_source_mix,
    "op10_warc": warc.op10_warc,
}
ORACLE_SQL: dict[str, str] = {**url_lists.ORACLE_SQL}
