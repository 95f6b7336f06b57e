"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from . import bpe, brown, hnsw, html_text, language, minhash, mixing, secrets, spotsigs, url_filter

QUERIES = {
    "op1_bpe": bpe.query,
    "op2_fingerprints": spotsigs.query,
    "op3_embedding_links": hnsw.query,
    "op4_url_filter": url_filter.query,
    "op5_mixing": mixing.query,
    "op6_secrets": secrets.query,
    "op7_html_text": html_text.query,
    "op8_minhash": minhash.query,
    "op9_language": language.query,
    "op10_class_lm": brown.query,
}
ORACLES = {"op4_url_filter": url_filter.ORACLE}
