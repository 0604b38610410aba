"""Registry of the corpus queries; __spark_entry__.py adds them when this subpackage is there."""

from __future__ import annotations

from . import chat_grammar, chosen_path, cws_fingerprints, flow_sharding, language_bits, license_scan, page_text, phrase_index, piece_bpe, web_archive

QUERIES = {
    "op1_web_archive": web_archive.query,
    "op2_piece_bpe": piece_bpe.query,
    "op3_flow_sharding": flow_sharding.query,
    "op4_page_text": page_text.query,
    "op5_phrase_index": phrase_index.query,
    "op6_language_bits": language_bits.query,
    "op7_chosen_path": chosen_path.query,
    "op8_chat_grammar": chat_grammar.query,
    "op9_license_scan": license_scan.query,
    "op10_cws_fingerprints": cws_fingerprints.query,
}
ORACLE_SQL = {
    "op1_web_archive": web_archive.SQL,
    "op5_phrase_index": phrase_index.SQL,
}
