"""The registered queries of the corpus operators, and their SQL where SQL can express them."""

from __future__ import annotations

from graphcarve.llm import byte_bpe, class_lm, media, mixing, quality_classifier, quality_rules, simhash, toxicity, url_filter, warc

QUERIES = {
    "op1_quality_rules": quality_rules.query,
    "op2_media": media.query,
    "op3_toxicity": toxicity.query,
    "op4_quality_classifier": quality_classifier.query,
    "op5_byte_bpe": byte_bpe.query,
    "op6_class_lm": class_lm.query,
    "op7_url_filter": url_filter.query,
    "op8_warc": warc.query,
    "op9_mixing": mixing.query,
    "op10_simhash": simhash.query,
}

ORACLE_SQL = {
    "op1_quality_rules": quality_rules.sql(),
    "op7_url_filter": url_filter.sql(),
    "op8_warc": warc.sql(),
    "op9_mixing": mixing.sql(),
}
