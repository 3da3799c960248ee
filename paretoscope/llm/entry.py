"""Queries of the training-data operators."""

from __future__ import annotations

from . import jaccard, language, media, mixing, packing, quality_rules, sql, suffix, url_filters, warc, weak_labels

QUERIES = {"op1_ngram_jaccard_join": jaccard.op1, "op2_url_filters": url_filters.op2, "op3_quality_rules": quality_rules.op3, "op4_weak_labels": weak_labels.op4, "op5_packing": packing.op5, "op6_media": media.op6, "op7_warc": warc.op7, "op8_language": language.op8, "op9_mixing": mixing.op9, "op10_suffix_array": suffix.op10}


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(sql.ORACLES)
