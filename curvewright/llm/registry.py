"""The queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from curvewright.llm import bytebpe, language, media, ngramlm, packing, paragraphs, quality, simhash, suffixdedup, urlfilter


def queries():
    return {
        "op1_url_filter": urlfilter.op1_url_filter,
        "op2_byte_bpe": bytebpe.op2_byte_bpe,
        "op3_suffix_array_dedup": suffixdedup.op3_suffix_array_dedup,
        "op4_paragraph_minhash": paragraphs.op4_paragraph_minhash,
        "op5_packing": packing.op5_packing,
        "op6_language_id": language.op6_language_id,
        "op7_simhash": simhash.op7_simhash,
        "op8_media": media.op8_media,
        "op9_deleted_interpolation": ngramlm.op9_deleted_interpolation,
        "op10_quality_rules": quality.op10_quality_rules,
    }


def oracle_sql():
    return {"op1_url_filter": urlfilter.OP1_SQL}
