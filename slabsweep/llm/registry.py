"""Queries of the corpus operators and their SQL where SQL can express them."""

from . import embedding_dedup, html_extract, language_id, packing, quality_rules, sentencepiece_codec, sharding, simhash_dedup, suffix_dedup, token_counts

QUERIES = {
    "op1_simhash_dedup": simhash_dedup.simhash,
    "op2_sentencepiece_codec": sentencepiece_codec.sentencepiece_codec,
    "op3_language_id": language_id.language_id,
    "op4_sharding": sharding.sharding,
    "op5_suffix_dedup": suffix_dedup.suffix_dedup,
    "op6_token_counts": token_counts.token_counts,
    "op7_packing": packing.packing,
    "op8_html_extract": html_extract.html_extract,
    "op9_quality_rules": quality_rules.quality,
    "op10_embedding_dedup": embedding_dedup.embedding_dedup,
}

ORACLES = {
    "op9_quality_rules": quality_rules.SQL,
}
