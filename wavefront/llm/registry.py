"""The queries of this folder by contract name, and their SQL where SQL can express them."""

from . import chat_format, media, mixing, near_dedup, packing, secret_scan, token_counts, toxicity, url_filter, vector_dedup

QUERIES = {
    "op1_minhash_near_dedup": near_dedup.query,
    "op2_toxicity": toxicity.query,
    "op3_url_filters": url_filter.query,
    "op4_best_fit_packing": packing.query,
    "op5_secret_scans": secret_scan.query,
    "op6_embedding_near_dedup": vector_dedup.query,
    "op7_chat_formatting": chat_format.query,
    "op8_media_columns": media.query,
    "op9_token_counts": token_counts.query,
    "op10_source_mixing": mixing.query,
}

ORACLES = {
    "op3_url_filters": url_filter.ORACLE,
    "op6_embedding_near_dedup": vector_dedup.ORACLE,
    "op7_chat_formatting": chat_format.ORACLE,
    "op10_source_mixing": mixing.ORACLE,
}
