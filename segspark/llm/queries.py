"""Registry of this subpackage: one query for each operator, and SQL where DuckDB can state it."""

from . import decontamination, embedding_dedup, language_id, mixing, ngram_join, quality, secrets, sharding, token_counts, url_filter

QUERIES = {
    f.__name__: f
    for f in (
        decontamination.op1_containment_leaks,
        secrets.op2_trigram_secrets,
        ngram_join.op3_prefix_tree_join,
        quality.op4_latent_neighbours,
        mixing.op5_curriculum_mix,
        embedding_dedup.op6_multi_index_dedup,
        sharding.op7_feistel_shards,
        url_filter.op8_url_automaton,
        token_counts.op9_token_histogram,
        language_id.op10_language_id,
    )
}

ORACLES = {
    "op1_containment_leaks": decontamination.OP1_SQL,
    "op3_prefix_tree_join": ngram_join.OP3_SQL,
    "op2_trigram_secrets": secrets.OP2_SQL,
    "op6_multi_index_dedup": embedding_dedup.OP6_SQL,
    "op5_curriculum_mix": mixing.OP5_SQL,
    "op7_feistel_shards": sharding.OP7_SQL,
    "op8_url_automaton": url_filter.OP8_SQL,
}
