"""The queries of this subpackage and, where SQL can express them, their DuckDB counterparts."""

from __future__ import annotations

from coreforest.llm import op1_decontaminate, op2_sharding, op3_html, op4_pii, op5_substrings, op6_langid, op7_embeddings, op8_warc, op9_minhash, op10_packing

QUERIES = {
    "op1_decontamination": op1_decontaminate.query,
    "op2_sharding": op2_sharding.query,
    "op3_html_template": op3_html.query,
    "op4_pii_anchors": op4_pii.query,
    "op5_substring_dedup": op5_substrings.query,
    "op6_language_kernel": op6_langid.query,
    "op7_flat_graph_dedup": op7_embeddings.query,
    "op8_warc_revisits": op8_warc.query,
    "op9_setsketch_dedup": op9_minhash.query,
    "op10_best_fit_packing": op10_packing.query,
}
ORACLES = {
    "op2_sharding": op2_sharding.ORACLE,
    "op3_html_template": op3_html.ORACLE,
    "op5_substring_dedup": op5_substrings.ORACLE,
    "op7_flat_graph_dedup": op7_embeddings.ORACLE,
    "op8_warc_revisits": op8_warc.ORACLE,
    "op9_setsketch_dedup": op9_minhash.ORACLE,
}
