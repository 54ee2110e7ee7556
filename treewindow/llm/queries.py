"""The queries of the text operators and their SQL, for __spark_entry__."""

from __future__ import annotations

from . import byte_bpe, chat_tree, exact_dedup, fm_index, hilbert_shards, html_crf, language_id, parity_join, quality_knn, suffix_dedup

QUERIES = {
    "op1_hilbert_shards": hilbert_shards.op1_hilbert_shards,
    "op2_suffix_dedup": suffix_dedup.op2_suffix_dedup,
    "op3_fm_decontaminate": fm_index.op3_fm_decontaminate,
    "op4_exact_dedup": exact_dedup.op4_exact_dedup,
    "op5_chat_prefix_tree": chat_tree.op5_chat_prefix_tree,
    "op6_parity_join": parity_join.op6_parity_join,
    "op7_quality_knn": quality_knn.op7_quality_knn,
    "op8_langid_unigram": language_id.op8_langid_unigram,
    "op9_byte_bpe": byte_bpe.op9_byte_bpe,
    "op10_html_crf": html_crf.op10_html_crf,
}
ORACLES = {
    "op2_suffix_dedup": suffix_dedup.ORACLE,
    "op6_parity_join": parity_join.ORACLE,
    "op3_fm_decontaminate": fm_index.ORACLE,
    "op4_exact_dedup": exact_dedup.ORACLE,
    "op5_chat_prefix_tree": chat_tree.ORACLE,
}
