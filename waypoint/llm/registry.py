"""The query of each operator, and the SQL that gives the same rows where there is one."""

from __future__ import annotations

from . import bpe, chat, fingerprints, lines, neighbours, ngram_join, packing, sharding, toxicity

QUERIES = {
    "op1_ngram_jaccard_join": ngram_join.op1_ngram_jaccard_join,
    "op2_chat_roles": chat.op2_chat_roles,
    "op3_byte_bpe": bpe.op3_byte_bpe,
    "op4_anisotropic_quantisation": neighbours.op4_anisotropic_quantisation,
    "op5_sampled_splitters": sharding.op5_sampled_splitters,
    "op6_lexical_packing": packing.op6_lexical_packing,
    "op7_one_permutation_minhash": fingerprints.op7_one_permutation_minhash,
    "op8_token_matrices": packing.op8_token_matrices,
    "op9_line_dedup": lines.op9_line_dedup,
    "op10_toxicity": toxicity.op10_toxicity,
}

#: Without SQL: learnt models (2, 10), tokenizers (3, 6, 8), hashes DuckDB lacks (5, 7) and the approximate search (4, whose
#: recall is measured against brute force in the tests).
ORACLES = {
    "op1_ngram_jaccard_join": ngram_join.ORACLE,
    "op9_line_dedup": lines.ORACLE,
}
