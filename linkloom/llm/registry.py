"""Queries of this folder and their SQL, for ``__spark_entry__.py``."""

from __future__ import annotations

from linkloom.llm import decontaminate, huffman, iblt, licenses, linededup, minhash, mixing, quality, toxicity, wrapper

QUERIES = {
    "op1_wrapper_induction": wrapper.op1_wrapper_induction,
    "op2_iblt_versions": iblt.op2_iblt_versions,
    "op3_toxicity_ftrl": toxicity.op3_toxicity_ftrl,
    "op4_minhash_hamming": minhash.op4_minhash_hamming,
    "op5_line_chunk_dedup": linededup.op5_line_chunk_dedup,
    "op6_decontaminate_wu_manber": decontaminate.op6_decontaminate_wu_manber,
    "op7_mixing_budgets": mixing.op7_mixing_budgets,
    "op8_licence_scan": licenses.op8_licence_scan,
    "op9_huffman_tokens": huffman.op9_huffman_tokens,
    "op10_quality_nbsvm": quality.op10_quality_nbsvm,
}

SQL = {"op2_iblt_versions": iblt.OP2_SQL, "op6_decontaminate_wu_manber": decontaminate.OP6_SQL}
